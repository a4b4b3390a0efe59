"""Learners around the pipeline: label preparation, feature assembly, and a registry of learners by name."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.ml.feature import VectorAssembler
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

LEARNERS: dict[str, Callable[..., DataFrame]] = {}


def register(name: str):  # noqa: ANN201
    """Learners are looked up by name; nothing is ever run through a shell."""

    def put(fn: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
        LEARNERS[name] = fn
        return fn

    return put


def run(name: str, df: DataFrame, **args: object) -> DataFrame:
    if name not in LEARNERS:
        raise KeyError(f"no learner {name!r}; there are {sorted(LEARNERS)}")
    return LEARNERS[name](df, **args)


def binary_label(df: DataFrame, column: str, k: int, to: str = "label") -> DataFrame:
    """Codes 1 and 2 as a label 0.0 and 1.0; other domains are refused."""
    if k != 2:
        raise ValueError(f"{column} has {k} values; a binary label has 2")
    return df.withColumn(to, (F.col(column) - 1).cast("double")).drop(column)


def features_array(df: DataFrame, label: str = "label", digits: int = 6) -> DataFrame:
    """(label, features) with all other columns, in their order, as an array of doubles."""
    return df.select(label, F.array(*[F.round(F.col(f"`{c}`").cast("double"), digits) for c in df.columns if c != label]).alias("features"))


def features_vector(df: DataFrame, label: str = "label") -> DataFrame:
    """The same as an ML vector."""
    names = [c for c in df.columns if c != label]
    return VectorAssembler(inputCols=names, outputCol="features", handleInvalid="skip").transform(df).select(label, "features")


def _scaled(df: DataFrame) -> DataFrame:
    from pyspark.ml.feature import StandardScaler

    points = features_vector(df)
    model = StandardScaler(inputCol="features", outputCol="scaled", withMean=True).fit(points)
    return model.transform(points).select("label", F.col("scaled").alias("features"))


def _report(name: str, rows: DataFrame) -> DataFrame:
    """(learner, rows, accuracy) of a model's predictions."""
    hit = (F.col("prediction") == F.col("label")).cast("double")
    return rows.agg(F.lit(name).alias("learner"), F.count(F.lit(1)).alias("n_rows"), F.avg(hit).alias("accuracy")).select("learner", "n_rows", "accuracy")


def labelled(df: DataFrame, label: str | None = None) -> DataFrame:
    """``df`` with a column label: as it is, or made of the codes 1 and 2 in the column ``label``."""
    return df if label is None else binary_label(df, label, 2)


def _settled(report: DataFrame) -> DataFrame:
    """A report of a few rows, worked out now, so that what it was made of can be released."""
    return report.sparkSession.createDataFrame(report.collect(), report.schema)


@register("svm_sgd")
def svm_sgd(df: DataFrame, iterations: int = 10, label: str | None = None) -> DataFrame:
    """The experiment's learner: a linear SVM by stochastic gradient descent on in-memory points.

    The library's SVM takes an RDD of points; predictions are expressions on the rows.
    """
    from pyspark.ml.functions import vector_to_array
    from pyspark.mllib.classification import SVMWithSGD
    from pyspark.mllib.linalg import Vectors
    from pyspark.mllib.regression import LabeledPoint

    scaled = _scaled(labelled(df, label)).persist()
    points = scaled.rdd.map(lambda r: LabeledPoint(r.label, Vectors.fromML(r.features))).cache()
    try:
        model = SVMWithSGD.train(points, iterations=iterations)
        weights = F.array(*[F.lit(float(w)) for w in model.weights])
        margin = F.aggregate(F.zip_with(vector_to_array("features"), weights, lambda x, w: x * w), F.lit(float(model.intercept)), lambda total, x: total + x)
        return _settled(_report("svm_sgd", scaled.select("label", (margin > 0).cast("double").alias("prediction"))))
    finally:
        points.unpersist()
        scaled.unpersist()


@register("class_means")
def class_means(df: DataFrame, label: str | None = None, digits: int = 3) -> DataFrame:
    """(label, n_rows, means): the mean of every feature by class, as a nearest-mean classifier holds it."""
    points = labelled(df, label)
    names = [c for c in points.columns if c != "label"]
    means = F.array(*[F.round(F.avg(F.col(f"`{c}`").cast("double")), digits) for c in names])
    return _settled(points.groupBy("label").agg(F.count(F.lit(1)).alias("n_rows"), means.alias("means")))


def _ml(name: str, make: Callable[[], object], scaled: bool = True) -> None:
    @register(name)
    def learner(df: DataFrame, label: str | None = None, **_: object) -> DataFrame:
        points = _scaled(labelled(df, label)) if scaled else features_vector(labelled(df, label))
        points = points.persist()
        try:
            return _settled(_report(name, make().fit(points).transform(points)))
        finally:
            points.unpersist()


def _classifiers() -> None:
    from pyspark.ml import classification as c

    _ml("linear_svc", lambda: c.LinearSVC(maxIter=10))
    _ml("logistic_regression", lambda: c.LogisticRegression(maxIter=10))
    _ml("naive_bayes", lambda: c.NaiveBayes(modelType="gaussian"))
    _ml("decision_tree", lambda: c.DecisionTreeClassifier(maxDepth=4), scaled=False)


_classifiers()


def in_sql_gradient(df: DataFrame, rounds: int = 5, rate: float = 0.1) -> DataFrame:
    """Baseline: a convex loss minimised inside SQL, one aggregate of logistic gradients a round; (feature, weight).

    The rows are read from memory after the first round, and released at the end.
    """
    names, df = [c for c in df.columns if c != "label"], df.persist()
    w = dict.fromkeys(names, 0.0)
    try:
        for _ in range(rounds):
            z = sum((F.col(f"`{c}`") * w[c] for c in names), F.lit(0.0))
            p = 1 / (1 + F.exp(-z))
            g = df.agg(*[F.avg((p - F.col("label")) * F.col(f"`{c}`")).alias(c) for c in names]).first()
            w = {c: w[c] - rate * (g[c] or 0.0) for c in names}
    finally:
        df.unpersist()
    return df.sparkSession.createDataFrame([(c, round(v, 6)) for c, v in w.items()], "feature string, weight double")
