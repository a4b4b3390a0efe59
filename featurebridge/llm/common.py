"""Shared-folder materialisation, removal of rows by id and text, and connected components, used by several corpus operators."""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
import uuid
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN: dict[str, str] = {}


def scratch_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir`` of the session.

    Where that is unset, a folder of this machine serves a local master; on a cluster it would not be shared, so that raises.
    """
    conf = spark.sparkContext.getConf()
    shared = conf.get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if shared:
        return shared.rstrip("/")
    if not conf.get("spark.master", "local").split("[")[0] == "local":
        raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _OWN:
        _OWN[app] = tempfile.mkdtemp(prefix="featurebridge-")
        atexit.register(shutil.rmtree, _OWN[app], ignore_errors=True)
    return f"file://{_OWN[app]}"


def new_path(spark: SparkSession, name: str) -> str:
    return f"{scratch_dir(spark)}/{name}-{uuid.uuid4().hex}"


def remove_path(spark: SparkSession, path: str) -> None:
    """Delete a written folder, wherever it lies."""
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write to the shared folder and read back: cuts the lineage and survives lost executors.

    An empty table stays one with its columns; nothing is dropped or reordered on purpose, and repeated rows all stay.
    """
    return Steps(df.sparkSession).write(df, name)


#: Bytes of rows that Spark hands to Python at once in a written step (one row at least); Spark's own limit is 64 MB.
BATCH_BYTES = 4 << 20


@contextlib.contextmanager
def small_batches(spark: SparkSession) -> Iterator[None]:
    """Plans made meanwhile hand on Arrow batches of at most BATCH_BYTES, or of fewer if the session asks for that.

    Both the executor's JVM and the worker hold a whole batch; how its rows are cut into batches changes no result.
    """
    name, before = "spark.sql.execution.arrow.maxBytesPerBatch", spark._jsparkSession.sessionState().conf().arrowMaxBytesPerBatch()
    if before <= BATCH_BYTES:
        yield
        return
    spark.conf.set(name, f"{BATCH_BYTES}b")
    try:
        yield
    finally:
        spark.conf.set(name, f"{before}b")


class Steps:
    """Steps written to the shared folder, to be deleted as soon as what follows them is written too."""

    def __init__(self, spark: SparkSession):
        self.spark, self.paths = spark, []

    def write(self, df: DataFrame, name: str) -> DataFrame:
        path = new_path(self.spark, name)
        with small_batches(self.spark):
            df.write.parquet(path)
        self.paths.append(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, but_last: int = 0) -> None:
        """Delete what has been written so far, but for the last ``but_last`` steps."""
        gone = self.paths[: len(self.paths) - but_last]
        self.paths = self.paths[len(gone) :]
        for path in gone:
            with contextlib.suppress(Exception):  # a step that can't be deleted only takes room
                remove_path(self.spark, path)


#: Rows up to which a list of ids or of row keys is broadcast to a scan; longer ones are joined by shuffle.
MOST_IDS = 1_000_000


def few_ids(ids: DataFrame) -> DataFrame:
    """``ids``, to be broadcast if a count proves them at most MOST_IDS (some ten bytes each), else as they are.

    Nulls, repeats and an empty list pass unchanged.
    """
    return F.broadcast(ids) if ids.limit(MOST_IDS + 1).count() <= MOST_IDS else ids


def text_key(text: Column) -> Column:
    """16 bytes that tell texts apart: the head of the SHA-256; null counts as empty."""
    return F.unhex(F.substring(F.sha2(F.coalesce(text.cast("string"), F.lit("")), 256), 1, 32))


def drop_rows(docs: DataFrame, drop: DataFrame, once: DataFrame | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` without the rows whose id and text are in ``drop`` (doc_id, key: ``text_key``), all columns as they were.

    Rows are told by id and text together, so a row that only shares its id or only its text with one in ``drop`` stays; null
    ids are equal to one another.  Of the rows that ``once`` lists (same columns) one each stays.
    """
    name = uuid.uuid4().hex
    keyed = docs.withColumns({f"id_{name}": F.col(f"`{id_col}`").cast("long"), f"key_{name}": text_key(F.col(f"`{text_col}`"))})
    same = lambda told: keyed[f"id_{name}"].eqNullSafe(told["doc_id"]) & (keyed[f"key_{name}"] == told["key"])
    gone = few_ids(drop.select("doc_id", "key").distinct())
    kept = keyed.join(gone, same(gone), "left_anti")
    if once is not None and not once.isEmpty():
        listed = few_ids(once.select("doc_id", "key").distinct())
        alone = kept.join(listed, same(listed), "left_semi").dropDuplicates([f"id_{name}", f"key_{name}"])
        kept = kept.join(listed, same(listed), "left_anti").unionByName(alone)
    return kept.select(*[F.col(f"`{c}`") for c in docs.columns])


#: Rows that one array numbers.
COPIES = 1 << 16


def each_copy(rows: DataFrame) -> DataFrame:
    """Every row as often as its column ``copies`` says, numbered from 1 in ``copy``; in parts of COPIES, however many they are."""
    parts = rows.withColumn("__part", F.explode(F.sequence(F.lit(0), F.floor((F.col("copies") - 1) / COPIES))))
    last = F.least("copies", (F.col("__part") + 1) * COPIES)
    return parts.withColumn("copy", F.explode(F.sequence(F.col("__part") * COPIES + 1, last))).drop("__part")


def _hook(edges: DataFrame) -> DataFrame:
    """One round: every node hangs its neighbours, then its smaller neighbours, on the smallest one it knows."""
    both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    low = both.groupBy("u").agg(F.min("v").alias("m"))
    wide = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.least("u", "m").alias("v")).distinct()
    low = wide.groupBy("u").agg(F.min("v").alias("m"))
    small = wide.join(low, "u")
    return small.where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(low.select("u", F.col("m").alias("v"))).distinct()


def connected_components(edges: DataFrame, max_rounds: int = 60, into: Steps | None = None) -> DataFrame:
    """(node, component) for every node of ``edges``, the component being its smallest node.

    ``edges`` has two columns of one ordered type; self links and nulls are ignored, direction and repeats do not matter.
    Each round is written to the shared folder and the one before it deleted; nothing but two counters reaches the driver.  Hot
    nodes are joined, never gathered, so the adaptive planner may split them.  Raises if ``max_rounds`` rounds do not settle
    the labels.  The last round stays, and ``into`` is told where.
    """
    a, b = edges.columns
    e = edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u != v").distinct()
    steps = Steps(edges.sparkSession)
    e = steps.write(e, "links")
    seen = None
    for _ in range(max_rounds):
        state = e.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first()
        if state[0] == 0 or state == seen:
            if into is not None:
                into.paths += steps.paths
            roots = e.select(F.col("v").alias("node")).distinct().select("node", F.col("node").alias("component"))
            return e.select(F.col("u").alias("node"), F.col("v").alias("component")).union(roots)
        seen = state
        e = steps.write(_hook(e), "links")
        steps.drop(but_last=1)
    raise RuntimeError(f"connected components did not settle in {max_rounds} rounds")
