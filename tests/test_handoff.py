"""Splits, channels, the log, streams, and equality of the approaches."""

import itertools
import os

import pytest
from pyspark.sql import functions as F

from featurebridge import baselines, metrics
from featurebridge import streaming as st
from featurebridge import workloads as w
from featurebridge.handoff import channels, coordinator, log, splits
from featurebridge.sources import load, read_jdbc, read_libsvm, read_rows, read_text_rows, scratch_path, write_libsvm, write_rows, write_text_rows


@pytest.mark.parametrize("n, m", [(1, 1), (2, 4), (3, 7), (4, 10), (5, 5)])
def test_split_plan(n, m):
    plan = splits.plan_splits(n, m=m)
    sizes = [len(list(g)) for _, g in itertools.groupby(plan, key=lambda r: r[1])]
    assert [r[0] for r in plan] == list(range(m)) and sum(sizes) == m and len(sizes) == n and max(sizes) - min(sizes) <= 1
    with pytest.raises(ValueError):
        splits.plan_splits(n, m=n - 1)


def test_dealing_is_even(spark, sf):
    stats = splits.channel_stats(w._deal(spark, sf)).collect()
    assert all(r.most - r.least <= 1 for r in stats) and len(stats) == 4


def test_dealing_needs_no_task_a_producer(spark):
    """One producer with all rows: they are sorted in ranges, and numbered without a gap."""
    rows = spark.range(5000, numPartitions=4).withColumn("v", F.pmod(F.xxhash64("id"), F.lit(97)))
    dealt = splits.deal(rows, 1, 3, F.lit(0), [F.col("v"), F.col("id")])
    assert dealt.columns == ["id", "v", "producer", "seq", "channel"]
    got = dealt.orderBy("seq").collect()
    assert [r.seq for r in got] == list(range(5000)) and [(r.v, r.id) for r in got] == sorted((r.v, r.id) for r in got)
    tasks = dealt.groupBy(F.spark_partition_id()).count().collect()
    assert max(r["count"] for r in tasks) < 4500


@pytest.mark.parametrize("k, m", [(3, None), (None, 10), (None, 4), (None, None)])
def test_splits_of_a_tables_producers(spark, sf, k, m):
    """The plan over the producers of a table is that over as many numbered ones, and it reads the table."""
    made = splits.split_rows(w._producers(spark, sf, "location", "worker-"), k, m)
    assert sorted(map(tuple, made.collect())) == splits.plan_splits(4, k, m)
    assert metrics.planned_scans(made) > 0
    with pytest.raises(Exception, match="split of its own"):
        splits.split_rows(w._producers(spark, sf, "location", "worker-"), m=3).collect()


@pytest.mark.parametrize("name", ["split_plan", "split_plan_uneven", "match_workers"])
def test_split_queries_read_a_table(spark, sf, name):
    assert any("lineitem" in f for f in w.QUERIES[name](spark, sf).inputFiles())


def test_match_prefers_the_same_machine():
    hosts = {0: "a", 1: "b", 2: "c"}
    groups = splits.match_local(hosts, {0: "b", 1: "c", 2: "a", 3: "a", 4: "x", 5: "b"}, [2, 2, 2])
    assert groups == {0: [2, 3], 1: [0, 5], 2: [1, 4]}
    assert splits.match_local({1: "b"}, {0: "a", 1: "b", 2: "b"}, [1, 2]) == {0: [0], 1: [1, 2]}
    assert splits.match_local({}, {0: "a", 1: "a", 2: "a"}, [2, 1]) == {0: [0, 1], 1: [2]}


SPECS = [
    channels.HandoffSpec(2, 2),
    channels.HandoffSpec(2, m=3, block_rows=7, send_bytes=1, recv_bytes=1, receive_delay_s=0.01),
    channels.HandoffSpec(1, 1, spill="block", block_rows=50, send_bytes=1, recv_bytes=1, receive_delay_s=0.01),
]


@pytest.mark.parametrize("spec", SPECS)
def test_channels_conserve_rows(spark, sf, spec):
    df = load(spark, sf, "orders").select("o_orderkey", "o_totalprice", "o_orderstatus", "o_orderdate").repartition(5)
    got, stats, learned = channels.send(df, spec)
    assert learned is None and got.exceptAll(df).count() == 0 and got.count() == df.count() == sum(r.n_rows for r in stats)
    if spec.receive_delay_s and spec.spill == "disk":
        assert sum(r.spilled_bytes for r in stats) > 0 == sum(r.blocked_ms for r in stats)
    if spec.spill == "block":
        assert sum(r.blocked_ms for r in stats) > 0 == sum(r.spilled_bytes for r in stats)
    assert channels.local_fraction(stats) == 1 and len(stats) == spec.consumers and all((r.sent_bytes > 0) == (r.n_rows > 0) for r in stats)
    for _, own in itertools.groupby(stats, key=lambda r: r.producer):
        blocks = [r.blocks for r in own]
        assert max(blocks) - min(blocks) <= 1
    got.unpersist()


def test_channels_of_few_partitions(spark):
    """Fewer partitions than producers, and none: consumers without a producer end."""
    empty, stats, _ = channels.send(spark.createDataFrame([], "a int"), channels.HandoffSpec(2, 1))
    assert empty.count() == 0 == sum(r.n_rows for r in stats) and empty.columns == ["a"]
    got, stats, _ = channels.send(spark.range(0, 100, 1, 1), channels.HandoffSpec(2, 2))
    assert got.count() == 100 and {r.producer for r in stats} == {0}


def test_no_exchange_before_the_channels(spark, sf):
    """Producers are the plan's own last tasks."""
    df = load(spark, sf, "orders").select("o_orderkey")
    sent = df.coalesce(2).mapInArrow(channels.producer_task(("h", 1), channels.HandoffSpec(2, 2)), channels.STATS)
    assert metrics.exchanges(sent) == 0


def test_too_few_slots(spark):
    with pytest.raises(ValueError, match="slots"):
        channels.send(spark.range(3), channels.HandoffSpec(20, 20))


def test_the_channel_query_uses_channels(spark, sf, monkeypatch):
    """Neither the log nor a file nor the plan itself stands in for the channels, with the four slots of a small session too."""
    sent = []
    whole = channels.send

    def watched(df, spec=channels.HandoffSpec(), *more):
        got = whole(df, spec, *more)
        sent.append((spec, got.stats))
        return got

    def never(*_, **__):
        raise AssertionError("not the channels")

    monkeypatch.setattr(w, "send", watched)
    monkeypatch.setattr(log, "write_epoch", never)
    monkeypatch.setattr(channels.HandoffSpec, "fitting", classmethod(lambda cls, spark, **more: cls(n=1, k=2, **more)))
    rows = w.QUERIES["approach_channels_b"](spark, sf)
    (spec, stats), n = sent[0], rows.count()
    assert spec.n + spec.consumers <= 4 and n == sum(r.n_rows for r in stats) > 0 and sum(r.blocks for r in stats) > 1


def test_from_query_to_learner(spark, sf):
    """The rewriter appends hand-off and learner; the coordinator launches it by the name and arguments the producers pass."""
    from featurebridge.plans import pipeline

    w.prep(spark, sf, "b")
    made = pipeline.build(spark, w.PREP["b"], w.SVM, handoff=channels.HandoffSpec(2, 2), learner="class_means", args={"label": "l_linestatus"})
    plain = pipeline.build(spark, w.PREP["b"], w.SVM, learner="class_means", args={"label": "l_linestatus"})
    assert "coordinator" in made.steps[-1] and "driver" in plain.steps[-1]
    key = lambda r: r.label
    assert sorted(made.learned.collect(), key=key) == sorted(plain.learned.collect(), key=key) and sum(r.n_rows for r in made.learned.collect()) == made.df.count()
    with pytest.raises(KeyError):
        pipeline.build(spark, w.PREP["b"], w.SVM, handoff=channels.HandoffSpec(2, 2), learner="nobody")
    with pytest.raises(Exception, match="nowhere"):  # a learner that fails ends the hand-off with its own error
        channels.send(spark.range(10), channels.HandoffSpec(1, 1), "class_means", {"label": "nowhere"})


RETRIED = """
import sys, os
sys.path.insert(0, {root!r}); os.environ["PYTHONPATH"] = {root!r}
from pyspark import TaskContext
from pyspark.sql import SparkSession
from featurebridge.handoff import channels
spark = SparkSession.builder.master("local[8, 4]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "4").getOrCreate()
spark.sparkContext.setLogLevel("OFF")

def flaky(batches):
    task = TaskContext.get()
    for k, b in enumerate(batches):
        yield b
        if task.partitionId() == 1 and task.attemptNumber() < 2 and k == 1:
            raise RuntimeError("lost")

df = spark.range(0, 40000, 1, 2).mapInArrow(flaky, "id long")
spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "1000")
got, stats, _ = channels.send(df, channels.HandoffSpec(2, 2, block_rows=100))
print("ROWS", got.count(), got.distinct().count(), sorted((r.producer, r.attempt) for r in stats))
"""


def test_a_failed_producer_restarts_with_its_consumers():
    """The producer's and its consumers' tasks run again, the other group's don't; every row arrives once."""
    import subprocess
    import sys
    from pathlib import Path

    root = str(Path(__file__).resolve().parent.parent)
    out = subprocess.run([sys.executable, "-c", RETRIED.format(root=root)], capture_output=True, text=True, timeout=240)
    assert "ROWS 40000 40000 [(0, 0), (0, 0), (1, 2), (1, 2)]" in out.stdout, out.stderr[-2000:]


def test_a_lost_hand_off_runs_again(spark):
    """Where tasks aren't retried the whole unit fails, and ``recover`` runs it again."""
    mark = scratch_path(spark, "mark").removeprefix("file://")

    def once(batches):
        for b in batches:
            yield b
        if not os.path.exists(mark):
            os.makedirs(mark)
            raise RuntimeError("lost")

    df = spark.range(0, 1000, 1, 2).mapInArrow(once, "id long")
    with pytest.raises(Exception, match="lost"):
        channels.send(df, channels.HandoffSpec(1, 2))
    os.rmdir(mark)
    got, _, _ = channels.recover(spark, df, channels.HandoffSpec(1, 2))
    assert got.distinct().count() == got.count() == 1000


def test_block_queue():
    import threading

    q = channels.BlockQueue(10, spill=True)
    blocks = [bytes([k]) * (k % 7 + 1) for k in range(50)]
    for b in blocks[:30]:
        q.put(b)
    assert q.held <= 10 and q.spilled > 0
    got = [q.get() for _ in range(20)]
    for b in blocks[30:]:
        q.put(b)
    q.close()
    while (b := q.get()) is not None:
        got.append(b)
    assert got == blocks
    q = channels.BlockQueue(10, spill=False)
    q.put(b"x" * 99)  # one block always passes
    t = threading.Thread(target=q.put, args=(b"y",))
    t.start()
    assert q.get() == b"x" * 99 and q.get() == b"y"
    t.join()
    q.put(b"z" * 10)
    threading.Timer(0.1, q.fail, [ConnectionError("gone")]).start()
    with pytest.raises(ConnectionError):
        q.put(b"more")


def test_coordinator_restart_and_refusal(tmp_path):
    import threading

    launched = []
    c = coordinator.Coordinator(2, 4, lambda name, args: launched.append((name, args)), wait_s=5, grace_s=0.1)
    ask = lambda **told: coordinator.ask(c.address, **told)
    try:
        with pytest.raises(RuntimeError, match="announced"):
            ask(what="producer", id=0, attempt=0, address="x", of=3)
        for s in range(4):
            threading.Timer(0.2, lambda s=s: ask(what="consumer", split=s, host="ab"[s % 2], port=s)).start()
        told = [None, None]

        def produce(p):
            told[p] = ask(what="producer", id=p, attempt=0, address="ab"[p], of=2, learner="svm_sgd", args={"iterations": 3})

        both = [threading.Thread(target=produce, args=(p,)) for p in (0, 1)]
        [t.start() for t in both]
        [t.join() for t in both]
        assert told[0] == {"consumers": [["a", 0], ["a", 2]], "splits": [0, 2]} and told[1]["splits"] == [1, 3]
        assert launched == [("svm_sgd", {"iterations": 3})]
        with pytest.raises(RuntimeError, match="different learners"):
            ask(what="producer", id=1, attempt=1, address="b", of=2, learner="other", args={})
        # a producer that registers again waits for its consumers' new registrations, not for those of others
        c.wait_s = 0.3
        with pytest.raises(RuntimeError, match="in time"):
            ask(what="producer", id=1, attempt=1, address="b", of=2, learner="svm_sgd", args={"iterations": 3})
        for s in (1, 3):
            ask(what="consumer", split=s, host="b", port=10 + s)
        assert ask(what="producer", id=1, attempt=2, address="b", of=2, learner="svm_sgd", args={"iterations": 3})["consumers"] == [["b", 11], ["b", 13]]
        assert c.restart_unit(1) == [1, 3] and 3 not in c.consumers and 0 in c.consumers
        c.save(str(tmp_path / "state"))
        d = coordinator.Coordinator(2, 4, lambda *_: None)
        d.load(str(tmp_path / "state"))
        assert (d.producers, d.consumers, d.groups, d.used, d.launched, d.learner) == (c.producers, c.consumers, c.groups, c.used, c.launched, c.learner)
        d.close()
        c.fail("gone")
        with pytest.raises(RuntimeError, match="gone"):
            ask(what="waiting", split=0)
    finally:
        c.close()


def test_log_replay(spark, sf):
    rows = load(spark, sf, "events").select("event_id", "value").withColumn("producer", F.pmod("event_id", F.lit(3))).withColumn("seq", F.col("event_id"))
    path = scratch_path(spark, "log")
    for epoch, part in ((1, rows), (2, rows.where("producer = 1")), (3, rows.where("producer = 1 AND seq % 2 = 0"))):
        log.write_epoch(part, path, epoch)
    once = log.read_once(spark, path).select("event_id", "value")
    assert once.exceptAll(rows.select("event_id", "value")).count() == 0 and once.count() == rows.count()


def test_three_approaches_agree(spark, sf):
    w.prep(spark, sf, "b")
    ways = (baselines.staged_files, baselines.in_engine_files, baselines.streamed, lambda *a: baselines.streamed(*a, fused=True), baselines.single_node)
    made = [f(spark, w.PREP["b"], w.SVM) for f in ways]
    first = made[0][0]
    for df, cost in made:
        assert df.exceptAll(first).count() == 0 == first.exceptAll(df).count() and cost.end_to_end > 0
    assert [c.hops for _, c in made] == [2, 1, 0, 0, 4] and made[0][1].staged_bytes > made[1][1].staged_bytes > made[2][1].staged_bytes == 0
    assert metrics.speed_up(made[0][1], made[2][1]) > 0


def test_single_node_holds_no_rows_on_the_driver(spark, monkeypatch):
    """Rows stay in the one task, whatever their number; nulls of a coded column drop the row, as in the engine."""
    monkeypatch.setattr(type(spark.range(1)), "toPandas", lambda self: pytest.fail("rows on the driver"))
    sql = "SELECT id, CASE id % 4 WHEN 0 THEN NULL WHEN 1 THEN 'x' WHEN 2 THEN 'z' ELSE 'y' END AS v, CASE WHEN id % 3 = 0 THEN 'p' ELSE 'q' END AS u FROM range(30000)"
    spec = w.TransformSpec({"v": "dummy", "u": "recode"})
    df, cost = baselines.single_node(spark, sql, spec)
    want = baselines.in_engine_files(spark, sql, spec)[0]
    assert df.columns == want.columns and df.count() == 22500 and cost.hops == 4
    assert df.exceptAll(want).count() == 0 == want.exceptAll(df).count()


def test_training_run_and_limits(spark, sf, monkeypatch):
    w.prep(spark, sf, "b")
    report, cost = baselines.training_run(spark, w.PREP["b"], w.SVM, label="l_linestatus")
    assert list(cost.seconds) == ["input", "train"] and report.first().n_rows > 0
    monkeypatch.setattr(baselines, "MOST_SINGLE_NODE_BYTES", 10)
    with pytest.raises(ValueError, match="too many"):
        baselines.single_node(spark, w.PREP["b"], w.SVM)
    modes = baselines.reuse_modes(spark, w.PREP["b"], w.FOLLOW["full_b"], w.SVM, w._STATUS)
    rows = [sorted(map(tuple, df.collect())) for df, _, _ in modes.values()]
    assert rows[0] == rows[1] == rows[2] and all("handed over" in steps[-1] for _, _, steps in modes.values())


def test_external_table(spark):
    """The embedded engine that comes with Spark, read in ranges side by side."""
    url = "jdbc:derby:memory:bridge;create=true"
    spark.range(100).select(F.col("id").cast("int").alias("ID"), F.concat(F.lit("v"), "id").alias("V")).write.jdbc(url, "ROWS_HERE", properties={"driver": "org.apache.derby.iapi.jdbc.AutoloadedDriver"})
    got = read_jdbc(spark, url, "ROWS_HERE", "ID", 0, 100, 4, driver="org.apache.derby.iapi.jdbc.AutoloadedDriver")
    assert got.rdd.getNumPartitions() == 4 and sorted(r.ID for r in got.collect()) == list(range(100))
    assert "PushedFilters: [*IsNotNull(ID), *GreaterThan(ID,90)]" in got.where("ID > 90")._jdf.queryExecution().executedPlan().toString()


def test_generated_tables(spark):
    carts, users = w.synth(spark, 2000, 300)
    carts.createOrReplaceTempView("carts")
    users.createOrReplaceTempView("users")
    made = w.synth_input(spark, 2000, 300)
    want = carts.join(users, "userid").where("country = 'USA'").count()
    assert made.count() == want > 0 and made.columns == ["age", "gender_1", "gender_2", "amount", "abandoned"]


def test_growing_map_is_stable(spark):
    grown = st.GrowingMap(spark, ["v"], "k")
    batch = lambda *rows: spark.createDataFrame(list(rows), "k int, v string")
    grown.extend(batch((2, "b"), (1, "z"), (3, None)))
    grown.extend(batch((9, "a"), (4, "b")))
    grown.extend(batch((9, "a"), (4, "b")))
    assert {r.col_val: r.code for r in grown.codes().collect()} == {"z": 1, "b": 2, "a": 3}
    grown.MOST_FILES = 4
    for k in range(6):
        grown.extend(batch((20 + k, f"n{k}")))
    again = st.GrowingMap(spark, ["v"], "k", grown.path)
    assert {r.col_val: r.code for r in again.codes().collect()} == {"z": 1, "b": 2, "a": 3} | {f"n{k}": 4 + k for k in range(6)}
    assert again._versions()[-1] > 0 and len(again._versions()) == 1


def test_bounded_replay_of_a_stream(spark, sf):
    rows = load(spark, sf, "events").select("event_id", F.col("ts").cast("timestamp").alias("at")).withColumn("producer", F.pmod("event_id", F.lit(3))).withColumn("seq", F.col("event_id"))
    path, out = scratch_path(spark, "log"), scratch_path(spark, "once")
    log.write_epoch(rows, path, 1)
    log.write_epoch(rows.where("producer = 1"), path, 2)
    log.stream_once(spark, path, "event_id long, at timestamp, producer long, seq long, epoch int", f"{out}.checkpoint", out, "at", "3650 days")
    assert spark.read.parquet(out).count() == rows.count()


def test_late_rows(spark):
    rows = spark.createDataFrame([(1, "2024-01-01 10:00:00"), (2, "2024-01-01 10:30:00"), (3, "2024-01-01 10:25:00"), (4, "2024-01-01 10:05:00")], "event_id int, t string").withColumn("ts", F.to_timestamp("t"))
    on_time, late = st.split_late(spark, rows)
    assert [r.event_id for r in late.collect()] == [4] and on_time.count() == 3


def test_formats(spark, sf, tmp_path):
    df = load(spark, sf, "part").withColumn("p_brand", F.when(F.col("p_size") > 5, F.col("p_brand")))
    write_text_rows(df, str(tmp_path / "t"))
    assert read_text_rows(spark, str(tmp_path / "t"), df.schema).exceptAll(df).count() == 0
    for kind in ("parquet", "orc", "json"):
        write_rows(df, str(tmp_path / kind), kind, sort_by=("p_size",))
        assert read_rows(spark, str(tmp_path / kind), kind, df.schema).exceptAll(df).count() == 0
    from featurebridge import learn

    points = learn.features_vector(spark.createDataFrame([(1.0, 2.0, 0.0)], "label double, a double, b double"))
    write_libsvm(points, str(tmp_path / "s"))
    assert list(read_libsvm(spark, str(tmp_path / "s"), 2).first().features) == [2.0, 0.0]


def test_learners(spark, sf):
    from featurebridge import learn

    assert w.QUERIES["svm_train_b"](spark, sf).count() == 1
    with pytest.raises(ValueError):
        learn.binary_label(spark.range(1), "id", 3)
    with pytest.raises(KeyError):
        learn.run("rm -rf", spark.range(1))
