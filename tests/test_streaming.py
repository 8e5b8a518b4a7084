import pytest
from pyspark.sql import functions as F

from rulestep.model import Thresholds
from rulestep.operators.batch import LevelwiseMiner
from rulestep.operators.steps import apply_delta
from rulestep.plans.evidence import EvidenceCounter
from rulestep.queries import GEO
from rulestep.sources import catalog as cat
from rulestep.streaming import streams

SF = "/root/testdata/sf0.001"


def finish(query):
    query.processAllAvailable()
    query.stop()


def test_threshold_changes(spark, tmp_path):
    space = GEO.only(1)
    counter = EvidenceCounter.build(cat.view(spark, SF, "geo"), space)
    start = LevelwiseMiner(spark, space, counter).run(Thresholds(230, 750_000))
    src, states, seen = str(tmp_path / "in"), str(tmp_path / "states"), []
    kinds = "seq int, sigma bigint, delta_ppm int"
    change = lambda *rows: spark.createDataFrame(list(rows), kinds).coalesce(1).write.mode("append").json(src)
    run = lambda sink: streams.threshold_changes(spark.readStream.schema(kinds).json(src), start, sink, str(tmp_path / "cp"), states)
    change((1, 23, 750_000), (2, 23, 900_000))
    finish(run(lambda seq, d, st: seen.append((seq, d, st))))
    # the query is started again, by a process that knows the first state only, and its sink fails once
    change((3, 230, 600_000))
    q = run(lambda seq, d, st: 1 / 0)
    with pytest.raises(Exception):
        q.processAllAvailable()
    finish(run(lambda seq, d, st: seen.append((seq, d, st))))
    assert [s for s, _, _ in seen] == [1, 2, 3]
    rules = start.rules
    for _, d, st in seen:
        rules = apply_delta(rules, d)
        fresh = LevelwiseMiner(spark, space, counter).run(st.thresholds).rules
        assert {r.x for r in rules.select("x").collect()} == {r.x for r in fresh.select("x").collect()}


def test_windows_of_violations(spark, tmp_path):
    events = cat.table(spark, SF, "events").orderBy("ts")
    src = str(tmp_path / "in")
    events.repartitionByRange(4, "ts").write.parquet(src)
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(src)
    out = streams.violations(stream, "event_type = 'purchase'", "value >= 50", "ts")
    q = out.writeStream.outputMode("complete").format("memory").queryName("bad_windows").option("checkpointLocation", str(tmp_path / "cp")).start()
    finish(q)
    batch = streams.violations(events, "event_type = 'purchase'", "value >= 50", "ts")
    assert sorted(map(tuple, spark.table("bad_windows").collect())) == sorted(map(tuple, batch.collect()))


def test_streaming_windows_equal_batch(spark, tmp_path):
    events = cat.table(spark, SF, "events")
    src = str(tmp_path / "in")
    events.write.parquet(src)
    for i, f in enumerate([lambda d: streams.tumbling(d, "ts", "1 hour", ["event_type"]), lambda d: streams.sliding(d, "ts", "2 hours", "1 hour")]):
        q = f(spark.readStream.schema(events.schema).parquet(src)).writeStream.outputMode("complete").format("memory").queryName(f"win{i}").option("checkpointLocation", str(tmp_path / f"cp{i}")).start()
        finish(q)
        assert sorted(map(tuple, spark.table(f"win{i}").collect())) == sorted(map(tuple, f(events).collect()))


def test_reference_relation(spark, tmp_path):
    src = str(tmp_path / "in")
    cat.table(spark, SF, "orders").select(F.col("o_custkey").alias("c_custkey"), "o_orderkey", "o_orderstatus").write.parquet(src)
    stream = spark.readStream.schema("c_custkey bigint, o_orderkey bigint, o_orderstatus string").parquet(src)
    out = streams.enriched_violations(stream, cat.table(spark, SF, "customer"), "c_custkey", "o_orderstatus = 'F'", "c_acctbal > 0")
    q = out.select("o_orderkey").writeStream.format("memory").queryName("poor").option("checkpointLocation", str(tmp_path / "cp")).start()
    finish(q)
    want = cat.table(spark, SF, "orders").join(cat.table(spark, SF, "customer"), F.col("o_custkey") == F.col("c_custkey")).where("o_orderstatus = 'F' AND NOT (c_acctbal > 0)").count()
    assert spark.table("poor").count() == want
