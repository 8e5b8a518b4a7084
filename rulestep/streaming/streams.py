"""Streams: changes of thresholds, and violations of rules by arriving rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulestep.model import MinerState, Thresholds
from rulestep.operators import state as versions
from rulestep.operators.steps import JointStep


def tumbling(df: DataFrame, ts: str, width: str, by: list[str] = ()) -> DataFrame:
    return df.groupBy(F.window(ts, width).alias("w"), *by).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("string").alias("start"), *by, "n")


def sliding(df: DataFrame, ts: str, width: str, slide: str) -> DataFrame:
    return df.groupBy(F.window(ts, width, slide).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("string").alias("start"), "n")


def sessions(df: DataFrame, ts: str, gap: str, by: str) -> DataFrame:
    return df.groupBy(F.session_window(ts, gap).alias("w"), by).agg(F.count(F.lit(1)).alias("n")).select(by, F.col("w.start").cast("string").alias("start"), "n")


def threshold_changes(changes: DataFrame, state: MinerState, sink: Callable[[int, DataFrame, MinerState], None], checkpoint: str, states: str):
    """Applies a stream of (seq, sigma, delta_ppm) in order and hands each change set to ``sink``.

    The state before batch n is stored in the folder ``states`` as version n, so
    a query that is started again goes on from there, whatever process it runs
    in.  A batch whose result is stored is not run again; one that failed on the
    way is, from the same state, and its sink sees the same (seq, delta) again.
    """
    spark, space, counter = state.nodes.sparkSession, state.space, state.counter
    if not versions.stored(spark, states):
        versions.save(state, states, 0)

    def on_batch(batch: DataFrame, batch_id: int) -> None:
        if batch_id + 1 in versions.stored(spark, states):
            return
        now = versions.load(spark, states, space, counter, version=batch_id)
        for r in batch.orderBy("seq").collect():  # thresholds only: a few rows
            delta, now = JointStep(now).run(Thresholds(r["sigma"], r["delta_ppm"]))
            sink(r["seq"], delta, now)
        versions.save(now, states, batch_id + 1)

    return changes.writeStream.foreachBatch(on_batch).option("checkpointLocation", checkpoint).start()


def violations(stream: DataFrame, condition: str, target: str, ts: str, watermark: str = "10 minutes", width: str = "1 hour") -> DataFrame:
    """Per window, rows that satisfy ``condition`` and fail ``target``; rows later than the watermark are dropped."""
    bad = F.expr(condition) & ~F.coalesce(F.expr(target), F.lit(False))
    timed = stream.withColumn(ts, F.col(ts).cast("timestamp"))  # event time needs a zone
    return timed.withWatermark(ts, watermark).where(bad).groupBy(F.window(ts, width).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


def enriched_violations(stream: DataFrame, static: DataFrame, on: str, condition: str, target: str) -> DataFrame:
    """Stream-static form: arriving rows are joined with a reference relation before the rule is tested."""
    bad = F.expr(condition) & ~F.coalesce(F.expr(target), F.lit(False))
    return stream.join(static, on).where(bad)
