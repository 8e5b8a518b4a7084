"""Schedules of thresholds, and the search for a set of wanted rules."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulestep.model import PPM, MinerState, PredicateSpace, Thresholds
from rulestep.operators.batch import LevelwiseMiner
from rulestep.operators.steps import JointStep


def sigma_max(spark: SparkSession, counter, space: PredicateSpace) -> int:
    """Highest support of a single predicate of any pool or target."""
    used = sorted({p for t, pool in space.pools.items() for p in (t, *pool)})
    alone = spark.createDataFrame([(p, 0, 0) for p in used], "rhs int, x bigint, level int")
    return int(counter.count(alone).agg(F.max("supp")).first()[0])


def schedule_small_delay(start: int, delta_ppm: int, n: int, *, factor: float = 0.1, rise_ppm: int = 50_000) -> list[Thresholds]:
    """From the highest support and the lowest acceptable confidence: support falls while confidence rises."""
    return [Thresholds(max(1, round(start * factor**i)), min(PPM, delta_ppm + i * rise_ppm)) for i in range(n)]


def schedule_best_first(start: int, n: int, *, factor: float = 0.3, fall_ppm: int = 25_000) -> list[Thresholds]:
    """From the highest support and confidence 1: both fall, the strongest rules come first."""
    return [Thresholds(max(1, round(start * factor**i)), max(0, PPM - i * fall_ppm)) for i in range(n)]


def run_until_golden(miner: LevelwiseMiner, schedule: list[Thresholds], golden: DataFrame) -> tuple[list[dict], DataFrame]:
    """Walks the schedule on one state until every golden rule (rhs, x) was found; a report row per iteration, and the golden rules found."""
    report, state, seen, want = [], None, None, golden.select("rhs", "x").distinct()
    for i, thr in enumerate(schedule):
        began = time.time()
        state = miner.run(thr) if state is None else JointStep(state).run(thr)[1]
        rules = state.rules.select("rhs", "x")
        seen = rules if seen is None else seen.union(rules)
        missing = want.join(seen, ["rhs", "x"], "left_anti").count()
        report.append({"iteration": i + 1, "sigma": thr.sigma, "delta_ppm": thr.delta_ppm, "missing": missing, "seconds": time.time() - began})
        if not missing:
            break
    return report, want.join(seen.distinct(), ["rhs", "x"], "left_semi")
