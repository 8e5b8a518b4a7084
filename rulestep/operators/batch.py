"""Level-wise batch mining of minimal rules."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulestep.model import MinerState, PredicateSpace, Thresholds
from rulestep.operators.storage import held
from rulestep.plans import lattice

NODE = ["rhs", "x", "level", "supp", "xsupp", "conf", "m"]


def evaluate(counter, candidates: DataFrame) -> DataFrame:
    """Counts of candidates (rhs, x, level, m), stored."""
    return held(lattice.rated(counter.count(candidates)).select(*NODE))


def grow(spark: SparkSession, space: PredicateSpace, thr: Thresholds, counter, known: DataFrame | None = None, before: Thresholds | None = None, *, generation: str = "all") -> tuple[DataFrame | None, dict]:
    """Evaluates all nodes that become reachable at ``thr``; returns the new ones.

    ``known`` are the nodes evaluated up to thresholds ``before``; those open now
    and not then are where growth starts.  ``generation='all'`` asks that every
    immediate subset is open, ``'any'`` that one is (from scratch only; more
    nodes, same rules).  One job per round for all targets together; a round
    that opens no node is the last.
    """
    width, added, rounds, evaluated = len(space.predicates), [], 0, 0
    if known is None:
        added, evaluated = [evaluate(counter, lattice.roots(spark, space))], len(space.targets)
    # at most one entry for each predicate
    first = added[0].where(lattice.is_open(thr)) if known is None else known.where(lattice.is_open(thr) & ~lattice.is_open(before))
    levels = sorted(r["level"] for r in first.select("level").distinct().collect())
    while levels:
        rounds += 1
        if generation == "any":
            every = _union(added)
            cand = lattice.children(added[-1].where(lattice.is_open(thr)), lattice.pool_frame(spark, space)).join(every.select("rhs", "x"), ["rhs", "x"], "left_anti")
            # what holds a confident node is cut, and may be missing below a later candidate
            cand = lattice.without_superset_of(cand, every.where(F.col("conf") >= thr.delta_ppm), width)
            cand = lattice.subset_view(cand, every, lattice.is_open(thr), width).drop("_open")
        elif known is None:
            cand = lattice.joint_children(added[-1].withColumn("_f", F.lit(True)), space, thr)
        else:
            fresh = ~lattice.is_open(before) if not added else F.lit(False)
            parts = [known.withColumn("_f", fresh), *[a.withColumn("_f", F.lit(i == len(added))) for i, a in enumerate(added, 1)]]
            cand = lattice.joint_children(_union(parts), space, thr, levels)
        new = evaluate(counter, cand)
        seen = new.agg(F.count(F.lit(1)).alias("n"), F.collect_set(F.when(lattice.is_open(thr), F.col("level"))).alias("levels")).first()
        levels = sorted(seen["levels"])
        evaluated += seen["n"]
        if seen["n"]:
            added.append(new)
    return (_union(added) if added else None), {"rounds": rounds, "evaluated": evaluated}


def _union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


class LevelwiseMiner:
    """Batch miner: all minimal rules at given thresholds."""

    def __init__(self, spark: SparkSession, space: PredicateSpace, counter, *, generation: str = "all"):
        self.spark, self.space, self.counter, self.generation = spark, space, counter, generation

    def run(self, thr: Thresholds) -> MinerState:
        nodes, log = grow(self.spark, self.space, thr, self.counter, generation=self.generation)
        return MinerState(self.space, thr, nodes, lattice.minimal_rules(nodes, thr), self.counter, log)


def rule_table(state: MinerState) -> DataFrame:
    """Rules as (rhs, x as predicate numbers, supp, xsupp): whole numbers and text only."""
    return state.rules.select("rhs", pid_list(F.col("x"), len(state.space.predicates)).alias("x"), "supp", "xsupp")


def pid_list(x, width: int):
    """The predicate numbers of a mask, ascending, joined by commas."""
    return F.array_join(F.filter(F.array(*[F.when(x.bitwiseAND(F.lit(1 << i)) != 0, F.lit(str(i))) for i in range(width)]), lambda v: v.isNotNull()), ",")
