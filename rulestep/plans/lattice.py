"""The search lattice as DataFrames of (rhs, x): x is the mask of the precondition.

An evaluated node carries ``conf``, its confidence in whole ppm, and ``m``, the
highest confidence among its proper subsets, which is handed down one level at
a time by an equi-join on the immediate subsets.  What is open, what is a rule
and what neither at given thresholds are then filters on one row:

* open: supp >= sigma, conf < delta, m < delta;
* minimal rule: supp >= sigma, conf >= delta, m < delta.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from rulestep.model import PredicateSpace, Thresholds, conf_ppm, frequent


def pool_frame(spark: SparkSession, space: PredicateSpace) -> DataFrame:
    """(rhs, bit): one row for each predicate of each target's pool; metadata."""
    return spark.createDataFrame([(t, 1 << p) for t, pool in space.pools.items() for p in pool], "rhs int, bit bigint")


def roots(spark: SparkSession, space: PredicateSpace) -> DataFrame:
    return spark.createDataFrame([(t, 0, 0, -1) for t in space.targets], "rhs int, x bigint, level int, m int")


def bits(x: Column, width: int) -> Column:
    """The single bits of a mask, lowest first."""
    each = F.array(*[F.lit(1 << i).cast("bigint") for i in range(width)])
    return F.filter(each, lambda b: x.bitwiseAND(b) != 0)


def rated(counted: DataFrame) -> DataFrame:
    return counted.withColumn("conf", conf_ppm())


def children(open_new: DataFrame, pool: DataFrame) -> DataFrame:
    """Immediate supersets of ``open_new`` inside the pools, distinct."""
    grown = open_new.select("rhs", "x", "level").join(F.broadcast(pool), "rhs").where(F.col("x").bitwiseAND(F.col("bit")) == 0)
    return grown.select("rhs", F.col("x").bitwiseOR(F.col("bit")).alias("x"), (F.col("level") + 1).alias("level")).distinct()


def joint_children(nodes: DataFrame, space: PredicateSpace, thr: Thresholds, levels: list[int] | None = None) -> DataFrame:
    """(rhs, x, level, m) of the sets whose immediate subsets are all open, one of them fresh (``_f``), and that are not in ``nodes``.

    Open nodes on ``levels`` offer their supersets, and nodes a level above name
    themselves; a set is whole when it was offered once for each of its
    predicates.  One aggregation over one scan, no join.  ``levels=None``: all
    of ``nodes`` are of one level, so none of their supersets is among them.
    """
    width = len(space.predicates)
    pool = F.element_at(F.create_map(*[F.lit(v) for t in space.targets for v in (t, space.pool_mask(t))]), F.col("rhs")).cast("bigint")
    free = bits(pool.bitwiseAND(F.bitwise_not(F.col("x"))), width)
    offers = F.transform(free, lambda b: F.struct(F.col("x").bitwiseOR(b).alias("x"), (F.col("level") + 1).alias("level"), F.greatest("m", "conf").alias("m"), F.col("_f").alias("_f"), F.lit(False).alias("_own")))
    if levels is not None:
        itself = F.array(F.struct("x", "level", "m", F.lit(False).alias("_f"), F.lit(True).alias("_own")))
        none = F.slice(itself, 1, 0)
        offers = F.concat(F.when(is_open(thr) & F.col("level").isin(levels), offers).otherwise(none), F.when(F.col("level").isin([v + 1 for v in levels]), itself).otherwise(none))
        nodes = nodes.where(F.col("level").isin(sorted({*levels, *[v + 1 for v in levels]})))
    else:
        nodes = nodes.where(is_open(thr))
    up = nodes.select("rhs", F.explode(offers).alias("_u")).select("rhs", "_u.*")
    sets = up.groupBy("rhs", "x", "level").agg(F.max("m").alias("m"), F.count(F.lit(1)).alias("_n"), F.bool_or("_f").alias("_f"), F.bool_or("_own").alias("_own"))
    return sets.where((F.col("_n") == F.col("level")) & F.col("_f") & ~F.col("_own")).select("rhs", "x", "level", "m")


def subset_view(candidates: DataFrame, nodes: DataFrame, is_open: Column, width: int) -> DataFrame:
    """Candidates with m, from their evaluated immediate subsets, and ``_open``, how many of those are open."""
    parts = candidates.select("rhs", "x", "level", F.explode(bits(F.col("x"), width)).alias("_b")).withColumn("_y", F.col("x").bitwiseXOR(F.col("_b")))
    known = nodes.select("rhs", F.col("x").alias("_y"), F.greatest("m", "conf").alias("_m"), is_open.cast("int").alias("_o"))
    return parts.join(known, ["rhs", "_y"]).groupBy("rhs", "x", "level").agg(F.max("_m").alias("m"), F.sum("_o").alias("_open"))


def is_open(thr: Thresholds) -> Column:
    return frequent(thr) & (F.col("conf") < thr.delta_ppm) & (F.col("m") < thr.delta_ppm)


def is_rule(thr: Thresholds) -> Column:
    return frequent(thr) & (F.col("conf") >= thr.delta_ppm) & (F.col("m") < thr.delta_ppm)


def minimal_rules(nodes: DataFrame, thr: Thresholds) -> DataFrame:
    """Rules at ``thr`` among evaluated nodes: frequent, confident, no confident proper subset."""
    return nodes.where(is_rule(thr))


def open_nodes(nodes: DataFrame, thr: Thresholds) -> DataFrame:
    """Evaluated nodes that are frequent and have no confident subset, themselves included."""
    return nodes.where(is_open(thr))


def without_superset_of(nodes: DataFrame, rules: DataFrame, width: int, *, proper: bool = True) -> DataFrame:
    """Nodes that contain no rule of the same target (apart from themselves if ``proper``).

    A rule is filed under its lowest predicate, a node asks under each of its
    own: an equi-join on (target, predicate) with the containment as residual.
    """
    low = lambda x: x.bitwiseAND(-x)
    filed = rules.select(F.col("rhs").alias("_rhs"), F.col("x").alias("_x"), low(F.col("x")).alias("_low")).distinct()
    asks = nodes.select("rhs", "x", F.explode(F.concat(F.array(F.lit(0).cast("bigint")), bits(F.col("x"), width))).alias("_b"))
    holds = (F.col("rhs") == F.col("_rhs")) & (F.col("_b") == F.col("_low")) & (F.col("x").bitwiseAND(F.col("_x")) == F.col("_x"))
    if proper:
        holds = holds & (F.col("x") != F.col("_x"))
    bad = asks.join(filed, holds, "left_semi").select("rhs", "x").distinct()
    return nodes.join(bad, ["rhs", "x"], "left_anti")


def contained_in(rules: DataFrame, nodes: DataFrame, width: int) -> DataFrame:
    """Rules (rhs, x) that some of ``nodes`` of the same target contains."""
    asks = nodes.select(F.col("rhs").alias("_rhs"), F.col("x").alias("_y"), F.explode(F.concat(F.array(F.lit(0).cast("bigint")), bits(F.col("x"), width))).alias("_b"))
    low = F.col("x").bitwiseAND(-F.col("x"))
    return rules.join(asks, (F.col("rhs") == F.col("_rhs")) & (low == F.col("_b")) & (F.col("_y").bitwiseAND(F.col("x")) == F.col("x")), "left_semi").select("rhs", "x").distinct()
