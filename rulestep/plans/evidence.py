"""The evidence table: how many tuple pairs satisfy exactly which predicates.

Rows are first reduced to classes of equal value vectors (one aggregation with
map-side combine).  With few classes, the product of classes is turned into
masks.  Otherwise, and for any order predicate on a column of many values, the
table is derived without any product: ``GroupedCounter`` counts the pairs that
satisfy *at least* the predicates of each set, and inclusion and exclusion over
the supersets leaves those that satisfy exactly them.

Miners count nodes by ``GroupedCounter``; the evidence table serves what needs
the pairs' whole masks (denial constraints) and spaces with several order
predicates in one node.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rulestep.model import PredicateSpace
from rulestep.operators.storage import held
from rulestep.plans.grouped import LONG_ROWS, GroupedCounter
from rulestep.plans.lattice import bits

#: Classes whose product is formed; the broadcast side has no more rows.
MOST_CLASSES = 1000
#: Predicates of a space whose evidence is derived from counts (3^n terms).
MOST_DERIVED = 14
#: Rows of an evidence table that nodes are compared with.
MOST_EVIDENCE = 200_000


def mask_of(space: PredicateSpace, t: str = "t", s: str = "s") -> Column:
    sides = {"t": lambda a: F.col(f"{t}.{a}"), "s": lambda a: F.col(f"{s}.{a}")}
    mask = F.lit(0).cast("bigint")
    for i, p in enumerate(space.predicates):
        mask = mask.bitwiseOR(F.when(p.column(sides), F.lit(1 << i).cast("bigint")).otherwise(F.lit(0).cast("bigint")))
    return mask


def classes(rel: DataFrame, space: PredicateSpace) -> DataFrame:
    return rel.groupBy(*space.attributes).agg(F.count(F.lit(1)).alias("w"))


def _product(c: DataFrame, space: PredicateSpace, pairs: str, kind: str) -> DataFrame:
    a, b = c.alias("t"), c.alias("s")
    same = F.lit(True)
    for x in space.attributes:
        same = same & F.col(f"t.{x}").eqNullSafe(F.col(f"s.{x}"))
    wide = lambda col: F.col(col).cast(kind)
    n = wide("t.w") * wide("s.w") - (F.when(same, wide("t.w")).otherwise(F.lit(0)) if pairs == "ordered" else F.lit(0))
    each = a.join(F.broadcast(b), F.lit(True)).select(mask_of(space).alias("mask"), n.alias("n"))
    return each.groupBy("mask").agg(F.sum("n").cast(kind).alias("pairs")).where("pairs > 0")


def from_counts(counter: GroupedCounter) -> DataFrame:
    """(mask, pairs) by inclusion and exclusion over the counts of all predicate sets."""
    spark, width = counter.rel.sparkSession, len(counter.space.predicates)
    counter.roles()
    counted = counter.count_masks(spark.range(1 << width).select(F.col("id").alias("y")), "y", "n").where("n <> 0")
    # subsets of y, each with the sign of how many predicates it lacks
    with_bit = lambda acc, b: F.transform(acc, lambda t: F.struct(t["mask"].bitwiseOR(b).alias("mask"), t["sign"].alias("sign")))
    without = lambda acc: F.transform(acc, lambda t: F.struct(t["mask"].alias("mask"), (-t["sign"]).alias("sign")))
    start = F.array(F.struct(F.lit(0).cast("bigint").alias("mask"), F.lit(1).alias("sign")))
    terms = F.aggregate(bits(F.col("y"), width), start, lambda acc, b: F.concat(with_bit(acc, b), without(acc)))
    each = counted.select("n", F.explode(terms).alias("_t")).select("_t.mask", (F.col("n") * F.col("_t.sign")).alias("n"))
    return each.groupBy("mask").agg(F.sum("n").cast(dict(counted.dtypes)["n"]).alias("pairs")).where("pairs <> 0")


def evidence(rel: DataFrame, space: PredicateSpace, *, pairs: str = "ordered") -> DataFrame:
    """(mask, pairs): ordered pairs of different rows by the predicates they satisfy.

    ``pairs='all'`` admits a row paired with itself; ``'unordered'`` counts
    each pair once.  That is half of the ordered pairs where no predicate tells
    t from s; otherwise ``row_id`` orders the pair and rows are compared, of
    which there may be ``MOST_CLASSES``.
    """
    if pairs == "unordered" and all(p.op in ("=", "<>") and p.attr == p.attr2 and {p.var, p.var2} == {"t", "s"} for p in space.predicates):
        both = evidence(rel, space)
        kind = dict(both.dtypes)["pairs"]
        return both.withColumn("pairs", F.shiftright("pairs", 1) if kind == "bigint" else (F.col("pairs") / 2).cast(kind))
    if pairs == "unordered":
        if rel.limit(MOST_CLASSES + 1).count() > MOST_CLASSES:
            raise ValueError(f"unordered pairs are compared row by row, for up to {MOST_CLASSES} rows")
        a, b = rel.alias("t"), rel.alias("s")
        return a.join(F.broadcast(b), F.col("t.row_id") < F.col("s.row_id")).groupBy(mask_of(space).alias("mask")).agg(F.count(F.lit(1)).alias("pairs"))
    c = classes(rel, space)
    if c.limit(MOST_CLASSES + 1).count() <= MOST_CLASSES:
        c = held(c.coalesce(1))
        big = int(c.agg(F.coalesce(F.sum("w"), F.lit(0))).first()[0]) > LONG_ROWS
        return _product(c, space, pairs, "decimal(38,0)" if big else "bigint")
    if len(space.predicates) > MOST_DERIVED:
        raise ValueError(f"evidence needs at most {MOST_CLASSES} classes of equal rows or {MOST_DERIVED} predicates; count nodes by GroupedCounter")
    return from_counts(GroupedCounter(rel, space, pairs=pairs))


class EvidenceCounter:
    """Counts nodes from a materialised evidence table of at most ``MOST_EVIDENCE`` rows."""

    def __init__(self, table: DataFrame, rows: int):
        if rows > MOST_EVIDENCE:
            raise ValueError(f"{rows} rows of evidence; count nodes by GroupedCounter")
        self.table, self.rows = table, rows

    @staticmethod
    def build(rel: DataFrame, space: PredicateSpace, *, pairs: str = "ordered") -> EvidenceCounter:
        ev = held(evidence(rel, space, pairs=pairs).coalesce(1))
        return EvidenceCounter(ev, ev.count())

    def count(self, nodes: DataFrame) -> DataFrame:
        """``nodes`` (rhs, x and more) with supp and xsupp; a node without any pair has 0."""
        hit = F.col("mask").bitwiseAND(F.col("x")) == F.col("x")
        target = F.call_function("shiftright", F.col("mask"), F.col("rhs")).bitwiseAND(F.lit(1)) == 1
        kind = dict(self.table.dtypes)["pairs"]
        return (
            nodes.join(F.broadcast(self.table), hit, "left")
            .groupBy(*nodes.columns)
            .agg(F.coalesce(F.sum(F.when(target, F.col("pairs"))), F.lit(0)).cast(kind).alias("supp"), F.coalesce(F.sum("pairs"), F.lit(0)).cast(kind).alias("xsupp"))
        )


def counter_for(rel: DataFrame, space: PredicateSpace, *, pairs: str = "ordered"):
    """Counter of a space: grouped, unless a node may hold several order predicates, which only evidence answers."""
    if sum(1 for p in space.predicates if not p.is_const and p.op in ("<", "<=", ">", ">=")) > 1:
        return EvidenceCounter.build(rel, space, pairs=pairs)
    return GroupedCounter.build(rel, space, pairs=pairs)
