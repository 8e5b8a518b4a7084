"""Methods to compare with: denial constraints over evidence, association rules over items."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulestep.model import Predicate, PredicateSpace
from rulestep.operators.storage import held
from rulestep.plans.evidence import MOST_EVIDENCE


class DenialBaseline:
    """Minimal sets of predicates that (almost) no pair satisfies together.

    The evidence table is the multiset of predicate masks over all pairs, of at
    most ``MOST_EVIDENCE`` rows; the search goes level by level over sets that
    still occur too often.
    """

    def __init__(self, spark: SparkSession, space: PredicateSpace, evidence: DataFrame, pool: list[int], *, max_error_pairs: int = 0, max_size: int | None = None):
        self.spark, self.space, self.evidence, self.pool = spark, space, evidence, pool
        self.limit, self.max_size = max_error_pairs, max_size or len(pool)
        if evidence.limit(MOST_EVIDENCE + 1).count() > MOST_EVIDENCE:
            raise ValueError(f"the evidence that all tasks hold may have {MOST_EVIDENCE} rows")

    def run(self) -> DataFrame:
        """(x, pairs): minimal constraints with the number of pairs that violate them."""
        pool = self.spark.createDataFrame([(0, 1 << p) for p in self.pool], "rhs int, bit bigint")
        open_ = self.spark.createDataFrame([(0, 0, 0)], "rhs int, x bigint, level int")
        found = None
        for _ in range(self.max_size):
            up = open_.join(F.broadcast(pool), "rhs").where(F.col("x").bitwiseAND(F.col("bit")) == 0).select("rhs", F.col("x").bitwiseOR(F.col("bit")).alias("x"), (F.col("level") + 1).alias("level"))
            # offered once by each of its subsets: all of them are open
            cand = up.groupBy("rhs", "x", "level").agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") == F.col("level")).drop("_n")
            hit = F.col("mask").bitwiseAND(F.col("x")) == F.col("x")
            counted = held(cand.join(F.broadcast(self.evidence), hit, "left").groupBy("rhs", "x", "level").agg(F.coalesce(F.sum("pairs"), F.lit(0)).cast("bigint").alias("pairs")))
            done = counted.where(F.col("pairs") <= self.limit).select("x", "pairs")
            found = done if found is None else found.union(done)
            open_ = counted.where(F.col("pairs") > self.limit).select("rhs", "x", "level")
            if not open_.limit(1).count():
                break
        return found


def dc_to_rules(space: PredicateSpace, dcs: list[int]) -> list[tuple[int, Predicate]]:
    """A constraint forbids X and p together; each of its predicates gives the rule X -> not p."""
    out = []
    for mask in dcs:
        for i, p in enumerate(space.predicates):
            if mask >> i & 1:
                out.append((mask ^ (1 << i), p.negate()))
    return out


def rules_to_dc(space: PredicateSpace, rules: list[tuple[int, int]]) -> list[tuple[int, Predicate]]:
    """A rule X -> p as the forbidden conjunction (X, not p)."""
    return [(x, space.predicates[rhs].negate()) for rhs, x in rules]


def items(rel: DataFrame, attrs: list[str]) -> DataFrame:
    """(row_id, items): attribute=value for every attribute that is not null."""
    each = [F.when(F.col(a).isNotNull(), F.concat(F.lit(f"{a}="), F.col(a).cast("string"))) for a in attrs]
    return rel.select("row_id", F.array_compact(F.array(*each)).alias("items"))


class AssocBaseline:
    """Single-tuple association rules with constants; incremental on its thresholds.

    Itemsets are kept at the lowest support mined so far: a rise filters, a
    fall below it mines again.  ``max_size`` bounds their items (None: any).
    """

    def __init__(self, items: DataFrame, *, max_size: int | None = None):
        self.items, self.max_size, self.mined_at, self.sets = items, max_size, None, None
        self.rows = items.count()

    def itemsets(self, min_count: int) -> DataFrame:
        """(items: sorted and joined by '&', size, freq)."""
        if self.mined_at is None or min_count < self.mined_at:
            from pyspark.ml.fpm import FPGrowth

            model = FPGrowth(itemsCol="items", minSupport=max(0.0, (min_count - 0.5) / max(1, self.rows)), minConfidence=0.0).fit(self.items)
            sets = model.freqItemsets if self.max_size is None else model.freqItemsets.where(F.size("items") <= self.max_size)
            self.sets = held(sets.select(F.array_sort("items").alias("items"), "freq"))
            self.mined_at = min_count
        return self.sets.where(F.col("freq") >= min_count).select(F.array_join("items", "&").alias("itemset"), F.size("items").alias("size"), "freq")

    def rules(self, min_count: int, delta_ppm: int) -> DataFrame:
        """(body, head, freq, body_freq) of rules with one item as head."""
        self.itemsets(min_count)
        sets = self.sets.where(F.col("freq") >= min_count)
        split = sets.where(F.size("items") > 1).select("freq", "items", F.explode("items").alias("head")).withColumn("body", F.array_remove("items", F.col("head")))
        body = sets.select(F.col("items").alias("body"), F.col("freq").alias("body_freq"))
        good = F.col("freq") * 1_000_000 >= F.col("body_freq") * delta_ppm
        return split.join(body, "body").where(good).select(F.array_join("body", "&").alias("body"), "head", "freq", "body_freq")
