"""Sampled summary of the lattice: anchors, what they cover, and walks over them.

An anchor covers nodes of its target and level that contain one of its first K
predecessors (the sets left when one predicate is dropped, highest number
first).  Its payload says how confident the covered nodes are; a fall of
confidence then visits only anchors whose payload reaches the new value and
counts their neighbours again.

Payloads: ``max`` keeps the highest confidence, ``range`` the lowest and the
highest; ``cdf`` how many nodes have each distinct confidence; ``interval`` how
many have each span (m, conf] of thresholds at which they are minimal rules, m
being the highest confidence of a node's proper subsets.

Here a summary is built from the nodes of a batch run; ``operators/compact.py``
keeps one up to date through any steps and needs no table of nodes.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rulestep.model import MinerState, PredicateSpace, Thresholds, confident, frequent
from rulestep.operators.steps import difference
from rulestep.operators.storage import held
from rulestep.plans import lattice


def _predecessors(x: int, k: int) -> list[int]:
    out = []
    for b in range(x.bit_length() - 1, -1, -1):
        if x >> b & 1 and len(out) < k:
            out.append(x ^ (1 << b))
    return out or [x]


def _pids(x: int) -> list[int]:
    return [b for b in range(x.bit_length()) if x >> b & 1]


def covers(anchor: int, x: int, k: int) -> bool:
    """Whether ``anchor`` covers ``x`` (both of one target and level)."""
    return any(p & x == p for p in _predecessors(anchor, k)) if anchor else anchor == x


def first_predecessors(x: Column, k: int | Column, width: int) -> Column:
    """The first ``k`` sets left when one predicate is dropped, highest number first; the empty set is its own."""
    dropped = F.slice(F.reverse(lattice.bits(x, width)), F.lit(1), F.lit(k) if isinstance(k, int) else k)
    return F.when(x == 0, F.array(x)).otherwise(F.transform(dropped, lambda b: x.bitwiseXOR(b)))


def predecessors(x: Column, width: int) -> Column:
    """All sets left when one predicate is dropped; the empty set is its own."""
    return F.when(x == 0, F.array(x)).otherwise(F.transform(lattice.bits(x, width), lambda b: x.bitwiseXOR(b)))


def order_key(x: Column, width: int) -> Column:
    """Orders the sets of one level by their ascending predicate numbers."""
    return -F.aggregate(lattice.bits(x, width), F.lit(0).cast("bigint"), lambda acc, b: acc + (F.lit(1 << (width - 1)) / b).cast("bigint"))


def assign(nodes: DataFrame, anchors: DataFrame, k: int, width: int) -> DataFrame:
    """``nodes`` with ``a`` and ``_rank``, the covering anchor that comes first (null: none): an equi-join on shared predecessors.

    ``anchors`` has rhs, level, a and ``_rank`` (any ordered type, unique per target and level).
    """
    offers = anchors.select("rhs", "level", F.struct("_rank", "a").alias("_by"), F.explode(first_predecessors(F.col("a"), k, width)).alias("_p"))
    asks = nodes.select("rhs", "level", "x", F.explode(predecessors(F.col("x"), width)).alias("_p"))
    best = asks.join(offers, ["rhs", "level", "_p"]).groupBy("rhs", "x").agg(F.min("_by").alias("_by"))
    return nodes.join(best, ["rhs", "x"], "left").withColumns({"a": F.col("_by.a"), "_rank": F.col("_by._rank")}).drop("_by")


def new_anchors(nodes: DataFrame, k: int, width: int) -> DataFrame:
    """(rhs, level, a, _rank): the anchors that greedy selection in the order of predicates picks.

    In each round a node that no earlier undecided node covers is an anchor,
    and later nodes that the round's anchors cover are decided.  That is what
    going through the nodes one after the other gives, in a few rounds for all
    targets and levels.
    """
    rest = held(nodes.select("rhs", "level", "x").withColumn("_rank", order_key(F.col("x"), width)))
    found = None
    while not rest.isEmpty():
        rivals = rest.withColumnRenamed("x", "a")
        first = assign(rest.select("rhs", "level", "x", F.col("_rank").alias("_own")), rivals, k, width)
        picked = held(first.where(F.col("_rank") >= F.col("_own")).select("rhs", "level", F.col("x").alias("a"), F.col("_own").alias("_rank")))
        found = picked if found is None else found.unionByName(picked)
        rest = held(assign(rest.withColumnRenamed("_rank", "_own"), picked, k, width).where(F.col("a").isNull() | (F.col("_rank") > F.col("_own"))).select("rhs", "level", "x", F.col("_own").alias("_rank")))
    return found if found is not None else rest.withColumnRenamed("x", "a")


def build_anchors(nodes: DataFrame, thr: Thresholds, k: int = 3, *, width: int) -> DataFrame:
    """Greedy anchors of the open nodes at ``thr``, with all payloads.

    (rhs, level, x, k, n, min_conf, max_conf, cdf, entries): ``cdf`` holds the
    number of covered nodes by distinct (conf, supp), ``entries`` by (m, conf, supp).
    """
    opened = lattice.open_nodes(nodes, thr)
    chosen = new_anchors(opened, k, width)
    mine = assign(opened.select("rhs", "x", "level", "supp", "conf", "m"), chosen, k, width)
    same = mine.groupBy("rhs", "level", "a", "m", "conf", "supp").agg(F.count(F.lit(1)).alias("cnt"))
    point = mine.groupBy("rhs", "level", "a", "conf", "supp").agg(F.count(F.lit(1)).alias("cnt")).groupBy("rhs", "level", "a").agg(F.array_sort(F.collect_list(F.struct("conf", "supp", "cnt"))).alias("cdf"))
    out = same.groupBy("rhs", "level", "a").agg(F.sum("cnt").alias("n"), F.min("conf").alias("min_conf"), F.max("conf").alias("max_conf"), F.array_sort(F.collect_list(F.struct("m", "conf", "supp", "cnt"))).alias("entries"))
    return out.join(point, ["rhs", "level", "a"]).select("rhs", "level", F.col("a").alias("x"), F.lit(k).alias("k"), "n", "min_conf", "max_conf", "cdf", "entries")


def uncovered(nodes: DataFrame, anchors: DataFrame, thr: Thresholds, k: int, width: int) -> DataFrame:
    """Open nodes that no anchor covers: always empty."""
    opened = lattice.open_nodes(nodes, thr).select("rhs", "level", "x")
    a = anchors.select("rhs", "level", F.explode(first_predecessors(F.col("x"), k, width)).alias("_p"))
    asks = opened.select("rhs", "level", "x", F.explode(predecessors(F.col("x"), width)).alias("_p"))
    return opened.join(asks.join(a, ["rhs", "level", "_p"], "left_semi").select("rhs", "x").distinct(), ["rhs", "x"], "left_anti")


def neighbours(anchors: DataFrame, space: PredicateSpace) -> DataFrame:
    """(rhs, x, level) of all nodes that the anchors (rhs, level, x, k) may stand for, distinct."""
    pool = lattice.pool_frame(anchors.sparkSession, space)
    preds = anchors.select("rhs", "level", F.explode(first_predecessors(F.col("x"), F.greatest(F.col("k"), F.lit(1)), len(space.predicates))).alias("_p")).distinct()
    grown = preds.join(F.broadcast(pool), "rhs").where(F.col("_p").bitwiseAND(F.col("bit")) == 0)
    out = grown.where("level > 0").select("rhs", F.col("_p").bitwiseOR(F.col("bit")).alias("x"), "level")
    return out.union(preds.where("level = 0").select("rhs", F.col("_p").alias("x"), "level")).distinct()


def valid_count(delta_ppm: int, sigma: int, payload: str) -> Column:
    """Covered nodes of an anchor that matter at the new confidence: valid ones (cdf), or new minimal rules (interval)."""
    keep = (lambda e: (e["m"] < delta_ppm) & (e["conf"] >= delta_ppm) & (e["supp"] >= sigma)) if payload == "interval" else (lambda e: (e["conf"] >= delta_ppm) & (e["supp"] >= sigma))
    return F.aggregate(F.filter("entries" if payload == "interval" else "cdf", keep), F.lit(0).cast("bigint"), lambda acc, e: acc + e["cnt"])


def skip_few(counts: DataFrame, beta: float, n: str = "_n", key: tuple[str, ...] = ("rhs", "level", "x"), sure: str | None = None) -> tuple[DataFrame, dict]:
    """Anchors that are left when those with the fewest valid nodes are skipped, at most a share 1 - beta of all valid nodes.

    The cut is found on the counts per number of valid nodes (one row per
    distinct number), not by a global ordering of anchors.  ``sure`` names a
    column with a lower bound of ``n`` that the allowance is taken from.
    """
    table = counts.groupBy(n).agg(F.count(F.lit(1)).alias("count"), F.sum(sure or n).alias("sure")).orderBy(n).collect()
    total = sum(r["sure"] for r in table)
    allowed, missed, cut, at_cut = int(round((1 - beta) * total * 1e6)) // 10**6, 0, 0, 0
    for r in table:
        fit = min(r["count"], (allowed - missed) // r[n])
        missed += fit * r[n]
        cut, at_cut = r[n], fit
        if fit < r["count"]:
            break
        cut, at_cut = r[n] + 1, 0
    bound = {"valid": total, "allowed": allowed, "missed": missed}
    kept = counts.where(F.col(n) >= cut)
    if not at_cut:
        return kept, bound
    ties = counts.where(F.col(n) == cut).orderBy(*key).limit(at_cut).select(*key)
    return kept.join(ties, list(key), "left_anti"), bound


class SummaryStep:
    """Exact fall of confidence by walking the anchors."""

    def __init__(self, state: MinerState, anchors: DataFrame, *, payload: str = "interval"):
        self.state, self.anchors, self.payload = state, anchors, payload

    def chosen(self, thr: Thresholds) -> DataFrame:
        if self.payload in ("max", "range"):
            return self.anchors.where(F.col("max_conf") >= thr.delta_ppm)
        return self.anchors.where(valid_count(thr.delta_ppm, thr.sigma, self.payload) > 0)

    def run(self, thr: Thresholds) -> tuple[DataFrame, MinerState]:
        st = self.state
        if thr.delta_ppm > st.thresholds.delta_ppm or thr.sigma < st.thresholds.sigma:
            raise ValueError("this summary is of one batch run and serves falls of confidence at the same or higher support; operators/compact.py takes any step")
        picked = held(self.chosen(thr).select("rhs", "level", "x", "k"))
        counted = held(st.counter.count(neighbours(picked, st.space)))
        found = counted.where(frequent(thr) & confident(thr))
        old = st.rules.where(frequent(thr)).select("rhs", "x", "level", "supp", "xsupp")
        together = found.unionByName(old).dropDuplicates(["rhs", "x"])
        rules = held(lattice.without_superset_of(together, together, len(st.space.predicates)))
        log = {"anchors": picked.count(), "examined": counted.count()}
        return difference(st.rules, rules), replace(st, thresholds=thr, rules=rules, log=log)


class RecallStep(SummaryStep):
    """Fall of confidence that may miss a share of valid nodes, at most 1 - beta of them.

    Anchors with the fewest valid nodes are not visited, so less is examined
    than by the exact walk; of what is found, the smallest sets are the rules.
    """

    def __init__(self, state: MinerState, anchors: DataFrame, beta: float = 0.7, *, payload: str = "cdf"):
        super().__init__(state, anchors, payload=payload)
        self.beta = beta

    def chosen(self, thr: Thresholds) -> DataFrame:
        n = self.anchors.withColumn("_n", valid_count(thr.delta_ppm, thr.sigma, self.payload)).where("_n > 0")
        kept, self.bound = skip_few(n, self.beta)
        return kept.drop("_n")


def optimal_summary(nodes: list[int], k: int, budget: int | None = None) -> list[int] | None:
    """Fewest anchors that cover the given sets of one level, by trying all; None if more than ``budget`` are needed.

    The choice is a hard problem, so this is for lattices of a few nodes; greedy selection stands in elsewhere.
    """
    from itertools import combinations

    for size in range(0 if not nodes else 1, (len(nodes) if budget is None else min(budget, len(nodes))) + 1):
        for pick in combinations(sorted(nodes, key=_pids), size):
            if all(any(covers(a, x, k) for a in pick) for x in nodes):
                return list(pick)
    return None
