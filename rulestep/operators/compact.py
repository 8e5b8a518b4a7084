"""Steps of any sign on a state without the evaluated nodes: closed nodes and a maintained summary.

The state holds two tables.  ``closed`` are evaluated nodes that were never
expanded: infrequent ones (the frontier) and confident ones (the rules among
them).  Expanded nodes are not kept; ``anchors`` stand for them, with a payload
of how many nodes have each (confidence, support).

A step to new thresholds goes in two parts.

1. *Walk.*  Expanded nodes become rules when the confidence falls below theirs.
   Anchors whose payload reaches both thresholds are visited and their
   neighbours counted.  With ``beta`` the anchors with the fewest such nodes are
   skipped while the missed share stays within 1 - beta.
2. *Growth.*  Closed nodes that are open now are expanded, level by level: a
   superset is evaluated unless it contains a node that is known not to be open
   (those are reached again through that node when it opens).  What turns out
   open is expanded and enters the summary, what does not is closed.

The result is that of a batch run after any walk of thresholds, if ``beta`` is
None.  After a fall of confidence, payloads of anchors that were not visited
may count nodes above the new rules, which will be expanded again if those
rules go; such entries are marked unsure and no allowance is taken from them,
so that a recall bound stays a bound.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulestep.model import MinerState, PredicateSpace, Thresholds, frequent
from rulestep.operators import summary
from rulestep.operators.steps import difference
from rulestep.operators.storage import bytes_of, held
from rulestep.plans import lattice

_NODE = ["rhs", "x", "level", "supp", "xsupp", "conf"]
#: One row for each anchor and distinct (conf, supp, sure) of what it stands for.
_ANCHOR = ["rhs", "level", "a", "_rank", "conf", "supp", "sure", "cnt"]


@dataclass
class CompactState:
    space: PredicateSpace
    thresholds: Thresholds | None
    rules: DataFrame
    closed: DataFrame
    anchors: DataFrame
    counter: object
    k: int = 3
    steps: int = 0
    log: dict = field(default_factory=dict)

    @property
    def frontier(self) -> DataFrame:
        """Evaluated nodes that are infrequent."""
        return self.closed.where(~frequent(self.thresholds))

    def sizes(self) -> dict:
        """Rows and stored bytes of what the state keeps."""
        spark = self.closed.sparkSession
        files = lambda df: sum(bytes_of(spark, f) for f in df.inputFiles())
        return {"rules": self.rules.count(), "closed": self.closed.count(), "anchors": self.anchors.select("rhs", "level", "a").distinct().count(), "closed_bytes": files(self.closed), "anchor_bytes": files(self.anchors)}


def start(spark: SparkSession, space: PredicateSpace, counter, thr: Thresholds, *, k: int = 3) -> CompactState:
    """Batch run at ``thr``: a step from a state in which only the empty preconditions are known."""
    roots = held(lattice.rated(counter.count(lattice.roots(spark, space).drop("m"))).select(*_NODE))
    return CompactStep(CompactState(space, None, roots.limit(0), roots, _no_anchors(spark), counter, k)).run(thr)[1]


def of_batch(state: MinerState, *, k: int = 3) -> CompactState:
    """The compact form of a batch run's state: open nodes become anchors, the others stay."""
    thr, width = state.thresholds, len(state.space.predicates)
    opened = lattice.open_nodes(state.nodes, thr)
    closed = held(state.nodes.where(~lattice.is_open(thr)).select(*_NODE).coalesce(4))
    empty = CompactState(state.space, thr, state.rules.select(*_NODE), closed, _no_anchors(opened.sparkSession), state.counter, k)
    anchors = CompactStep(empty)._summary(thr, empty.rules, held(opened.select(*_NODE)), None, None)
    return replace(empty, anchors=anchors, steps=1)


def _no_anchors(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([], "rhs int, level int, a bigint, _rank struct<step:int,key:bigint>, conf int, supp bigint, sure boolean, cnt bigint")


class CompactStep:
    """Both thresholds change, in any direction; exact, or with at least a share ``beta`` of the valid expanded nodes."""

    def __init__(self, state: CompactState, beta: float | None = None):
        self.state, self.beta = state, beta

    def _walk(self, thr: Thresholds) -> tuple[DataFrame | None, DataFrame | None, dict]:
        """(visited anchors, their neighbours counted, log)."""
        st = self.state
        hit = (F.col("conf") >= thr.delta_ppm) & (F.col("supp") >= thr.sigma)
        valid = st.anchors.where(hit).groupBy("rhs", "level", "a").agg(F.sum("cnt").alias("_n"), F.sum(F.when(F.col("sure"), F.col("cnt")).otherwise(0)).alias("_sure"))
        bound = {}
        if self.beta is not None:
            valid, bound = summary.skip_few(valid, self.beta, key=("rhs", "level", "a"), sure="_sure")
        picked = held(valid.select("rhs", "level", "a"))
        n = picked.count()
        if not n:
            return None, None, bound | {"anchors": 0, "examined": 0}
        near = summary.neighbours(picked.select("rhs", "level", F.col("a").alias("x"), F.lit(st.k).alias("k")), st.space)
        near = held(lattice.rated(st.counter.count(near)).select(*_NODE))
        return picked, near, bound | {"anchors": n, "examined": near.count()}

    def run(self, thr: Thresholds) -> tuple[DataFrame, CompactState]:
        st, width = self.state, len(self.state.space.predicates)
        pool = lattice.pool_frame(st.closed.sparkSession, st.space)
        good = frequent(thr) & (F.col("conf") >= thr.delta_ppm)
        open_ = frequent(thr) & (F.col("conf") < thr.delta_ppm)
        picked, near, log = self._walk(thr)

        # rules as far as they are known before growth, and all that keeps a superset closed
        sure = st.closed.where(good)
        if near is not None:
            sure = sure.unionByName(near.where(good)).dropDuplicates(["rhs", "x"])
        sure = held(lattice.without_superset_of(sure, sure, width))
        known = st.closed if near is None else held(st.closed.unionByName(sure).dropDuplicates(["rhs", "x"]))
        waiting = held(lattice.without_superset_of(known.where(open_), sure, width))
        levels = sorted(r["level"] for r in waiting.select("level").distinct().collect())
        rules, shut, grown, evaluated, rounds = sure, known.where(~frequent(thr)).unionByName(sure), [], [], 0
        level, fresh = (levels[0] if levels else None), None
        while level is not None:
            mine = waiting.where(F.col("level") == level)
            if rounds:  # rules found on the way may lie below
                mine = lattice.without_superset_of(mine, rules, width)
            fresh = mine if fresh is None else fresh.unionByName(mine)
            grown.append(fresh)
            rounds += 1
            done = known if not evaluated else known.unionByName(evaluated[-1])
            cand = lattice.children(fresh, pool).join(done.select("rhs", "x"), ["rhs", "x"], "left_anti")
            cand = lattice.without_superset_of(cand, shut, width, proper=False)
            new = held(lattice.rated(st.counter.count(cand)).select(*_NODE))
            later = [x for x in levels if x > level]
            if new.isEmpty():
                fresh, level = None, (later[0] if later else None)
                continue
            evaluated.append(new)
            rules = rules.unionByName(new.where(good))
            shut = shut.unionByName(new.where(~open_))
            fresh, level = new.where(open_), level + 1

        rules = held(lattice.without_superset_of(rules, rules, width)) if evaluated else rules
        expanded = held(_union(grown)) if grown else None
        closed = known
        if expanded is not None:
            closed = closed.join(expanded.select("rhs", "x"), ["rhs", "x"], "left_anti")
            for new in evaluated:
                closed = closed.unionByName(new.where(~open_))
        if closed is not st.closed:
            closed = held(closed.select(*_NODE).coalesce(4))
        anchors = self._summary(thr, rules, expanded, picked, near)
        log |= {"evaluated": sum(e.count() for e in evaluated), "rounds": rounds}
        after = replace(st, thresholds=thr, rules=rules, closed=closed, anchors=anchors, steps=st.steps + 1, log=log)
        return difference(st.rules, rules), after

    def _summary(self, thr: Thresholds, rules: DataFrame, expanded: DataFrame | None, picked: DataFrame | None, near: DataFrame | None) -> DataFrame:
        """The anchors after the step: payloads of visited ones anew, expanded nodes absorbed or made anchors."""
        st, width = self.state, len(self.state.space.predicates)
        if expanded is None and picked is None:
            return st.anchors
        payload = lambda rows: rows.groupBy("rhs", "level", "a", "_rank", "conf", "supp").agg(F.count(F.lit(1)).alias("cnt")).withColumn("sure", F.lit(True)).select(*_ANCHOR)
        table = st.anchors
        heads = st.anchors.select("rhs", "level", "a", "_rank").distinct()
        if picked is not None:
            # what an unvisited anchor stands for may lie above a new rule
            table = table.withColumn("sure", F.lit(False)).join(picked, ["rhs", "level", "a"], "left_anti")
            still = lattice.without_superset_of(near.where(frequent(thr) & (F.col("conf") < thr.delta_ppm)), rules, width)
            still = summary.assign(still, heads, st.k, width).join(picked, ["rhs", "level", "a"], "left_semi")
            if expanded is not None:
                still = still.join(expanded.select("rhs", "x"), ["rhs", "x"], "left_anti")
            table = table.select(*_ANCHOR).unionByName(payload(still))
            # an anchor stays a place to be covered by, even if nothing that it stands for is open
            bare = heads.join(picked, ["rhs", "level", "a"], "left_semi").select("rhs", "level", "a", "_rank", F.lit(-1).alias("conf"), F.lit(0).cast("bigint").alias("supp"), F.lit(True).alias("sure"), F.lit(0).cast("bigint").alias("cnt"))
            table = table.unionByName(bare)
        if expanded is not None:
            placed = held(summary.assign(expanded, heads, st.k, width))
            left = placed.where(F.col("a").isNull()).drop("a", "_rank")
            chosen = summary.new_anchors(left, st.k, width)
            chosen = chosen.select("rhs", "level", "a", F.struct(F.lit(st.steps).alias("step"), F.col("_rank").alias("key")).alias("_rank"))
            table = table.select(*_ANCHOR).unionByName(payload(placed.where(F.col("a").isNotNull()))).unionByName(payload(summary.assign(left, chosen, st.k, width)))
        return held(table.groupBy(*[c for c in _ANCHOR if c != "cnt"]).agg(F.sum("cnt").alias("cnt")).select(*_ANCHOR).coalesce(4))


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out
