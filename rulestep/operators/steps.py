"""Re-mining after a change of thresholds, from the memo of evaluated nodes.

All steps share one routine.  At new thresholds a rule is a minimal confident
frequent node; nodes already evaluated are only re-labelled, which is a filter.
Growth starts from nodes that are open now and were not open before: a node not
yet evaluated has such a node among its immediate subsets, and no other node
needs a look at the data.  Steps of one sign skip the part that is provably empty.

``operators/compact.py`` has the same steps on a state without the memo.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulestep.model import MinerState, Thresholds
from rulestep.operators.batch import LevelwiseMiner, grow
from rulestep.operators.storage import held
from rulestep.plans import lattice


#: Stored files of a state's nodes; every round of a step adds at least one.
MOST_PIECES = 64


def difference(old: DataFrame, new: DataFrame) -> DataFrame:
    """(op, rhs, x, supp, xsupp): '+' for rules that appear, '-' for those that go."""
    key = ["rhs", "x"]
    plus = new.join(old.select(*key), key, "left_anti").select(F.lit("+").alias("op"), *key, "supp", "xsupp")
    minus = old.join(new.select(*key), key, "left_anti").select(F.lit("-").alias("op"), *key, "supp", "xsupp")
    return plus.unionByName(minus)


def apply_delta(rules: DataFrame, delta: DataFrame) -> DataFrame:
    """Rules (rhs, x, supp, xsupp) after a change set."""
    key = ["rhs", "x"]
    kept = rules.select(*key, "supp", "xsupp").join(delta.where("op = '-'").select(*key), key, "left_anti")
    return kept.unionByName(delta.where("op = '+'").drop("op"))


class _Step:
    def __init__(self, state: MinerState):
        self.state = state

    def _relabel(self, thr: Thresholds, added: DataFrame | None, log: dict) -> tuple[DataFrame, MinerState]:
        """The state at ``thr`` with the nodes that growth has added; the change set is a filter of each, nothing is joined."""
        st = self.state
        was, now = lattice.is_rule(st.thresholds), lattice.is_rule(thr)
        row = ["rhs", "x", "supp", "xsupp"]
        delta, nodes = st.nodes.where(was != now).select(F.when(now, "+").otherwise("-").alias("op"), *row), st.nodes
        if added is not None:
            delta = delta.unionByName(added.where(now).select(F.lit("+").alias("op"), *row))
            nodes = nodes.unionByName(added)
            # a state of many small pieces is written anew
            nodes = held(nodes.coalesce(4)) if len(nodes.inputFiles()) > MOST_PIECES else nodes
        return delta, replace(st, thresholds=thr, nodes=nodes, rules=lattice.minimal_rules(nodes, thr), log=log)

    def _grown(self, thr: Thresholds) -> tuple[DataFrame, MinerState]:
        st = self.state
        return self._relabel(thr, *grow(st.nodes.sparkSession, st.space, thr, st.counter, st.nodes, st.thresholds))


class SupportStep(_Step):
    """Support changes, confidence stays."""

    def run(self, sigma: int) -> tuple[DataFrame, MinerState]:
        st = self.state
        thr = Thresholds(sigma, st.thresholds.delta_ppm)
        if sigma >= st.thresholds.sigma:
            # minimality does not depend on support: rules below the new support go, nothing else changes
            return self._relabel(thr, None, {"evaluated": 0, "rounds": 0})
        return self._grown(thr)


class ConfidenceStep(_Step):
    """Confidence changes, support stays; downward steps read the memo of evaluated nodes."""

    def run(self, delta_ppm: int) -> tuple[DataFrame, MinerState]:
        return JointStep(self.state).run(Thresholds(self.state.thresholds.sigma, delta_ppm))


class JointStep(_Step):
    """Both thresholds change, in any direction."""

    def run(self, thr: Thresholds) -> tuple[DataFrame, MinerState]:
        st = self.state
        old = st.thresholds
        if thr.sigma >= old.sigma and thr.delta_ppm <= old.delta_ppm:
            # what is evaluated can only shrink: relabelling is enough
            return self._relabel(thr, None, {"evaluated": 0, "rounds": 0})
        return self._grown(thr)


class NoSummaryStep(_Step):
    """Ablation: nothing of expanded nodes is kept, so a fall of confidence walks the lattice again."""

    def run(self, thr: Thresholds) -> tuple[DataFrame, MinerState]:
        st = self.state
        if thr.delta_ppm >= st.thresholds.delta_ppm:
            return JointStep(st).run(thr)
        fresh = LevelwiseMiner(st.nodes.sparkSession, st.space, st.counter).run(thr)
        return difference(st.rules, fresh.rules), fresh
