"""Cost and accuracy measures."""

from __future__ import annotations

import time
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulestep.model import MinerState, PredicateSpace, Thresholds, confident, frequent
from rulestep.operators import storage
from rulestep.plans import lattice
from rulestep.plans.grouped import GroupedCounter


@dataclass
class RunLog:
    """Wall time and counted work of named runs."""

    rows: list[dict] = field(default_factory=list)

    @contextmanager
    def timed(self, name: str, **notes):
        began = time.time()
        row = {"name": name, **notes}
        try:
            yield row
        finally:
            row["seconds"] = time.time() - began
            self.rows.append(row)

    def speedup(self, slow: str, fast: str) -> float:
        of = lambda n: sum(r["seconds"] for r in self.rows if r["name"] == n)
        return of(slow) / max(1e-9, of(fast))


def evaluated_at(all_nodes: DataFrame, thr: Thresholds, width: int) -> DataFrame:
    """Closed form: the nodes that a batch run inspects at ``thr``, from counts of a larger run."""
    inner = lattice.subset_view(all_nodes.where("level > 0"), all_nodes, lattice.is_open(thr), width).where(F.col("_open") == F.col("level"))
    return inner.select("rhs", "x", "level").unionByName(all_nodes.where("level = 0").select("rhs", "x", "level"))


def affected_nodes(all_nodes: DataFrame, old: Thresholds, new: Thresholds, width: int) -> DataFrame:
    """Nodes inspected at one of two thresholds only."""
    a, b = (evaluated_at(all_nodes, t, width) for t in (old, new))
    key = ["rhs", "x"]
    return a.join(b.select(*key), key, "left_anti").unionByName(b.join(a.select(*key), key, "left_anti"))


def boundedness_ratio(inspected: int, affected: int) -> float:
    """Nodes a step looks at for each affected node; must not grow with the data."""
    return inspected / max(1, affected)


def recall(found: DataFrame, truth: DataFrame) -> float:
    n = truth.select("rhs", "x").distinct().count()
    hit = truth.select("rhs", "x").distinct().join(found.select("rhs", "x").distinct(), ["rhs", "x"], "left_semi").count()
    return hit / n if n else 1.0


def compare_rules(ours: DataFrame, theirs: DataFrame, width: int) -> dict:
    """Share of their rules that ours cover (a subset of the precondition, same target) and what ours have beyond."""
    t, o = theirs.select("rhs", "x").distinct(), ours.select("rhs", "x").distinct()
    left = lattice.without_superset_of(t, o, width, proper=False).count()
    met = lattice.contained_in(o, t, width).count()
    n = t.count()
    return {"theirs": n, "covered": n - left, "extra": o.count() - met}


def size_report(spark: SparkSession, path: str) -> int:
    """Bytes of a stored table, on any file system that Spark reads."""
    return storage.bytes_of(spark, path)


def stored_bytes(df: DataFrame) -> int:
    """Bytes of the files behind a stored table (as ``held`` leaves them)."""
    return sum(storage.bytes_of(df.sparkSession, f) for f in df.inputFiles())


def affected_entries(counter: GroupedCounter, run) -> tuple[int, object]:
    """(index rows that counting read during ``run()``, its result): the affected data of a step."""
    before = counter.entries_read
    out = run()
    return counter.entries_read - before, out


def scaling_report(seconds: dict[int, float]) -> list[dict]:
    """Speedup and efficiency by number of workers, against the fewest."""
    least = min(seconds)
    return [{"workers": n, "seconds": s, "speedup": seconds[least] / s, "efficiency": seconds[least] / s * least / n} for n, s in sorted(seconds.items())]


def summary_report(state: MinerState, anchors: DataFrame) -> dict:
    """Anchors, mean radius, nodes that they stand for, and open nodes (equal to those, if none is uncovered)."""
    r = anchors.agg(F.count(F.lit(1)).alias("anchors"), F.avg("k").alias("radius"), F.sum("n").alias("covered")).first()
    return {"anchors": r["anchors"], "radius": r["radius"], "covered": r["covered"], "open": lattice.open_nodes(state.nodes, state.thresholds).count()}


def frontier(state: MinerState) -> DataFrame:
    """Evaluated nodes that are infrequent at the state's thresholds."""
    return state.nodes.where(~frequent(state.thresholds))


def confident_nodes(state: MinerState) -> DataFrame:
    return state.nodes.where(frequent(state.thresholds) & confident(state.thresholds))


def text_of(space: PredicateSpace, rhs: int, x: int) -> str:
    return f"{space.text(x) or 'true'} -> {space.predicates[rhs].text()}"
