"""The experiment workloads, on the given tables: one function each, rows of plain values.

``python -m rulestep.experiments SF_DIR [NAME...]`` runs them and prints a
line of JSON per row.  Counted measures (nodes, anchors, recall) do not depend
on the machine; times do.
"""

from __future__ import annotations

import json
import subprocess
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from rulestep.model import Thresholds
from rulestep.functions.ops import sample_rows
from rulestep.operators import baselines, compact, guide, metrics, summary
from rulestep.operators.batch import LevelwiseMiner
from rulestep.operators.steps import JointStep, NoSummaryStep
from rulestep.operators.storage import held
from rulestep.plans.evidence import EvidenceCounter, counter_for
from rulestep.plans.grouped import GroupedCounter
from rulestep.plans import lattice
from rulestep.queries import CLICK, DIALOG, DOC, GEO, PART, TRADE
from rulestep.sources import catalog as cat


def _timed(f):
    began = time.time()
    out = f()
    return time.time() - began, out


class Bench:
    """One relation with its index; load and index time are kept apart.

    Runs go into a ``RunLog``, from which speedups are taken.
    """

    def __init__(self, spark: SparkSession, sf_dir: str, view: str = "geo", space=GEO, share: int = 5):
        self.spark, self.sf_dir, self.space = spark, sf_dir, space
        rel = cat.view(spark, sf_dir, view)
        self.rel = rel if share == 5 else sample_rows(rel, "row_id" if "row_id" in rel.columns else "l_orderkey", (share, 5))
        self.rows = self.rel.count()
        self.index_s, self.counter = _timed(lambda: counter_for(self.rel, space))
        self.miner = LevelwiseMiner(spark, space, self.counter)
        self.log = metrics.RunLog()
        self.batch(1e-2, 0.9)  # warm

    def thr(self, fraction: float, delta: float) -> Thresholds:
        return Thresholds.of(fraction, delta, self.rows, self.rows)

    def batch(self, fraction: float, delta: float):
        return _timed(lambda: self.miner.run(self.thr(fraction, delta)))

    def compare(self, frm: tuple[float, float], to: tuple[float, float], *, k: int = 3, beta: float = 0.7) -> dict:
        """Joint step, step on the summary (exact and recall-bounded) and no-summary step against a batch run."""
        _, st = self.batch(*frm)
        new, log = self.thr(*to), self.log
        fold = compact.of_batch(st, k=k)
        # all runs of one comparison start after each has compiled its plans once
        LevelwiseMiner(self.spark, self.space, self.counter).run(new)
        with log.timed("batch", to=to) as batch:
            fresh = self.miner.run(new)
        with log.timed("exact", to=to) as exact:
            delta, after = JointStep(st).run(new)
            signs = {r["op"]: r["count"] for r in delta.groupBy("op").count().collect()}
        with log.timed("summary", to=to) as walk:
            walked = compact.CompactStep(fold).run(new)[1]
        with log.timed("recall", to=to) as recall:
            part = compact.CompactStep(fold, beta).run(new)[1]
        affected = metrics.affected_nodes(after.nodes, st.thresholds, new, len(self.space.predicates)).count()
        row = {"from": frm, "to": to, "rows": self.rows, "rules": fresh.rules.count(), "plus": signs.get("+", 0), "minus": signs.get("-", 0), "affected": affected, "evaluated": after.log["evaluated"]}
        row |= {"boundedness": metrics.boundedness_ratio(after.log["evaluated"], affected), "batch_evaluated": fresh.log["evaluated"], "batch_s": batch["seconds"], "exact_s": exact["seconds"], "summary_s": walk["seconds"], "recall_s": recall["seconds"]}
        row |= {"anchors": walked.log["anchors"], "examined": walked.log["examined"], "recall_anchors": part.log["anchors"], "recall_examined": part.log["examined"], "true_recall": metrics.recall(part.rules, walked.rules)}
        if to[1] < frm[1]:
            with log.timed("nosum", to=to) as none:
                NoSummaryStep(st).run(new)
            row["nosum_s"] = none["seconds"]
        return row | {"speedup": row["batch_s"] / max(1e-9, row["exact_s"])}


def support_up(b: Bench):
    return [b.compare((1e-4, 0.75), (f, 0.75)) for f in (1e-3, 1e-2)]


def support_down(b: Bench):
    return [b.compare((1e-2, 0.75), (f, 0.75)) for f in (1e-3, 1e-4)]


def confidence_up(b: Bench):
    return [b.compare((1e-3, 0.7), (1e-3, d)) for d in (0.75, 0.85, 0.95)]


def confidence_down(b: Bench):
    return [b.compare((1e-3, 0.95), (1e-3, d)) for d in (0.9, 0.8, 0.7)]


def joint_signs(b: Bench):
    return [b.compare((1e-3, 0.8), (f, d)) for f in (1e-4, 1e-2) for d in (0.7, 0.9)]


def moving_start(b: Bench):
    """A chain of steps on one state, both up and then both down."""
    out, st = [], None
    for f, d in [(1e-4, 0.75), (1e-3, 0.8), (1e-2, 0.85), (1e-3, 0.8), (1e-4, 0.75)]:
        if st is None:
            _, st = b.batch(f, d)
            continue
        s, (_, st) = _timed(lambda st=st: JointStep(st).run(b.thr(f, d)))
        out.append({"to": (f, d), "seconds": s, "evaluated": st.log["evaluated"], "rules": st.rules.count()})
    return out


def data_size(b: Bench):
    """Shares of all line items by a stable hash: step against batch, sizes of output and state on the way."""
    out = []
    for share in (1, 2, 3, 4, 5):
        part = Bench(b.spark, b.sf_dir, "line", cat.line_space(), share)
        row = part.compare((1e-3, 0.4), (1e-4, 0.5))
        _, st = part.batch(1e-4, 0.5)
        out.append(row | {"share": share / 5, "index_s": part.index_s} | sizes(part, st))
    return out


def sizes(b: Bench, st) -> dict:
    """Bytes of output and of what steps keep: index, frontier and closed nodes, anchors; what the summary adds."""
    fold = compact.of_batch(st)
    kept = fold.sizes()
    index, output = b.counter.index_bytes(), metrics.stored_bytes(held(st.rules.coalesce(1)))
    auxiliary = index + kept["closed_bytes"] + kept["anchor_bytes"]
    return {"nodes": st.nodes.count(), "anchors": kept["anchors"], "output_bytes": output, "index_bytes": index, "closed_bytes": kept["closed_bytes"], "anchor_bytes": kept["anchor_bytes"], "without_summary": 1 - kept["anchor_bytes"] / auxiliary, "node_table_bytes": metrics.stored_bytes(held(st.nodes.coalesce(1)))}


def machines(b: Bench):
    """The same step in processes of 1, 2, 4 and 8 cores, without load but with the index, whose work is in the rows."""
    seconds = {}
    for cores in (1, 2, 4, 8):
        done = subprocess.run([sys.executable, "-m", "rulestep.experiments", "--cores", str(cores), b.sf_dir, "one_step"], capture_output=True, text=True, check=True)
        seconds[cores] = next(json.loads(x)["index_and_step_s"] for x in done.stdout.splitlines() if '"one_step"' in x)
    return metrics.scaling_report(seconds)


def one_step(b: Bench):
    part = Bench(b.spark, b.sf_dir, "line", cat.line_space())
    _, st = part.batch(1e-3, 0.5)
    index_s, _ = _timed(lambda: GroupedCounter.build(part.rel, part.space))
    step_s, (delta, _) = _timed(lambda: JointStep(st).run(part.thr(1e-4, 0.4)))
    read, _ = metrics.affected_entries(part.counter, lambda: delta.count())
    return [{"index_and_step_s": index_s + step_s, "index_s": index_s, "step_s": step_s, "index_rows_read": read}]


def other_relations(b: Bench):
    """Line items, parts, clicks, dialogs and documents: one step of each sign."""
    out = []
    for view, space in (("line", cat.line_space()), ("part", PART), ("click", CLICK), ("dialog", DIALOG), ("doc", DOC)):
        part = Bench(b.spark, b.sf_dir, view, space)
        out += [{"relation": view} | part.compare(*c) for c in (((1e-4, 0.4), (1e-3, 0.4)), ((1e-3, 0.4), (1e-4, 0.4)), ((1e-4, 0.3), (1e-4, 0.5)), ((1e-4, 0.5), (1e-4, 0.3)))]
    return out


def two_relations(b: Bench):
    """Pairs of a customer and a supplier."""
    c, s = cat.view(b.spark, b.sf_dir, "geo"), cat.view(b.spark, b.sf_dir, "supplier")
    n, m = c.count(), s.count()
    index_s, counter = _timed(lambda: GroupedCounter.build(c, TRADE, other=s))
    miner = LevelwiseMiner(b.spark, TRADE, counter)
    batch_s, st = _timed(lambda: miner.run(Thresholds.of(1e-3, 0.5, n, m)))
    step_s, (delta, _) = _timed(lambda: JointStep(st).run(Thresholds.of(1e-4, 0.6, n, m)))
    return [{"pairs": n * m, "index_s": index_s, "batch_s": batch_s, "step_s": step_s, "rules": st.rules.count(), "changed": delta.count()}]


def radius(b: Bench):
    """Anchors and examined nodes by K, when confidence falls from 0.9 to 0.6."""
    _, st = b.batch(1e-3, 0.9)
    out = []
    for k in (1, 2, 3, 4):
        a = held(summary.build_anchors(st.nodes, st.thresholds, k, width=len(b.space.predicates)))
        report = metrics.summary_report(st, a)
        for payload in ("max", "cdf", "interval"):
            s, (_, after) = _timed(lambda p=payload, a=a: summary.SummaryStep(st, a, payload=p).run(b.thr(1e-3, 0.6)))
            out.append({"k": k, "payload": payload, "anchors": report["anchors"], "covered": report["covered"], "open": report["open"], "anchor_bytes": metrics.stored_bytes(a), "visited": after.log["anchors"], "examined": after.log["examined"], "seconds": s})
    return out


def recall_bound(b: Bench):
    """Time, examined nodes and true recall by beta, against the exact walk."""
    _, st = b.batch(1e-3, 0.9)
    a, new = held(summary.build_anchors(st.nodes, st.thresholds, 3, width=len(b.space.predicates))), b.thr(1e-3, 0.6)
    _, truth = b.batch(1e-3, 0.6)
    exact = summary.SummaryStep(st, a, payload="cdf")
    exact.run(new)
    s, (_, after) = _timed(lambda: exact.run(new))
    out = [{"beta": None, "examined": after.log["examined"], "seconds": s}]
    valid = st.nodes.where((F.col("supp") >= new.sigma) & (F.col("conf") >= new.delta_ppm) & lattice.is_open(st.thresholds))
    for beta in (0.6, 0.7, 0.8, 0.9, 1.0):
        step = summary.RecallStep(st, a, beta)
        s, (_, after) = _timed(lambda step=step: step.run(new))
        out.append({"beta": beta, "rule_recall": metrics.recall(after.rules, truth.rules), "node_recall": metrics.recall(summary.neighbours(step.chosen(new), b.space), valid), **step.bound, "examined": after.log["examined"], "seconds": s})
    return out


def guidelines(b: Bench):
    _, want = b.batch(1e-3, 0.9)
    top = guide.sigma_max(b.spark, b.counter, b.space)
    plans = {"small_delay": guide.schedule_small_delay(top, 600_000, 6, rise_ppm=75_000), "best_first": guide.schedule_best_first(top, 10, fall_ppm=12_500)}
    out = []
    for name, plan in plans.items():
        s, (report, _) = _timed(lambda p=plan: guide.run_until_golden(b.miner, p, want.rules))
        out.append({"guideline": name, "iterations": len(report), "missing": report[-1]["missing"], "golden": want.rules.count(), "seconds": s})
    return out


def against_denial(b: Bench):
    """Constraints for all but a few pairs, read as rules: the share that the miner covers, and its rules beyond, as a share of theirs."""
    pool, goal, thr = [0, 1, 2, 3, 4, 5, 6, 10, 11], 1, b.thr(1e-4, 0.9)
    evidence_s, ev = _timed(lambda: EvidenceCounter.build(b.rel, b.space))
    s, dcs = _timed(lambda: held(baselines.DenialBaseline(b.spark, b.space, ev.table, pool, max_error_pairs=thr.sigma).run()))
    as_rules = [(goal, body) for body, p in baselines.dc_to_rules(b.space, [r["x"] for r in dcs.collect()]) if p == b.space.predicates[goal] and not body >> goal & 1]
    theirs = b.spark.createDataFrame(as_rules, "rhs int, x bigint")
    rule_s, st = _timed(lambda: LevelwiseMiner(b.spark, b.space.only(goal), b.counter).run(thr))
    got = metrics.compare_rules(st.rules, theirs, len(b.space.predicates))
    return [{"constraints": dcs.count(), "evidence_s": evidence_s, "search_s": s, "rules": st.rules.count(), "batch_s": rule_s, **got, "extra_share": got["extra"] / max(1, got["theirs"])}]


def against_association(b: Bench):
    items = baselines.items(b.rel, ["nation", "region", "seg", "band", "tier"]).persist()
    base = baselines.AssocBaseline(items)
    out = []
    for share in (0.01, 0.05, 0.002):
        s, n = _timed(lambda sh=share: base.itemsets(max(1, int(b.rows * sh))).count())
        out.append({"support": share, "itemsets": n, "seconds": s})
    return out


WORKLOADS = {f.__name__: f for f in (support_up, support_down, confidence_up, confidence_down, joint_signs, moving_start, data_size, other_relations, two_relations, radius, recall_bound, guidelines, against_denial, against_association, machines)}


def main(args: list[str]) -> None:
    cores = "*"
    if args[0] == "--cores":
        cores, args = args[1], args[2:]
    spark = SparkSession.builder.master(f"local[{cores}]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.driver.memory", "8g").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    b = Bench(spark, args[0])
    print(json.dumps({"rows": b.rows, "index_s": round(b.index_s, 2), "index_bytes": b.counter.index_bytes()}), flush=True)
    for name in args[1:] or WORKLOADS:
        for row in (WORKLOADS | {"one_step": one_step})[name](b):
            print(json.dumps({"workload": name} | {k: round(v, 3) if isinstance(v, float) else v for k, v in row.items()}), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
