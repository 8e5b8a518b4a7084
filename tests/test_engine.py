"""The miners against brute force, published examples and stored figures."""

import random

import pytest
from pyspark.sql import functions as F

from rulestep.model import PPM, Predicate, PredicateSpace, Thresholds
from rulestep.functions import ops
from rulestep.operators import apply, baselines, compact, cover, guide, metrics, state, summary
from rulestep.operators.storage import held
from rulestep.operators.batch import LevelwiseMiner
from rulestep.operators.steps import ConfidenceStep, JointStep, NoSummaryStep, SupportStep, apply_delta
from rulestep.plans import grouped
from rulestep.plans import lattice
from rulestep.plans.evidence import EvidenceCounter, counter_for, evidence, from_counts
from rulestep.queries import GEO, mini_example, unordered_nodes
from rulestep.sources import catalog as cat

SMALL, MIDDLE = "/root/testdata/sf0.001", "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def small(spark):
    return EvidenceCounter.build(cat.view(spark, SMALL, "geo"), GEO)


@pytest.fixture(scope="module")
def middle(spark):
    return EvidenceCounter.build(cat.view(spark, MIDDLE, "geo"), GEO)


def truth(counter, space, thr):
    """Rules by brute force over all masks; also the evaluated nodes."""
    ev = [(r.mask, r.pairs) for r in counter.table.collect()]
    rules, evaluated = set(), set()
    for t in space.targets:
        pool, conf, supp = space.pool_mask(t), {}, {}
        subs = [m for m in range(1 << len(space.predicates)) if m & ~pool == 0]
        for m in subs:
            xs = sum(n for e, n in ev if e & m == m)
            supp[m] = sum(n for e, n in ev if e & m == m and e >> t & 1)
            conf[m] = xs > 0 and supp[m] * PPM >= xs * thr.delta_ppm
        low = {}
        for m in sorted(subs, key=lambda m: bin(m).count("1")):
            parts = [m ^ 1 << b for b in range(len(space.predicates)) if m >> b & 1]
            low[m] = any(conf[p] or low[p] for p in parts)
            if supp[m] >= thr.sigma and conf[m] and not low[m]:
                rules.add((t, m))
            if all(supp[p] >= thr.sigma and not conf[p] and not low[p] for p in parts):
                evaluated.add((t, m))
    return rules, evaluated


def pairs_of(df):
    return {(r.rhs, r.x) for r in df.select("rhs", "x").collect()}


def five_places(spark):
    rel = [(1, "p", "X", 10, "U"), (2, "q", "X", 10, "U"), (3, "r", "X", 10, "U"), (4, "p", "Y", 20, "U"), (5, "w", "Y", 20, "V")]
    rel = spark.createDataFrame(rel, "row_id int, city string, country string, area int, citizen string")
    return unordered_nodes(spark, rel, cat.equality_space(["city", "country", "area", "citizen"], ["country"]), 1, (8, 12, 9))


def test_worked_example(spark):
    assert {(r.x, r.supp, r.xsupp) for r in five_places(spark).collect()} == {("3", 3, 6), ("2,3", 3, 3), ("0,3", 0, 1)}


def test_confidence_is_not_monotone_but_support_is(spark):
    rows = {r.x: r for r in five_places(spark).collect()}
    assert rows["2,3"].supp * rows["3"].xsupp > rows["3"].supp * rows["2,3"].xsupp and rows["0,3"].supp < rows["3"].supp


def test_pair_semantics(spark):
    rel = spark.createDataFrame([(1, "a"), (2, "a"), (3, None), (4, "b")], "row_id int, v string")
    space = PredicateSpace((cat.eq("v"), Predicate("t", "v", "<>", "s", "v")), {1: (0,)})
    count = lambda mode: {r.mask: r.pairs for r in evidence(rel, space, pairs=mode).collect()}
    assert count("ordered") == {1: 2, 2: 4, 0: 6} and count("all") == {1: 5, 2: 4, 0: 7} and count("unordered") == {1: 1, 2: 2, 0: 3}


def test_unordered_pairs_of_a_given_table(spark):
    """More rows than may be compared row by row, read by Spark; as many as by brute force over the pairs."""
    rows = [(r.seg, r.tier, r.nation, r.region) for r in cat.view(spark, "/root/testdata/sf0.01", "geo").collect()]
    found = mini_example(spark, "/root/testdata/sf0.01")
    assert len(rows) > 1000
    for x, by in (("3", (0,)), ("2,3", (0, 1)), ("0,3", (0, 2))):
        same = lambda cols: sum(all(a[c] == b[c] for c in cols) for i, a in enumerate(rows) for b in rows[:i])
        assert found.where(F.col("x") == x).select("supp", "xsupp").first() == (same((*by, 3)), same(by))


@pytest.mark.parametrize("sigma, delta, rules, nodes", [(2250, 0.75, {1: 6, 4: 8, 2: 2}, {1: 222, 4: 416, 2: 282}), (225, 0.95, {1: 6, 4: 9, 2: 2}, {1: 472, 4: 663, 2: 430})])
def test_batch_figures(spark, middle, sigma, delta, rules, nodes):
    st = LevelwiseMiner(spark, GEO, middle).run(Thresholds(sigma, round(delta * PPM)))
    count = lambda df: {r.rhs: r["count"] for r in df.groupBy("rhs").count().collect()}
    assert count(st.rules) == rules and count(st.nodes) == nodes


def test_batch_equals_brute_force_and_any_parent_growth(spark, small):
    thr = Thresholds(23, 900_000)
    rules, evaluated = truth(small, GEO, thr)
    st = LevelwiseMiner(spark, GEO, small).run(thr)
    assert pairs_of(st.rules) == rules and pairs_of(st.nodes) == evaluated
    any_ = LevelwiseMiner(spark, GEO, small, generation="any").run(thr)
    assert pairs_of(any_.rules) == rules and any_.log["evaluated"] > st.log["evaluated"]


def test_steps_of_one_kind(spark, small):
    base = LevelwiseMiner(spark, GEO, small).run(Thresholds(230, 750_000))
    for run, thr in [
        (lambda: SupportStep(base).run(2300), Thresholds(2300, 750_000)), (lambda: SupportStep(base).run(23), Thresholds(23, 750_000)),
        (lambda: ConfidenceStep(base).run(950_000), Thresholds(230, 950_000)), (lambda: ConfidenceStep(base).run(600_000), Thresholds(230, 600_000)),
        (lambda: NoSummaryStep(base).run(Thresholds(230, 600_000)), Thresholds(230, 600_000)), (lambda: JointStep(base).run(base.thresholds), base.thresholds),
    ]:
        delta, after = run()
        rules, _ = truth(small, GEO, thr)
        assert pairs_of(after.rules) == rules == pairs_of(apply_delta(base.rules, delta)), thr
        if thr == base.thresholds:
            assert delta.count() == 0


def test_support_step_looks_at_affected_nodes_only(spark, small):
    old, new = Thresholds(2300, 750_000), Thresholds(230, 750_000)
    st = LevelwiseMiner(spark, GEO, small).run(old)
    _, after = SupportStep(st).run(new.sigma)
    affected = metrics.affected_nodes(after.nodes, old, new, 12)
    assert after.log["evaluated"] == affected.count() == len(truth(small, GEO, new)[1] - truth(small, GEO, old)[1])
    assert metrics.boundedness_ratio(after.log["evaluated"], affected.count()) == 1


def test_random_walk_equals_brute_force(spark, small):
    rnd = random.Random(13)
    space = GEO.only(1, 4)
    st = LevelwiseMiner(spark, space, small).run(Thresholds(230, 750_000))
    for _ in range(7):
        thr = Thresholds(rnd.choice([10, 23, 100, 230, 1000, 2300]), rnd.choice([500_000, 600_000, 750_000, 900_000, 950_000, PPM]))
        delta, nxt = JointStep(st).run(thr)
        assert pairs_of(nxt.rules) == truth(small, space, thr)[0] == pairs_of(apply_delta(st.rules, delta)), thr
        st = nxt


@pytest.mark.parametrize("k, anchors, used, examined", [(1, {1: 99, 4: 157}, {1: 23, 4: 10}, {1: 104, 4: 68}), (3, {1: 41, 4: 67}, {1: 9, 4: 6}, {1: 137, 4: 119})])
def test_summary_figures(spark, middle, k, anchors, used, examined):
    space = GEO.only(1, 4)
    st = LevelwiseMiner(spark, space, middle).run(Thresholds(2250, 900_000))
    a = held(summary.build_anchors(st.nodes, st.thresholds, k, width=12))
    count = lambda df: {r.rhs: r["count"] for r in df.groupBy("rhs").count().collect()}
    assert count(a) == anchors and summary.uncovered(st.nodes, a, st.thresholds, k, 12).count() == 0
    thr = Thresholds(2250, 600_000)
    walk = summary.SummaryStep(st, a, payload="max")
    assert count(walk.chosen(thr)) == used and count(summary.neighbours(walk.chosen(thr), space)) == examined
    want = truth(middle, space, thr)[0]
    assert pairs_of(walk.run(thr)[1].rules) == want
    short = summary.SummaryStep(st, a, payload="interval")
    delta, after = short.run(thr)
    assert pairs_of(after.rules) == want and after.log["examined"] < sum(examined.values())
    assert delta.where("op = '+'").count() == a.select(summary.valid_count(thr.delta_ppm, thr.sigma, "interval").alias("n")).agg(F.sum("n")).first()[0]


def test_recall_bound(spark, middle):
    """Each bound below 1 examines fewer nodes than the exact walk and finds its share of the valid nodes."""
    space = GEO.only(1, 4)
    st = LevelwiseMiner(spark, space, middle).run(Thresholds(2250, 900_000))
    a = held(summary.build_anchors(st.nodes, st.thresholds, 3, width=12))
    thr = Thresholds(2250, 600_000)
    exact = summary.SummaryStep(st, a, payload="cdf").run(thr)[1]
    valid = pairs_of(st.nodes.where(lattice.is_open(st.thresholds) & (F.col("conf") >= thr.delta_ppm) & (F.col("supp") >= thr.sigma)))
    for beta in (0.6, 0.8, 1.0):
        step = summary.RecallStep(st, a, beta)
        _, after = step.run(thr)
        reached = pairs_of(summary.neighbours(step.chosen(thr), space)) & valid
        assert step.bound["valid"] == len(valid) and step.bound["missed"] <= step.bound["allowed"]
        assert len(reached) >= beta * len(valid)
        assert after.log["examined"] < exact.log["examined"] if beta < 1 else pairs_of(after.rules) == pairs_of(exact.rules) == truth(middle, space, thr)[0]


def test_anchors_equal_greedy_selection_one_by_one(spark, middle):
    space = GEO.only(1)
    st = LevelwiseMiner(spark, space, middle).run(Thresholds(2250, 900_000))
    got = {(r.level, r.x): r.n for r in summary.build_anchors(st.nodes, st.thresholds, 2, width=12).collect()}
    want: dict = {}
    for r in sorted(st.nodes.where(lattice.is_open(st.thresholds)).collect(), key=lambda r: (r.level, summary._pids(r.x))):
        mine = next((a for a in want if a[0] == r.level and summary.covers(a[1], r.x, 2)), (r.level, r.x))
        want[mine] = want.get(mine, 0) + 1
    assert got == want


def test_greedy_needs_no_fewer_anchors_than_the_best_choice():
    rnd = random.Random(3)
    for _ in range(20):
        nodes = sorted({sum(1 << b for b in rnd.sample(range(6), 2)) for _ in range(6)}, key=summary._pids)
        greedy = []
        for x in nodes:
            if not any(summary.covers(a, x, 1) for a in greedy):
                greedy.append(x)
        best = summary.optimal_summary(nodes, 1)
        assert len(greedy) >= len(best) and all(any(summary.covers(a, x, 1) for a in best) for x in nodes)
        assert summary.optimal_summary(nodes, 1, budget=len(best) - 1) is None and len(summary.optimal_summary(nodes, 1, budget=6)) == len(best)


def test_payload_counts_missed_rules(spark):
    """Hundred covered nodes of which a tenth reach the new confidence: ten would be missed."""
    df = spark.createDataFrame([(0, 1, [{"conf": 100_000 * (i + 1), "supp": 50, "cnt": 10} for i in range(10)])], "rhs int, x long, cdf array<struct<conf:int,supp:long,cnt:long>>")
    assert df.select(summary.valid_count(1_000_000, 1, "cdf").alias("n")).first().n == 10


def test_compact_walk_equals_brute_force(spark, small):
    """Any walk of thresholds on rules, frontier and anchors only gives the batch result."""
    rnd = random.Random(29)
    space = GEO.only(1, 4)
    st = compact.start(spark, space, small, Thresholds(230, 900_000))
    assert pairs_of(st.rules) == truth(small, space, st.thresholds)[0]
    for thr in [Thresholds(23, 600_000), Thresholds(2300, 600_000), Thresholds(23, 750_000)] + [Thresholds(rnd.choice([10, 23, 230, 2300]), rnd.choice([500_000, 600_000, 750_000, 900_000, PPM])) for _ in range(3)]:
        delta, nxt = compact.CompactStep(st).run(thr)
        assert pairs_of(nxt.rules) == truth(small, space, thr)[0] == pairs_of(apply_delta(st.rules, delta)), thr
        st = nxt
    size = st.sizes()
    assert size["anchor_bytes"] > 0 and size["closed"] == st.closed.count()


@pytest.mark.parametrize("to", [(2300, PPM), (2300, 600_000), (23, PPM), (23, 600_000)])
def test_compact_recall_of_all_signs(spark, small, to):
    space = GEO.only(1, 4)
    base = LevelwiseMiner(spark, space, small).run(Thresholds(230, 900_000))
    thr = Thresholds(*to)
    valid = pairs_of(base.nodes.where(lattice.is_open(base.thresholds) & (F.col("conf") >= thr.delta_ppm) & (F.col("supp") >= thr.sigma)))
    step = compact.CompactStep(compact.of_batch(base), beta=0.7)
    picked, near, log = step._walk(thr)
    reached = pairs_of(near) & valid if near is not None else set()
    assert log["valid"] == len(valid) and len(reached) >= 0.7 * len(valid)
    _, after = step.run(thr)
    if not valid:
        assert pairs_of(after.rules) == truth(small, space, thr)[0]


def test_state_on_disk(spark, small, tmp_path):
    space = GEO.only(1)
    st = LevelwiseMiner(spark, space, small).run(Thresholds(230, 900_000))
    state.save(st, str(tmp_path), 1, summary.build_anchors(st.nodes, st.thresholds, 2, width=12))
    _, nxt = JointStep(st).run(Thresholds(23, 900_000))
    state.save(nxt, str(tmp_path), 2)
    assert pairs_of(state.load(spark, str(tmp_path), space, small).rules) == pairs_of(nxt.rules)
    back = state.load(spark, str(tmp_path), space, small, version=1)
    assert back.thresholds == st.thresholds and pairs_of(JointStep(back).run(nxt.thresholds)[1].rules) == pairs_of(nxt.rules)
    assert metrics.size_report(spark, str(tmp_path)) > 0


def test_cover_levels(spark, middle):
    space = GEO.only(1)
    st = LevelwiseMiner(spark, space, middle).run(Thresholds(2250, 900_000))
    assert cover.cover(st.rules, space, level="subset").count() == 8
    assert cover.cover(st.rules, space, level="mirror").count() == 3
    kept = pairs_of(cover.cover(st.rules, space, level="closure"))
    for rhs, x in pairs_of(st.rules):
        assert cover.closure(space, sorted(kept), x) >> rhs & 1


def test_denial_constraints(spark, small):
    pool = [0, 1, 2, 4, 5, 6, 11]
    got = {r.x for r in baselines.DenialBaseline(spark, GEO, small.table, pool).run().collect()}
    ev = [r.mask for r in small.table.collect()]
    empty = [m for m in range(1, 1 << 12) if m & ~sum(1 << p for p in pool) == 0 and not any(e & m == m for e in ev)]
    assert got == {m for m in empty if not any(n != m and n & m == n for n in empty)}
    some = baselines.DenialBaseline(spark, GEO, small.table, pool, max_error_pairs=200).run()
    assert some.count() and some.agg(F.max("pairs")).first()[0] <= 200
    x = next(iter(got))
    assert all(bin(body).count("1") == bin(x).count("1") - 1 for body, _ in baselines.dc_to_rules(GEO, [x]))
    assert baselines.rules_to_dc(GEO, [(1, 1)])[0][1].op == "<>"


def test_association_baseline_is_incremental(spark):
    it = baselines.items(cat.view(spark, SMALL, "geo"), ["nation", "region", "seg"])
    base = baselines.AssocBaseline(it)
    low = {(r.itemset, r.freq) for r in base.itemsets(5).collect()}
    high = {(r.itemset, r.freq) for r in base.itemsets(20).collect()}
    assert base.mined_at == 5 and high == {x for x in low if x[1] >= 20} and high


def test_grouped_counts_equal_evidence(spark, small):
    rel = cat.view(spark, SMALL, "geo")
    g = grouped.GroupedCounter(rel, GEO)
    ev = [(r.mask, r.pairs) for r in small.table.collect()]
    for mask in (1, 5, 1 | 32 | 64, 1 | 32 | 256, 32, 2048, 1 | 2048, 512, 1 | 512, 4 | 16 | 512, 1024, 512 | 2048, 2 | 2048, 1 | 32 | 512):
        assert int(g.pairs(mask).first()["n"]) == sum(n for e, n in ev if e & mask == mask), mask
    ahead = grouped.GroupedCounter.build(rel, GEO)
    assert ahead.ahead and {tuple(r) for r in from_counts(ahead).collect()} == set(ev)


def test_grouped_counts_by_ranges(spark, small, monkeypatch):
    monkeypatch.setattr(grouped, "RANGE_ROWS", 50)
    g = grouped.GroupedCounter(cat.view(spark, SMALL, "geo"), GEO)
    ev = [(r.mask, r.pairs) for r in small.table.collect()]
    for mask in (512, 1 | 512, 32 | 512 | 1024):
        assert int(g.pairs(mask).first()["n"]) == sum(n for e, n in ev if e & mask == mask), mask


def _by_pairs(left, right, space, same):
    """Pairs by mask, by comparing all rows."""
    from collections import Counter

    compare = {"=": lambda a, b: a == b, "<>": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b}
    out: Counter = Counter()
    for i, t in enumerate(left):
        for j, s in enumerate(right):
            if same and i == j:
                continue
            rows, mask = {"t": t, "s": s}, 0
            for k, p in enumerate(space.predicates):
                a, b = rows[p.var][p.attr], p.const if p.is_const else rows[p.var2][p.attr2]
                mask |= (a is not None and b is not None and compare[p.op](a, b)) << k
            out[mask] += 1
    return out


def test_grouped_counts_with_nulls_cross_attributes_and_two_relations(spark):
    rnd = random.Random(1)
    pick = lambda n: [{"a": rnd.choice([1, 2, 3, None]), "b": rnd.choice([1, 2, None]), "v": rnd.choice([1.0, 2.0, 2.0, 5.0, None])} for _ in range(n)]
    left, right = pick(25), pick(17)
    schema = "a int, b int, v double"
    for op in ("<", "<=", ">", ">="):
        space = PredicateSpace((cat.eq("a"), Predicate("t", "a", "=", "s", "b"), Predicate("t", "v", op, "s", "v"), Predicate("t", "b", "<>", "s", "b"), Predicate("s", "a", "=", const=2), Predicate("t", "v", "<", const=3.0)), {})
        l, r = spark.createDataFrame([tuple(x.values()) for x in left], schema), spark.createDataFrame([tuple(x.values()) for x in right], schema)  # noqa: E741
        for counter, want in ((grouped.GroupedCounter.build(l, space), _by_pairs(left, left, space, True)), (grouped.GroupedCounter.build(l, space, other=r), _by_pairs(left, right, space, False))):
            assert {x.mask: x.pairs for x in from_counts(counter).collect()} == dict(want), op


def test_null_agrees_with_nothing_but_hides_no_other_set(spark):
    rel = spark.createDataFrame([(1, None), (1, None), (1, 2), (1, 2), (None, 2)], "a int, b int")
    assert {(r.gid, r.n) for r in grouped.equality_sets(rel, [["a"], ["b"], ["a", "b"]]).collect()} == {(1, 12), (2, 6), (0, 2)}


def test_evidence_limits_are_enforced(spark):
    rel = spark.range(1200).selectExpr("id AS row_id", "id AS v", *[f"id % {k + 2} AS c{k}" for k in range(15)])
    space = cat.equality_space(["v", *[f"c{k}" for k in range(15)]], ["v"])
    with pytest.raises(ValueError):
        evidence(rel, space)
    with pytest.raises(ValueError):
        evidence(rel, space, pairs="unordered")
    with pytest.raises(ValueError):
        EvidenceCounter(rel, 300_000)
    few = cat.equality_space(["c0", "c1", "c3"], ["c3"], [("c0", 1)])
    assert LevelwiseMiner(spark, few, counter_for(rel, few)).run(Thresholds(1, PPM)).log["evaluated"] > 0


def test_no_pairs_of_rows_in_the_plan(spark):
    """Counting customers by place, which hold a continuous column, joins no rows with rows."""
    c = grouped.GroupedCounter(cat.view(spark, SMALL, "geo"), GEO)
    c.roles()
    nodes = spark.createDataFrame([(1, 512 | 1, 2)], "rhs int, x bigint, level int")
    plans = [c._count_atoms([0, 1], [0, 32], o)._jdf.queryExecution().executedPlan().toString() for o in (-1, 9)]
    plans.append(c.count(nodes)._jdf.queryExecution().executedPlan().toString())
    assert not any(w in p for p in plans for w in ("NestedLoop", "CartesianProduct"))
    assert metrics.affected_entries(c, lambda: c.count(nodes))[0] == 0 and c.index_bytes() > 0


def test_cover_closure_knows_order_and_transitivity():
    p = (Predicate("t", "v", "<", "s", "v"), Predicate("t", "v", "<=", "s", "v"), Predicate("t", "v", "<>", "s", "v"), Predicate("t", "a", "=", "s", "b"), Predicate("t", "c", "=", "s", "b"), Predicate("t", "c", "=", "s", "d"), Predicate("t", "a", "=", "s", "d"), cat.eq("v"), Predicate("t", "v", ">=", "s", "v"))
    space = PredicateSpace(p, {})
    assert cover.closure(space, [], 1) == 0b111 and cover.closure(space, [], 0b111000) == 0b1111000
    assert cover.closure(space, [], 1 << 1 | 1 << 8) >> 7 & 1 and cover.closure(space, [], 1 << 7) & (1 << 1 | 1 << 8) == 1 << 1 | 1 << 8


def test_comparison_with_other_rules(spark):
    ours = spark.createDataFrame([(1, 1), (1, 6), (2, 8)], "rhs int, x bigint")
    theirs = spark.createDataFrame([(1, 3), (1, 8), (2, 8)], "rhs int, x bigint")
    assert metrics.compare_rules(ours, theirs, 5) == {"theirs": 3, "covered": 2, "extra": 1}
    assert metrics.scaling_report({1: 8.0, 4: 2.5})[1]["speedup"] == 3.2


def test_ties_and_nulls_of_helpers(spark):
    fix = apply.suggest_repair(spark.createDataFrame([(1, "g", "e"), (2, "g", "c")], "id int, g string, v string"), "id", ["g"], "v").collect()
    assert [(r.id, r.old, r.new) for r in fix] == [(1, "e", "c")]
    left = spark.createDataFrame([(1, 5, 0)], "u int, ts int, _v int")
    right = spark.createDataFrame([(1, 5, v) for v in (3, 9, 4, None)], "u int, ts int, w int")
    assert ops.asof(left, right, "u", "ts", "w").collect()[0].asDict() == {"u": 1, "ts": 5, "_v": 0, "last_w": 9}
    some = spark.createDataFrame([(None,), ("x",)], "v string")
    assert [ops.filter_const(some, "v", op, "x").count() for op in ("=", "<>", "<=")] == [1, 0, 1] and ops.filter_const(some, "v", "=", None).count() == 0
    with pytest.raises(ValueError):
        apply.valuations({"p": left}, apply.WrittenRule({"t": "p", "s": "p"}, (), Predicate("t", "u", "=", "s", "u")))


def test_schedules_and_golden_search(spark, small):
    space = GEO.only(1)
    miner = LevelwiseMiner(spark, space, small)
    golden = miner.run(Thresholds(23, 900_000)).rules
    top = guide.sigma_max(spark, small, space)
    for schedule in (guide.schedule_small_delay(top, 600_000, 5, rise_ppm=75_000), guide.schedule_best_first(top, 9, fall_ppm=12_500)):
        report, found = guide.run_until_golden(miner, [*schedule, Thresholds(23, 900_000)], golden)
        assert report[-1]["missing"] == 0 and pairs_of(found) == pairs_of(golden)
    assert [t.delta_ppm for t in guide.schedule_small_delay(top, 600_000, 3)] == [600_000, 650_000, 700_000]


def test_written_rules(spark):
    people = spark.createDataFrame([(1, "US", 5, None), (2, "US", 7, "a"), (3, "NO", 7, "a")], "id int, c string, y int, n string")
    rule = apply.WrittenRule({"t": "p", "s": "p"}, (Predicate("t", "c", "=", const="US"), Predicate("s", "n", "=", "t", "n")), Predicate("t", "c", "=", "s", "c"))
    q = apply.quality({"p": people}, rule, {"p": "id"}, pairs="ordered").first()
    assert (q.supp, q.xsupp) == (0, 1)
    assert [(r.t_id, r.s_id) for r in apply.violations({"p": people}, rule, {"p": "id"}).collect()] == [(2, 3)]
    assert not apply.satisfies({"p": people}, [rule], {"p": "id"})
    people.createOrReplaceTempView("p")
    assert [(r.t_id, r.s_id) for r in spark.sql(apply.rule_to_sql(rule, {"p": "id"})).collect()] == [(2, 3)]
    assert [(r.row, r.score) for r in apply.violation_scores({"p": people}, [rule], {"p": "id"}, "p").collect()] == [(2, 1)]
    fix = apply.suggest_repair(spark.createDataFrame([(i, "g", "v" if i < 3 else "w") for i in range(4)], "id int, g string, v string"), "id", ["g"], "v").collect()
    assert [(r.id, r.old, r.new) for r in fix] == [(3, "w", "v")]


@pytest.mark.parametrize("op", ["<>", "="])
@pytest.mark.parametrize("most", [10, 2])
def test_keys_that_meet_are_counted_without_pairs(spark, monkeypatch, op, most):
    """Against brute force, with keys of many and of no values, repeated rows and null values; also when keys are joined."""
    monkeypatch.setattr(grouped, "MOST_VALUES", most)
    rnd = random.Random(4)
    cust = [(i,) for i in range(30)]
    orders = [(i, rnd.choice([None, *range(25)]), rnd.choice([None, *range(12)]), rnd.choice("UL")) for i in range(150)] + [(1000 + i, 26, i, "U") for i in range(12)]
    rels = {"c": spark.createDataFrame(cust, "ck int"), "o": spark.createDataFrame(orders, "ok int, oc int, d int, p string")}
    when = (Predicate("a", "oc", "=", "p", "ck"), Predicate("b", "oc", "=", "q", "ck"), Predicate("a", "d", "=", "b", "d"), Predicate("a", "p", "=", const="U"), Predicate("b", "p", "=", const="L"))
    rule = apply.WrittenRule({"p": "c", "a": "o", "b": "o", "q": "c"}, when, Predicate("p", "ck", op, "q", "ck"))
    met = {(a[1], b[1]) for a in orders for b in orders if a[3] == "U" and b[3] == "L" and a[2] is not None and a[2] == b[2] and a[1] is not None and b[1] is not None}
    q = apply.quality(rels, rule, {"c": "ck", "o": "ok"})
    assert (q.first().supp, q.first().xsupp) == (sum((a == b) == (op == "=") for a, b in met), len(met)) and 0 < q.first().supp < len(met)


def test_equalities_of_a_written_rule_are_join_keys(spark):
    r = spark.createDataFrame([(1, 1, 2), (2, 1, None), (3, None, 1)], "id int, g int, y int")
    rule = apply.WrittenRule({"t": "r", "s": "r"}, (Predicate("t", "g", "=", "s", "g"),), Predicate("t", "y", "<=", "s", "y"))
    assert "NestedLoop" not in apply.valuations({"r": r}, rule)._jdf.queryExecution().executedPlan().toString()
    assert apply.quality({"r": r}, rule, {"r": "id"}).first() == (1, 4)


def test_large_right_side_is_not_broadcast(spark, monkeypatch):
    left, right = spark.createDataFrame([(1,), (2,), (None,)], "a int"), spark.createDataFrame([(2,), (2,), (3,)], "b int")
    join = lambda how: ops.equi(left, right, F.col("a") == F.col("b"), how, "broadcast")
    plan = lambda how: join(how)._jdf.queryExecution().executedPlan().toString()
    kinds = ("inner", "left", "right", "full")
    before = [sorted(map(str, join(h).collect())) for h in kinds]
    assert "BroadcastHashJoin" in plan("inner")
    monkeypatch.setattr(ops, "MOST_BROADCAST", 8)
    assert "Broadcast" not in plan("inner") and "Broadcast" not in plan("left")
    assert [sorted(map(str, join(h).collect())) for h in kinds] == before


def test_space_from_data(spark):
    rel = cat.view(spark, SMALL, "geo")
    space = cat.build_space(rel, ["region"], attrs=["nation", "region", "seg"], order_attrs=("bal",), const_top_k=1)
    assert space.predicates[0] == cat.eq("nation") and any(p.op == "<=" for p in space.predicates) and any(p.is_const for p in space.predicates)
    assert space.restrict("fd").pools == {1: (0, 2)}
    counter = EvidenceCounter.build(rel, space)
    st = LevelwiseMiner(spark, space, counter).run(Thresholds(23, 750_000))
    cut = cat.select_pool(space, st.nodes, 1, rel.count() * (rel.count() - 1))
    assert 0 in cut.pools[1] and len(cut.pools[1]) < len(space.pools[1])


def test_helpers_keep_columns_of_clashing_names_and_skip_empty_ranges(spark):
    left = spark.createDataFrame([(5, 1, "a"), (25, 2, "b")], "v int, _b int, _n string")
    right = spark.createDataFrame([(0, 7, 30), (30, 20, 31)], "lo int, hi int, __b int")
    assert [r.asDict() for r in ops.range_join(left, right, "v", "lo", "hi", 10).collect()] == [{"v": 5, "_b": 1, "_n": "a", "lo": 0, "hi": 7, "__b": 30}]
    assert [tuple(r) for r in ops.topk(left, ["v"], 1, ["_b"]).orderBy("v").collect()] == [(5, 1, "a"), (25, 2, "b")]
    rows = spark.createDataFrame([(1, "2024-01-01 00:00:00", 3), (1, "2024-01-01 00:05:00", 4)], "u int, ts string, _b int")
    assert [tuple(r) for r in ops.interval_join(rows, rows, "u", "ts", 600).select("l._b", "r._b").orderBy("l._b", "r._b").collect()] == [(3, 3), (3, 4), (4, 4)]


def test_metamorphic(spark, small):
    """Repeating every row k times multiplies counts of all pairs by k squared; order and partitions change nothing."""
    rel = cat.view(spark, SMALL, "geo")
    once = {r.mask: r.pairs for r in evidence(rel, GEO, pairs="all").collect()}
    twice = {r.mask: r.pairs for r in evidence(rel.union(rel).repartition(5), GEO, pairs="all").collect()}
    assert twice == {m: 4 * n for m, n in once.items()}


def test_thresholds():
    assert Thresholds.of(0.001, 0.75, 1500, 1500) == Thresholds(2250, 750_000) and Thresholds.of(1e-9, 1, 10, 10).sigma == 1
    with pytest.raises(ValueError):
        Thresholds(0, 1)
    assert Thresholds(100, 800_000).moved(factor=0.1, delta_add_ppm=300_000) == Thresholds(10, PPM)
