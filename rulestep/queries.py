"""Registered queries of the miners and of the operators around them, with SQL for the same rows."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulestep.functions import ops
from rulestep.model import Predicate, PredicateSpace, Thresholds
from rulestep.operators import apply, baselines, cover, guide, metrics, summary
from rulestep.operators import compact
from rulestep.operators.batch import LevelwiseMiner, pid_list, rule_table
from rulestep.operators.steps import ConfidenceStep, JointStep, NoSummaryStep, SupportStep
from rulestep.operators.storage import held, shared_folder
from rulestep.plans import grouped
from rulestep.plans.evidence import EvidenceCounter, counter_for, evidence
from rulestep.sources import catalog as cat
from rulestep.sources.catalog import table, view
from rulestep.streaming import streams

QUERIES: dict = {}
SQL: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


# -- SQL that answers mining questions by brute force over all masks ----------

_PIDS = "array_to_string(list_filter(range(0, 20), lambda i: (x >> i) & 1 = 1), ',')"


def _sql_predicate(p: Predicate) -> str:
    lit = f"'{p.const}'" if isinstance(p.const, str) else str(p.const)
    return f"{p.var}.{p.attr} {p.op} " + (lit if p.is_const else f"{p.var2}.{p.attr2}")


def _sql_nodes(view_sql: str, space: PredicateSpace, *, classes: bool = False, other: str | None = None) -> str:
    """CTEs ev and node; ``classes`` pairs classes of equal rows instead of rows, ``other`` pairs the rows of two relations."""
    mask = " + ".join(f"CASE WHEN {_sql_predicate(p)} THEN {1 << i} ELSE 0 END" for i, p in enumerate(space.predicates))
    pools = ", ".join(f"({t}, {space.pool_mask(t)})" for t in space.targets)
    ev = f"SELECT mask, count(*)::BIGINT AS pairs FROM (SELECT ({mask})::BIGINT AS mask FROM rel t, rel s WHERE t.row_id <> s.row_id) GROUP BY 1"
    if classes:
        attrs = ", ".join(space.attributes)
        ev = f"SELECT mask, sum(n)::BIGINT AS pairs FROM (SELECT ({mask})::BIGINT AS mask, t.w * s.w - CASE WHEN t.c = s.c THEN t.w ELSE 0 END AS n FROM cls t, cls s) GROUP BY 1 HAVING sum(n) > 0"
        view_sql = f"{view_sql}), cls AS (SELECT *, row_number() OVER () AS c FROM (SELECT {attrs}, count(*) AS w FROM rel GROUP BY {attrs})"
    if other:
        ev = f"SELECT mask, count(*)::BIGINT AS pairs FROM (SELECT ({mask})::BIGINT AS mask FROM rel t, rel2 s) GROUP BY 1"
        view_sql = f"{view_sql}), rel2 AS ({other}"
    return f"""WITH rel AS ({view_sql}),
ev AS ({ev}),
pools(rhs, pool) AS (VALUES {pools}),
node AS (SELECT rhs, x, bit_count(x)::INT AS level, coalesce(sum(pairs) FILTER ((mask >> rhs) & 1 = 1), 0)::BIGINT AS supp, coalesce(sum(pairs), 0)::BIGINT AS xsupp
  FROM pools JOIN (SELECT range::BIGINT AS x FROM range(0, {1 << len(space.predicates)})) m ON (x & ~pool) = 0 LEFT JOIN ev ON (mask & x) = x GROUP BY 1, 2)"""


def _sql_level(i: int, sigma: str, delta: int) -> str:
    """CTEs c{i} (confident), r{i} (rules), o{i} (open) and e{i} (evaluated) at given thresholds."""
    return f""",
c{i} AS (SELECT rhs, x FROM node WHERE xsupp > 0 AND supp * 1000000 >= xsupp * {delta}),
r{i} AS (SELECT n.* FROM node n SEMI JOIN c{i} USING (rhs, x) WHERE supp >= {sigma} AND NOT EXISTS (SELECT 1 FROM c{i} c WHERE c.rhs = n.rhs AND (c.x & n.x) = c.x AND c.x <> n.x)),
o{i} AS (SELECT rhs, x FROM node n WHERE supp >= {sigma} AND NOT EXISTS (SELECT 1 FROM c{i} c WHERE c.rhs = n.rhs AND (c.x & n.x) = c.x)),
e{i} AS (SELECT n.rhs, n.x, n.supp, n.xsupp FROM (SELECT *, unnest(CASE WHEN x = 0 THEN [0] ELSE list_filter([1::BIGINT << k FOR k IN range(0, 20)], lambda b: (x & b) <> 0) END) AS b FROM node) n LEFT JOIN o{i} o ON n.rhs = o.rhs AND o.x = xor(n.x, n.b) GROUP BY 1, 2, 3, 4 HAVING n.x = 0 OR count(o.x) = count(*))"""


def _sql_sigma(base: str, fraction: str) -> str:
    return f"(SELECT greatest(1, ceil({fraction} * count(*) * count(*))) FROM {base})"


def _sql_delta(a: int, b: int) -> str:
    return f"""
SELECT '+' AS op, rhs::INT AS rhs, {_PIDS} AS x, supp, xsupp FROM r{b} ANTI JOIN r{a} USING (rhs, x)
UNION ALL SELECT '-', rhs::INT, {_PIDS}, supp, xsupp FROM r{a} ANTI JOIN r{b} USING (rhs, x)"""


_RULES = f"\nSELECT rhs::INT AS rhs, {_PIDS} AS x, supp, xsupp FROM r1"


# -- relations and starts ------------------------------------------------------

def _counter(spark: SparkSession, sf_dir: str, name: str, space: PredicateSpace):
    """Counter of a view: grouped counts, from an index made now."""
    return counter_for(view(spark, sf_dir, name), space)


def _geo_evidence(spark: SparkSession, sf_dir: str) -> EvidenceCounter:
    return EvidenceCounter.build(view(spark, sf_dir, "geo"), GEO)


GEO = cat.geo_space()
DOC = cat.equality_space(["text_key", "lang", "source", "n_band", "quality", "toxic"], ["lang", "quality"])
DIALOG = cat.equality_space(["turn", "role", "len_band"], ["role", "turn"], [("role", "user"), ("role", "system")])
PAGE = cat.equality_space(["scheme", "host", "url_lang", "html_lang"], ["html_lang", "url_lang"], [("scheme", "https")])
CLICK = cat.equality_space(["event_type", "hour", "value_band"], ["event_type", "value_band"], [("event_type", "purchase")])
PART = cat.equality_space(["brand", "type", "size_band", "word1", "word2"], ["brand", "type"])
_BASE = {"geo": "customer", "doc": "rel", "dialog": "conversations", "page": "pages", "part": "part", "line": "lineitem", "click": "events"}


def _rows(spark, sf_dir, name) -> int:
    return view(spark, sf_dir, name).count()


def _geo_thr(spark, sf_dir, fraction: float, delta: float) -> Thresholds:
    n = table(spark, sf_dir, "customer").count()
    return Thresholds.of(fraction, delta, n, n)


def _mine(spark, sf_dir, name, space, fraction, delta):
    n = _rows(spark, sf_dir, name)
    return LevelwiseMiner(spark, space, _counter(spark, sf_dir, name, space)).run(Thresholds.of(fraction, delta, n, n))


def _shown(delta: DataFrame, space: PredicateSpace) -> DataFrame:
    return delta.select("op", "rhs", pid_list(F.col("x"), len(space.predicates)).alias("x"), "supp", "xsupp")


# -- worked rule shapes ---------------------------------------------------------

_KEYS = {"orders": "o_orderkey", "conversations": "row_id", "place": "c_custkey", "customer": "c_custkey"}


@register("q01_rule_disjoint", "SELECT (sum(a.n) * any_value(b.n))::BIGINT AS xsupp, (sum(a.n) * any_value(b.n) - (SELECT sum(f.n * o.n) FROM (SELECT o_custkey, count(*) AS n FROM orders WHERE o_orderstatus = 'F' GROUP BY 1) f JOIN (SELECT o_custkey, count(*) AS n FROM orders WHERE o_orderstatus = 'O' GROUP BY 1) o USING (o_custkey)))::BIGINT AS supp FROM (SELECT count(*) AS n FROM orders WHERE o_orderstatus = 'F') a, (SELECT count(*) AS n FROM orders WHERE o_orderstatus = 'O') b")
def rule_disjoint(spark, sf_dir):
    """Orders with status F and O belong to different customers: counted from groups, no pairs are formed."""
    o = table(spark, sf_dir, "orders")
    c = grouped.GroupedCounter(o, PredicateSpace((Predicate("t", "o_orderstatus", "=", const="F"), Predicate("s", "o_orderstatus", "=", const="O"), Predicate("t", "o_custkey", "<>", "s", "o_custkey")), {2: (0, 1)}))
    return c.pairs(7).withColumnRenamed("n", "supp").join(c.pairs(3).withColumnRenamed("n", "xsupp"), F.lit(True))


_TURNS = apply.WrittenRule({"t": "conversations", "s": "conversations"}, (Predicate("t", "conv_id", "=", "s", "conv_id"), Predicate("t", "role", "=", const="system"), Predicate("s", "role", "=", const="assistant")), Predicate("t", "turn", "<=", "s", "turn"))


@register("q02_rule_order", "SELECT count(*) FILTER (t.turn <= s.turn)::BIGINT AS supp, count(*)::BIGINT AS xsupp FROM conversations t JOIN conversations s ON t.conv_id = s.conv_id WHERE t.role = 'system' AND s.role = 'assistant'")
def rule_order(spark, sf_dir):
    c = table(spark, sf_dir, "conversations").withColumn("row_id", F.col("conv_id") * 1000 + F.col("turn"))
    return apply.quality({"conversations": c}, _TURNS, _KEYS)


@register("q03_rule_const", "SELECT count(*) FILTER (r_name = 'AMERICA')::BIGINT AS supp, count(*)::BIGINT AS xsupp FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE n_name = 'NATION_1'")
def rule_const(spark, sf_dir):
    nations = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    place = table(spark, sf_dir, "customer").join(nations, F.col("c_nationkey") == F.col("n_nationkey"))
    return grouped.unary_counts(place, ["n_name = 'NATION_1'"], ["r_name = 'AMERICA'"])


@register("q04_rule_four_variables", "SELECT count(*) FILTER (c1 <> c2)::BIGINT AS supp, count(*)::BIGINT AS xsupp FROM (SELECT DISTINCT a.o_custkey AS c1, b.o_custkey AS c2 FROM orders a JOIN orders b ON a.o_orderdate = b.o_orderdate WHERE a.o_orderpriority = '1-URGENT' AND b.o_orderpriority = '5-LOW')")
def rule_four_variables(spark, sf_dir):
    rule = apply.WrittenRule(
        {"p": "customer", "a": "orders", "b": "orders", "q": "customer"},
        (Predicate("a", "o_custkey", "=", "p", "c_custkey"), Predicate("b", "o_custkey", "=", "q", "c_custkey"), Predicate("a", "o_orderdate", "=", "b", "o_orderdate"), Predicate("a", "o_orderpriority", "=", const="1-URGENT"), Predicate("b", "o_orderpriority", "=", const="5-LOW")),
        Predicate("p", "c_custkey", "<>", "q", "c_custkey"),
    )
    rels = {"customer": table(spark, sf_dir, "customer").select("c_custkey"), "orders": table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")}
    return apply.quality(rels, rule, _KEYS)


def _pairs_sql(view_sql, x, y):
    return f"WITH rel AS ({view_sql}) SELECT count(*) FILTER ({y})::BIGINT AS supp, count(*)::BIGINT AS xsupp FROM rel t JOIN rel s ON {x} AND t.row_id <> s.row_id"


def _node(spark, sf_dir, name, space, rhs, mask):
    supp, xsupp = (grouped.GroupedCounter(view(spark, sf_dir, name), space).pairs(m) for m in (mask | 1 << rhs, mask))
    return supp.withColumnRenamed("n", "supp").join(xsupp.withColumnRenamed("n", "xsupp"), F.lit(True))


@register("q05_fd_pairs", _pairs_sql(cat.DOC_SQL, "t.text_key = s.text_key", "t.lang = s.lang"))
def fd_pairs(spark, sf_dir):
    return _node(spark, sf_dir, "doc", DOC.restrict("fd"), 1, 1)


@register("q06_cfd_pairs", _pairs_sql(cat.GEO_SQL, "t.nation = s.nation AND t.seg = 'BUILDING' AND s.seg = 'BUILDING'", "t.region = s.region"))
def cfd_pairs(spark, sf_dir):
    return _node(spark, sf_dir, "geo", GEO, 1, 1 | 32 | 64)


@register("q07_dc_pairs", _pairs_sql(cat.GEO_SQL, "t.nation = s.nation", "t.region <> s.region"))
def dc_pairs(spark, sf_dir):
    return _node(spark, sf_dir, "geo", GEO, 11, 1)


_MINI_SPACE = cat.equality_space(["nation", "region", "tier", "seg"], ["region"])


def _sql_agree(*attrs: str) -> str:
    known = " AND ".join(f"{a} IS NOT NULL" for a in attrs)
    return f"(SELECT coalesce(sum(w * (w - 1) // 2), 0)::BIGINT FROM (SELECT count(*) AS w FROM rel WHERE {known} GROUP BY {', '.join(attrs)}))"


def unordered_nodes(spark, rel, space, rhs, masks):
    """Counts of a few nodes of one target over unordered pairs."""
    nodes = spark.createDataFrame([(rhs, m, 0) for m in masks], "rhs int, x bigint, level int")
    counted = EvidenceCounter.build(rel, space, pairs="unordered").count(nodes)
    return counted.select(pid_list(F.col("x"), len(space.predicates)).alias("x"), "supp", "xsupp")


@register("q08_mini_example", f"WITH rel AS ({cat.GEO_SQL}) " + " UNION ALL ".join(f"SELECT '{x}' AS x, {_sql_agree('region', *by)} AS supp, {_sql_agree(*by)} AS xsupp" for x, by in (("3", ("seg",)), ("2,3", ("seg", "tier")), ("0,3", ("seg", "nation")))))
def mini_example(spark, sf_dir):
    """A node and two that extend it, over unordered pairs of customers: confidence may rise or fall, support only falls."""
    return unordered_nodes(spark, view(spark, sf_dir, "geo"), _MINI_SPACE, 1, (8, 12, 9))


@register("q10_evidence_geo", _sql_nodes(cat.GEO_SQL, GEO) + " SELECT mask, pairs FROM ev")
def evidence_geo(spark, sf_dir):
    return evidence(view(spark, sf_dir, "geo"), GEO)


# -- batch mining ----------------------------------------------------------------


def _batch(name, view_name, view_sql, space, fraction, delta, classes=False):
    @register(name, _sql_nodes(view_sql, space, classes=classes) + _sql_level(1, _sql_sigma(_BASE[view_name], fraction), round(delta * 1e6)) + _RULES)
    def run(spark, sf_dir):
        return rule_table(_mine(spark, sf_dir, view_name, space, float(fraction), delta))


_batch("q11_batch_geo", "geo", cat.GEO_SQL, GEO, "0.001", 0.75)
_batch("q11_batch_geo_strict", "geo", cat.GEO_SQL, GEO, "0.0001", 0.95)
_batch("q12_batch_doc", "doc", cat.DOC_SQL, DOC, "0.0001", 0.8)
_batch("q13_batch_dialog", "dialog", cat.DIALOG_SQL, DIALOG, "0.001", 0.6)
_batch("q14_batch_page", "page", cat.PAGE_SQL.replace("\\\"", '"'), PAGE, "0.001", 0.9)


_batch("q11_batch_line", "line", cat.LINE_SQL, cat.line_space(), "0.0001", 0.75, classes=True)
_batch("q17_batch_part", "part", cat.PART_SQL, PART, "0.0001", 0.16, classes=True)
_batch("q17_batch_click", "click", cat.CLICK_SQL, CLICK, "0.0001", 0.25, classes=True)

TRADE = cat.trade_space()


@register("q18_batch_two_relations", _sql_nodes(cat.GEO_SQL, TRADE, other=cat.SUPPLIER_SQL) + _sql_level(1, "(SELECT greatest(1, ceil(0.001 * (SELECT count(*) FROM rel) * (SELECT count(*) FROM rel2))))", 500000) + _RULES)
def two_relations(spark, sf_dir):
    """Rules over pairs of a customer and a supplier: two relations, attributes of different names."""
    c, s = view(spark, sf_dir, "geo"), view(spark, sf_dir, "supplier")
    counter = grouped.GroupedCounter.build(c, TRADE, other=s)
    return rule_table(LevelwiseMiner(spark, TRADE, counter).run(Thresholds.of(0.001, 0.5, c.count(), s.count())))


@register("q15_evaluated_geo", _sql_nodes(cat.GEO_SQL, GEO) + _sql_level(1, _sql_sigma("customer", "0.001"), 750000) + f" SELECT rhs::INT AS rhs, {_PIDS} AS x, supp, xsupp FROM e1")
def evaluated_geo(spark, sf_dir):
    st = _mine(spark, sf_dir, "geo", GEO, 0.001, 0.75)
    return st.nodes.select("rhs", pid_list(F.col("x"), 12).alias("x"), "supp", "xsupp")


@register("q15_any_parent_growth", _sql_nodes(cat.GEO_SQL, GEO.only(1)) + _sql_level(1, _sql_sigma("customer", "0.001"), 900000) + _RULES)
def any_parent_growth(spark, sf_dir):
    space = GEO.only(1)
    return rule_table(LevelwiseMiner(spark, space, _counter(spark, sf_dir, "geo", space), generation="any").run(_geo_thr(spark, sf_dir, 0.001, 0.9)))


@register("q16_affected_geo", _sql_nodes(cat.GEO_SQL, GEO) + _sql_level(1, _sql_sigma("customer", "0.01"), 750000) + _sql_level(2, _sql_sigma("customer", "0.001"), 750000) + f" SELECT rhs::INT AS rhs, {_PIDS} AS x FROM e2 ANTI JOIN e1 USING (rhs, x) UNION ALL SELECT rhs::INT, {_PIDS} FROM e1 ANTI JOIN e2 USING (rhs, x)")
def affected_geo(spark, sf_dir):
    """What a fall of support by ten has to look at: exactly the nodes that the step evaluated."""
    old = _geo_thr(spark, sf_dir, 0.01, 0.75)
    st = LevelwiseMiner(spark, GEO, _counter(spark, sf_dir, "geo", GEO)).run(old)
    _, after = SupportStep(st).run(_geo_thr(spark, sf_dir, 0.001, 0.75).sigma)
    return metrics.affected_nodes(after.nodes, old, after.thresholds, 12).select("rhs", pid_list(F.col("x"), 12).alias("x"))


# -- steps -------------------------------------------------------------------------


def _step(name, frm, to, how):
    (f0, d0), (f1, d1) = frm, to
    sql = _sql_nodes(cat.GEO_SQL, GEO) + _sql_level(1, _sql_sigma("customer", f0), round(d0 * 1e6)) + _sql_level(2, _sql_sigma("customer", f1), round(d1 * 1e6)) + _sql_delta(1, 2)

    @register(name, sql)
    def run(spark, sf_dir):
        st = LevelwiseMiner(spark, GEO, _counter(spark, sf_dir, "geo", GEO)).run(_geo_thr(spark, sf_dir, float(f0), d0))
        return _shown(how(st, _geo_thr(spark, sf_dir, float(f1), d1))[0], GEO)


_step("q20_support_up", ("0.0001", 0.95), ("0.01", 0.95), lambda st, t: SupportStep(st).run(t.sigma))
_step("q21_support_down", ("0.01", 0.75), ("0.001", 0.75), lambda st, t: SupportStep(st).run(t.sigma))
_step("q22_confidence_up", ("0.001", 0.75), ("0.001", 0.95), lambda st, t: ConfidenceStep(st).run(t.delta_ppm))
_step("q23_confidence_down", ("0.001", 0.9), ("0.001", 0.6), lambda st, t: ConfidenceStep(st).run(t.delta_ppm))
_step("q24_joint_up_up", ("0.001", 0.75), ("0.01", 0.9), lambda st, t: JointStep(st).run(t))
_step("q25_joint_up_down", ("0.001", 0.9), ("0.01", 0.6), lambda st, t: JointStep(st).run(t))
_step("q26_joint_down_up", ("0.01", 0.6), ("0.001", 0.9), lambda st, t: JointStep(st).run(t))
_step("q27_joint_down_down", ("0.01", 0.9), ("0.001", 0.6), lambda st, t: JointStep(st).run(t))
_step("q33_no_summary", ("0.001", 0.9), ("0.001", 0.6), lambda st, t: NoSummaryStep(st).run(t))


def _anchors(st, k=3):
    return held(summary.build_anchors(st.nodes, st.thresholds, k, width=len(st.space.predicates)))


def _summary_walk(payload):
    return lambda st, t: summary.SummaryStep(st, _anchors(st), payload=payload).run(t)


_step("q23_summary_max", ("0.001", 0.9), ("0.001", 0.6), _summary_walk("max"))
_step("q23_summary_range", ("0.001", 0.95), ("0.001", 0.6), _summary_walk("range"))
_step("q23_summary_cdf", ("0.001", 0.9), ("0.001", 0.75), _summary_walk("cdf"))
_step("q23_summary_interval", ("0.001", 0.9), ("0.001", 0.75), _summary_walk("interval"))


def _compact(st, t):
    """The step on rules, frontier and anchors only."""
    return compact.CompactStep(compact.of_batch(st)).run(t)


_step("q24_compact_up_up", ("0.001", 0.75), ("0.01", 0.9), _compact)
_step("q25_compact_up_down", ("0.001", 0.9), ("0.01", 0.6), _compact)
_step("q26_compact_down_up", ("0.01", 0.6), ("0.001", 0.9), _compact)
_step("q27_compact_down_down", ("0.01", 0.9), ("0.001", 0.6), _compact)

_WALK = [("0.0001", 0.75), ("0.01", 0.75), ("0.001", 0.75), ("0.001", 0.95), ("0.01", 0.6), ("0.0001", 0.9), ("0.0001", 0.6), ("0.001", 0.9)]


@register("q28_chain", _sql_nodes(cat.GEO_SQL, GEO) + _sql_level(1, _sql_sigma("customer", _WALK[-1][0]), round(_WALK[-1][1] * 1e6)) + _RULES)
def chain(spark, sf_dir):
    """Eight thresholds in a row on one state; the rules are those of a batch run at the last."""
    st = None
    for f, d in _WALK:
        thr = _geo_thr(spark, sf_dir, float(f), d)
        st = LevelwiseMiner(spark, GEO, _counter(spark, sf_dir, "geo", GEO)).run(thr) if st is None else JointStep(st).run(thr)[1]
    return rule_table(st)


@register("q28_compact_chain", _sql_nodes(cat.GEO_SQL, GEO) + _sql_level(1, _sql_sigma("customer", "0.001"), 750000) + _RULES)
def compact_chain(spark, sf_dir):
    """Four thresholds in a row on a state without nodes; confidence falls and rises again."""
    st = None
    for f, d in (("0.01", 0.9), ("0.001", 0.6), ("0.01", 0.9), ("0.001", 0.75)):
        thr = _geo_thr(spark, sf_dir, float(f), d)
        st = compact.of_batch(LevelwiseMiner(spark, GEO, _counter(spark, sf_dir, "geo", GEO)).run(thr)) if st is None else compact.CompactStep(st).run(thr)[1]
    return rule_table(st)


# greedy selection one node after the other, as a fold over the sorted nodes of a target and level
_ANCHORS = f""",
ord AS (SELECT rhs, x, level, list_filter(range(0, 12), lambda i: (x >> i) & 1 = 1) AS l, supp * 1000000 // xsupp AS conf FROM o1 JOIN node USING (rhs, x)),
put AS (SELECT *, CASE WHEN x = 0 THEN [0] ELSE list_transform(list_reverse(l)[1:3], lambda i: xor(x, 1::BIGINT << i)) END AS p FROM ord),
fold AS (SELECT rhs, level, list_reduce(list([{{'x': x, 'l': l, 'p': p}}] ORDER BY l), lambda acc, y: CASE WHEN len(list_filter(acc, lambda a: len(list_filter(a.p, lambda q: (q & y[1].x) = q)) > 0)) > 0 THEN acc ELSE list_concat(acc, y) END) AS acc FROM put GROUP BY 1, 2),
anchor AS (SELECT rhs, level, a.x AS a, a.l AS al, unnest(a.p) AS q FROM (SELECT rhs, level, unnest(acc) AS a FROM fold)),
mine AS (SELECT o.rhs, o.level, o.conf, a.a AS x FROM ord o JOIN anchor a ON a.rhs = o.rhs AND a.level = o.level AND (a.q & o.x) = a.q QUALIFY row_number() OVER (PARTITION BY o.rhs, o.x ORDER BY a.al) = 1)
SELECT rhs::INT AS rhs, level::INT AS level, {_PIDS} AS x, count(*)::BIGINT AS n, max(conf)::INT AS max_conf FROM mine GROUP BY rhs, level, x"""


@register("q30_anchors", _sql_nodes(cat.GEO_SQL, GEO) + _sql_level(1, _sql_sigma("customer", "0.001"), 900000) + _ANCHORS)
def anchors(spark, sf_dir):
    """Anchors of the open nodes, how many nodes each stands for and the highest confidence among them."""
    st = _mine(spark, sf_dir, "geo", GEO, 0.001, 0.9)
    return _anchors(st).select("rhs", "level", pid_list(F.col("x"), 12).alias("x"), "n", "max_conf")


@register("q31_covered", _sql_nodes(cat.GEO_SQL, GEO) + _sql_level(1, _sql_sigma("customer", "0.001"), 900000) + f" SELECT rhs::INT AS rhs, {_PIDS} AS x FROM o1")
def covered(spark, sf_dir):
    """The open nodes that some anchor covers: all of them."""
    st = _mine(spark, sf_dir, "geo", GEO, 0.001, 0.9)
    a = _anchors(st).select("rhs", "level", F.col("x").alias("a"), F.col("x").alias("_rank"))
    opened = st.nodes.where((F.col("supp") >= st.thresholds.sigma) & (F.col("conf") < 900_000) & (F.col("m") < 900_000))
    return summary.assign(opened, a, 3, 12).where(F.col("a").isNotNull()).select("rhs", pid_list(F.col("x"), 12).alias("x"))


_BETAS = (600_000, 700_000, 800_000, 900_000, 1_000_000)


@register("q32_recall_step", _sql_nodes(cat.GEO_SQL, GEO) + _sql_level(1, _sql_sigma("customer", "0.001"), 900000) + f", v AS (SELECT count(*) AS valid FROM o1 JOIN node USING (rhs, x) WHERE xsupp > 0 AND supp * 1000000 >= xsupp * 600000) SELECT beta::BIGINT AS beta_ppm, valid::BIGINT AS valid, (valid * (1000000 - beta) // 1000000)::BIGINT AS allowed, true AS kept_bound FROM v, (VALUES {', '.join(f'({b})' for b in _BETAS)}) b(beta)")
def recall_step(spark, sf_dir):
    """Valid expanded nodes when confidence falls to 0.6, how many a bound lets go, and whether the walk found the rest."""
    st = _mine(spark, sf_dir, "geo", GEO, 0.001, 0.9)
    thr = _geo_thr(spark, sf_dir, 0.001, 0.6)
    a, out = _anchors(st), []
    valid = st.nodes.where((F.col("supp") >= thr.sigma) & (F.col("conf") >= thr.delta_ppm) & (F.col("conf") < 900_000) & (F.col("m") < 900_000)).select("rhs", "x")
    for beta in _BETAS:
        step = summary.RecallStep(st, a, beta / 1e6)
        found = summary.neighbours(step.chosen(thr), GEO).join(valid, ["rhs", "x"], "left_semi").count()
        out.append((beta, step.bound["valid"], step.bound["allowed"], found >= step.bound["valid"] - step.bound["allowed"]))
    return spark.createDataFrame(out, "beta_ppm bigint, valid bigint, allowed bigint, kept_bound boolean")


@register("q34_frontier", _sql_nodes(cat.GEO_SQL, GEO) + _sql_level(1, _sql_sigma("customer", "0.001"), 750000) + f" SELECT rhs::INT AS rhs, {_PIDS} AS x, supp FROM e1 WHERE supp < {_sql_sigma('customer', '0.001')}")
def frontier(spark, sf_dir):
    return metrics.frontier(_mine(spark, sf_dir, "geo", GEO, 0.001, 0.75)).select("rhs", pid_list(F.col("x"), 12).alias("x"), "supp")


@register("q35_cover_subset", _sql_nodes(cat.GEO_SQL, GEO) + _sql_level(1, _sql_sigma("customer", "0.001"), 900000) + _RULES)
def cover_subset(spark, sf_dir):
    st = _mine(spark, sf_dir, "geo", GEO, 0.001, 0.9)
    out = cover.cover(st.rules, GEO, level="subset")
    return out.select("rhs", pid_list(F.col("x"), 12).alias("x"), "supp", "xsupp")


_NORM = "CASE WHEN bit_count({y} & 388) >= 2 THEN {y} | 388 ELSE {y} END"
_SAME = _NORM.format(y="(CASE WHEN bit_count({0} & 100) >= 2 THEN {0} | 100 ELSE {0} END)")
_SWAP = "((x & ~480::BIGINT) | ((x & 160) << 1) | ((x & 320) >> 1))"


@register("q35_cover_mirror", _sql_nodes(cat.GEO_SQL, GEO) + _sql_level(1, _sql_sigma("customer", "0.001"), 900000) + f", k AS (SELECT *, CASE WHEN x & 1536 <> 0 THEN {_SAME.format('x')} ELSE least({_SAME.format('x')}, {_SAME.format(_SWAP)}) END AS k FROM r1) SELECT rhs::INT AS rhs, {_PIDS} AS x, supp, xsupp FROM k QUALIFY row_number() OVER (PARTITION BY rhs, k ORDER BY x) = 1")
def cover_mirror(spark, sf_dir):
    st = _mine(spark, sf_dir, "geo", GEO, 0.001, 0.9)
    return cover.cover(st.rules, GEO, level="mirror").select("rhs", pid_list(F.col("x"), 12).alias("x"), "supp", "xsupp")


# of a segment on both sides and its equality, two give the third
_CONSTANTS = ", ".join(f"{{'rhs': {r}, 'x': {sum(1 << i for i in three if i != r)}::BIGINT}}" for three in ((2, 5, 6), (2, 7, 8)) for r in three)
_SWAP_Q = _SWAP.replace("x", "q.x")
# longest rules go first if what is left implies them: a fold over the rules, and inside it twelve rounds of a closure
_IRREDUNDANT = f""", k AS (SELECT *, CASE WHEN x & 1536 <> 0 THEN {_SAME.format('x')} ELSE least({_SAME.format('x')}, {_SAME.format(_SWAP)}) END AS k FROM r1),
m AS (SELECT rhs, x FROM k QUALIFY row_number() OVER (PARTITION BY rhs, k ORDER BY x) = 1),
l AS (SELECT list({{'rhs': rhs, 'x': x}} ORDER BY bit_count(x) DESC, rhs, x) AS l FROM m),
kept AS (SELECT unnest(list_reduce(list_concat([l], list_transform(l, lambda r: [r])), lambda kept, e: CASE WHEN (list_reduce(list_concat([e[1].x], list_transform(range(0, 12), lambda i: 0::BIGINT)),
  lambda acc, i: acc | coalesce(list_bit_or(list_transform(list_filter(list_concat(list_filter(kept, lambda q: q <> e[1]), [{_CONSTANTS}]), lambda q: ((q.x & acc) = q.x OR ((q.x & 1536) = 0 AND ({_SWAP_Q} & acc) = {_SWAP_Q}))), lambda q: 1::BIGINT << q.rhs)), 0)) >> e[1].rhs) & 1 = 1
  THEN list_filter(kept, lambda q: q <> e[1]) ELSE kept END)) AS r FROM l)
SELECT rhs::INT AS rhs, {_PIDS} AS x, supp, xsupp FROM r1 SEMI JOIN (SELECT r.rhs AS rhs, r.x AS x FROM kept) USING (rhs, x)"""


@register("q35_cover_closure", _sql_nodes(cat.GEO_SQL, GEO) + _sql_level(1, _sql_sigma("customer", "0.001"), 900000) + _IRREDUNDANT)
def cover_closure(spark, sf_dir):
    st = _mine(spark, sf_dir, "geo", GEO, 0.001, 0.9)
    return cover.cover(st.rules, GEO, level="closure").select("rhs", pid_list(F.col("x"), 12).alias("x"), "supp", "xsupp")


# -- baselines and comparisons -------------------------------------------------------

_DC_POOL = [0, 1, 2, 3, 4, 5, 6, 10, 11]


@register("q40_denial_geo", _sql_nodes(cat.GEO_SQL, GEO) + f", dc AS (SELECT x, coalesce(sum(pairs), 0)::BIGINT AS pairs FROM (SELECT range::BIGINT AS x FROM range(0, 4096)) LEFT JOIN ev ON (mask & x) = x WHERE (x & ~{sum(1 << p for p in _DC_POOL)}) = 0 GROUP BY x HAVING coalesce(sum(pairs), 0) = 0) SELECT {_PIDS} AS x, pairs FROM dc a WHERE NOT EXISTS (SELECT 1 FROM dc b WHERE (b.x & a.x) = b.x AND b.x <> a.x)")
def denial_geo(spark, sf_dir):
    ev = _geo_evidence(spark, sf_dir).table
    return baselines.DenialBaseline(spark, GEO, ev, _DC_POOL).run().select(pid_list(F.col("x"), 12).alias("x"), "pairs")


_SETS = f"WITH rel AS ({cat.GEO_SQL}), k AS (SELECT ceil(count(*) / 100.0) AS k FROM rel), l AS (SELECT list_sort(['nation=' || nation, 'region=' || region, 'seg=' || seg, 'band=' || band, 'tier=' || tier]) AS l FROM rel), sets AS (SELECT [l[i] FOR i IN range(1, 6) IF (m >> (i - 1)) & 1 = 1] AS s, count(*)::BIGINT AS freq FROM l, (SELECT unnest(range(1, 32)) AS m) GROUP BY 1), f AS (SELECT *, array_to_string(s, '&') AS name FROM sets WHERE freq >= (SELECT k FROM k))"


def _assoc(spark, sf_dir):
    it = baselines.items(view(spark, sf_dir, "geo"), ["nation", "region", "seg", "band", "tier"]).persist()
    base = baselines.AssocBaseline(it)
    return base, max(1, -(-base.rows // 100))


@register("q41_assoc_items", _SETS + " SELECT name AS itemset, len(s)::INT AS size, freq FROM f")
def assoc_items(spark, sf_dir):
    base, k = _assoc(spark, sf_dir)
    return base.itemsets(k)


@register("q42_assoc_rules", _SETS + ", h AS (SELECT s, freq, unnest(s) AS head FROM f WHERE len(s) > 1), g AS (SELECT head, freq, array_to_string(list_filter(s, lambda i: i <> head), '&') AS body FROM h) SELECT body, head, g.freq, b.freq AS body_freq FROM g JOIN f b ON b.name = body WHERE g.freq * 1000000 >= b.freq * 600000")
def assoc_rules(spark, sf_dir):
    base, k = _assoc(spark, sf_dir)
    return base.rules(k, 600_000)


@register("q43_dc_coverage", _sql_nodes(cat.GEO_SQL, GEO.only(1)) + _sql_level(1, _sql_sigma("customer", "0.0001"), 900000) + f", none AS (SELECT x FROM (SELECT range::BIGINT AS x FROM range(0, 4096)) LEFT JOIN ev ON (mask & x) = x WHERE (x & ~{sum(1 << p for p in _DC_POOL)}) = 0 GROUP BY x HAVING coalesce(sum(pairs), 0) <= {_sql_sigma('customer', '0.0001')}), dc AS (SELECT x - 2048 AS x FROM none a WHERE x & 2048 <> 0 AND x & 2 = 0 AND NOT EXISTS (SELECT 1 FROM none b WHERE (b.x & a.x) = b.x AND b.x <> a.x)) SELECT (SELECT count(*) FROM dc)::BIGINT AS theirs, (SELECT count(*) FROM dc WHERE EXISTS (SELECT 1 FROM r1 WHERE (r1.x & dc.x) = r1.x))::BIGINT AS covered, (SELECT count(*) FROM r1 WHERE NOT EXISTS (SELECT 1 FROM dc WHERE (r1.x & dc.x) = r1.x))::BIGINT AS extra")
def dc_coverage(spark, sf_dir):
    """Constraints that forbid different regions for all but a few pairs, read as rules: how many the miner covers, and its rules beyond."""
    thr = _geo_thr(spark, sf_dir, 0.0001, 0.9)
    dcs = baselines.DenialBaseline(spark, GEO, _geo_evidence(spark, sf_dir).table, _DC_POOL, max_error_pairs=thr.sigma).run()
    goal, space = 1, GEO.only(1)
    as_rules = [(goal, body) for body, p in baselines.dc_to_rules(GEO, [r["x"] for r in dcs.collect()]) if p == GEO.predicates[goal] and not body >> goal & 1]
    theirs = spark.createDataFrame(as_rules, "rhs int, x bigint")
    ours = LevelwiseMiner(spark, space, _counter(spark, sf_dir, "geo", space)).run(thr).rules
    got = metrics.compare_rules(ours, theirs, 12)
    return spark.createDataFrame([(got["theirs"], got["covered"], got["extra"])], "theirs bigint, covered bigint, extra bigint")


@register("q50_sigma_max", _sql_nodes(cat.GEO_SQL, GEO) + " SELECT max(n)::BIGINT AS sigma_max FROM (SELECT p, sum(pairs) AS n FROM ev, (SELECT unnest(range(0, 12)) AS p) WHERE (mask >> p) & 1 = 1 GROUP BY p)")
def sigma_max(spark, sf_dir):
    return spark.createDataFrame([(guide.sigma_max(spark, _counter(spark, sf_dir, "geo", GEO), GEO),)], "sigma_max bigint")


def _guide(spark, sf_dir, plan):
    """Golden rules that a schedule reaches; they are those at support 0.001 and confidence 0.9."""
    miner = LevelwiseMiner(spark, GEO, _counter(spark, sf_dir, "geo", GEO))
    golden = miner.run(_geo_thr(spark, sf_dir, 0.001, 0.9)).rules
    _, found = guide.run_until_golden(miner, plan(guide.sigma_max(spark, miner.counter, GEO)), golden)
    return found.select("rhs", pid_list(F.col("x"), 12).alias("x"))


_GOLDEN = _sql_nodes(cat.GEO_SQL, GEO) + _sql_level(1, _sql_sigma("customer", "0.001"), 900000) + f" SELECT rhs::INT AS rhs, {_PIDS} AS x FROM r1"


@register("q51_small_delay", _GOLDEN)
def small_delay(spark, sf_dir):
    return _guide(spark, sf_dir, lambda top: guide.schedule_small_delay(top, 600_000, 5, rise_ppm=75_000))


@register("q51_best_first", _GOLDEN)
def best_first(spark, sf_dir):
    return _guide(spark, sf_dir, lambda top: guide.schedule_best_first(top, 9, fall_ppm=12_500))


# -- operators around the methods --------------------------------------------------------


def _t(name):
    return lambda spark, sf_dir: table(spark, sf_dir, name)


def _simple(name, sql, f):
    register(name, sql)(f)


_simple("q60_scan", "SELECT l_orderkey, l_linenumber, CAST(l_quantity AS BIGINT) AS qty FROM lineitem WHERE l_quantity >= 30", lambda s, d: ops.read(s, f"{d}/lineitem.parquet", where="l_quantity >= 30").select("l_orderkey", "l_linenumber", F.col("l_quantity").cast("bigint").alias("qty")))


@register("q61_roundtrip", "SELECT n_nationkey, n_name, n_regionkey, fmt FROM nation, (VALUES ('csv'), ('json'), ('orc'), ('parquet')) f(fmt)")
def roundtrip(spark, sf_dir):
    n, out = table(spark, sf_dir, "nation"), None
    base = shared_folder(spark)
    for fmt in ("csv", "json", "orc", "parquet"):
        got = ops.roundtrip(n, f"{base}/formats-{uuid.uuid4().hex}/{fmt}", fmt).withColumn("fmt", F.lit(fmt))
        out = got if out is None else out.unionByName(got)
    return out


_simple("q62_discretise", "SELECT c_custkey, floor(c_acctbal / 2500)::INT AS band FROM customer", lambda s, d: ops.discretise(table(s, d, "customer"), "c_acctbal", 2500).select("c_custkey", "band"))


@register("q63_filter_const", " UNION ALL ".join(f"SELECT '{o}' AS op, count(*)::BIGINT AS n FROM orders WHERE o_orderpriority {o} '3-MEDIUM'" for o in ("=", "<>", "<", "<=", ">", ">=")))
def filter_const(spark, sf_dir):
    o, out = table(spark, sf_dir, "orders"), None
    for op in ("=", "<>", "<", "<=", ">", ">="):
        one = ops.filter_const(o, "o_orderpriority", op, "3-MEDIUM").agg(F.lit(op).alias("op"), F.count(F.lit(1)).alias("n"))
        out = one if out is None else out.union(one)
    return out


@register("q64_equi_joins", " UNION ALL ".join(f"SELECT '{h}/{t}' AS kind, count(*)::BIGINT AS n FROM orders {s} JOIN (SELECT * FROM lineitem WHERE l_linenumber > 2) ON o_orderkey = l_orderkey" for h in ("broadcast", "merge", "shuffle_hash") for t, s in (("inner", "INNER"), ("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL"))))
def equi_joins(spark, sf_dir):
    o = table(spark, sf_dir, "orders").select("o_orderkey")
    l, out = table(spark, sf_dir, "lineitem").where("l_linenumber > 2").select("l_orderkey"), None  # noqa: E741
    for h in ("broadcast", "merge", "shuffle_hash"):
        for how in ("inner", "left", "right", "full"):
            one = ops.equi(o, l, F.col("o_orderkey") == F.col("l_orderkey"), how, h).agg(F.lit(f"{h}/{how}").alias("kind"), F.count(F.lit(1)).alias("n"))
            out = one if out is None else out.union(one)
    return out


_simple("q65_semi_join", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'P')", lambda s, d: ops.semi(table(s, d, "customer"), table(s, d, "orders").where("o_orderstatus = 'P'").withColumnRenamed("o_custkey", "c_custkey"), "c_custkey").select("c_custkey"))
_simple("q65_anti_join", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT')", lambda s, d: ops.anti(table(s, d, "customer"), table(s, d, "orders").where("o_orderpriority = '1-URGENT'").withColumnRenamed("o_custkey", "c_custkey"), "c_custkey").select("c_custkey"))
_simple("q66_theta_join", "SELECT n_nationkey, r_regionkey FROM nation JOIN region ON n_regionkey > r_regionkey", lambda s, d: ops.theta(table(s, d, "nation"), table(s, d, "region"), F.col("n_regionkey") > F.col("r_regionkey")).select("n_nationkey", "r_regionkey"))
_simple("q67_range_join", "SELECT r_regionkey, count(*)::BIGINT AS n FROM orders JOIN region ON o_orderkey BETWEEN r_regionkey * 1000 AND r_regionkey * 1000 + 2500 GROUP BY 1", lambda s, d: ops.range_join(table(s, d, "orders").select("o_orderkey"), table(s, d, "region").select("r_regionkey", (F.col("r_regionkey") * 1000).alias("lo"), (F.col("r_regionkey") * 1000 + 2500).alias("hi")), "o_orderkey", "lo", "hi", 500).groupBy("r_regionkey").agg(F.count(F.lit(1)).alias("n")))
_simple("q68_asof_join", "SELECT p.event_id, (SELECT max_by(v.event_id, (v.ts, v.event_id)) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts <= p.ts) AS last_view_id FROM events p WHERE p.event_type = 'purchase'", lambda s, d: ops.asof(table(s, d, "events").where("event_type = 'purchase'").select("event_id", "user_id", "ts"), table(s, d, "events").where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("event_id").alias("view_id")), "user_id", "ts", "view_id").select("event_id", "last_view_id"))
_simple("q69_interval_join", "SELECT l.event_id AS a, r.event_id AS b FROM events l JOIN events r ON l.user_id = r.user_id AND r.ts BETWEEN l.ts AND l.ts + INTERVAL 600 SECOND WHERE l.event_id <> r.event_id", lambda s, d: ops.interval_join(*[table(s, d, "events").select("event_id", "user_id", "ts")] * 2, "user_id", "ts", 600).where("l.event_id <> r.event_id").select(F.col("l.event_id").alias("a"), F.col("r.event_id").alias("b")))


@register("q70_pairs", "WITH c AS (SELECT conv_id, conv_id * 1000 + turn AS id FROM conversations) SELECT 'all' AS mode, count(*)::BIGINT AS n FROM c t JOIN c s USING (conv_id) UNION ALL SELECT 'ordered', count(*)::BIGINT FROM c t JOIN c s USING (conv_id) WHERE t.id <> s.id UNION ALL SELECT 'unordered', count(*)::BIGINT FROM c t JOIN c s USING (conv_id) WHERE t.id < s.id")
def pairs(spark, sf_dir):
    c, out = table(spark, sf_dir, "conversations").select("conv_id", (F.col("conv_id") * 1000 + F.col("turn")).alias("id")), None
    for mode in ("all", "ordered", "unordered"):
        one = ops.pairs(c, ["conv_id"], "id", mode).agg(F.lit(mode).alias("mode"), F.count(F.lit(1)).alias("n"))
        out = one if out is None else out.union(one)
    return out


_simple("q71_pair_count", "SELECT sum(n * (n - 1))::BIGINT AS n FROM (SELECT count(*) AS n FROM documents GROUP BY text)", lambda s, d: ops.pair_count(table(s, d, "documents").select("text"), ["text"]))
_simple("q72_distinct", "SELECT l_returnflag, count(DISTINCT l_suppkey)::BIGINT AS n FROM lineitem GROUP BY 1", lambda s, d: ops.distinct_count(table(s, d, "lineitem"), ["l_returnflag"], "l_suppkey"))
_GS = [["nation"], ["nation", "seg"], ["seg", "tier"], ["nation", "seg", "tier"]]
_simple("q73_grouping_sets", f"WITH rel AS ({cat.GEO_SQL}), g AS (SELECT grouping_id(nation, seg, tier) AS gid, count(*) AS w FROM rel GROUP BY GROUPING SETS ((nation), (nation, seg), (seg, tier), (nation, seg, tier))) SELECT gid::BIGINT AS gid, sum(w * (w - 1))::BIGINT AS n FROM g GROUP BY 1", lambda s, d: grouped.equality_sets(view(s, d, "geo"), _GS))
_simple("q74_cube", f"WITH rel AS ({cat.GEO_SQL}) SELECT seg, tier, grouping_id(seg, tier)::BIGINT AS gid, count(*)::BIGINT AS n FROM rel GROUP BY CUBE (seg, tier)", lambda s, d: ops.grouping(view(s, d, "geo"), "cube", ["seg", "tier"]))
_simple("q75_rollup", f"WITH rel AS ({cat.GEO_SQL}) SELECT region, nation, grouping_id(region, nation)::BIGINT AS gid, count(*)::BIGINT AS n FROM rel GROUP BY ROLLUP (region, nation)", lambda s, d: ops.grouping(view(s, d, "geo"), "rollup", ["region", "nation"]))
_simple("q76_approx_distinct", "SELECT count(DISTINCT user_id)::BIGINT AS n, true AS close FROM events", lambda s, d: table(s, d, "events").agg(F.count_distinct("user_id").alias("n"), F.approx_count_distinct("user_id", 0.02).alias("a")).select("n", (F.abs(F.col("a") - F.col("n")) <= F.col("n") * 0.1).alias("close")))
_simple("q77_quantiles", "SELECT o_orderpriority, (quantile_disc(o_orderkey, 0.5))::BIGINT AS med FROM orders GROUP BY 1", lambda s, d: table(s, d, "orders").groupBy("o_orderpriority").agg(F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY o_orderkey)").cast("bigint").alias("med")))
_simple("q78_masks", _sql_nodes(cat.GEO_SQL, GEO) + " SELECT bit_or(mask) AS any, bit_and(mask) AS every, sum(bit_count(mask))::BIGINT AS bits FROM ev", lambda s, d: ops.mask_or_and(_geo_evidence(s, d).table, "mask"))
for _fn in ("row_number", "rank", "dense_rank", "ntile"):
    _simple(f"q79_{_fn}", f"SELECT p_partkey, {_fn}({4 if _fn == 'ntile' else ''}) OVER (PARTITION BY p_brand ORDER BY p_size{'' if _fn in ('rank', 'dense_rank') else ', p_partkey'})::INT AS rank FROM part", lambda s, d, fn=_fn: ops.rank(table(s, d, "part"), ["p_brand"], ["p_size"] if fn in ("rank", "dense_rank") else ["p_size", "p_partkey"], fn).select("p_partkey", "rank"))
_simple("q80_shift", "SELECT conv_id, turn, lag(role, 1) OVER w AS before, lead(role, 1) OVER w AS after FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)", lambda s, d: ops.shift(ops.shift(table(s, d, "conversations"), ["conv_id"], ["turn"], "role", 1, "before"), ["conv_id"], ["turn"], "role", -1, "after").select("conv_id", "turn", "before", "after"))
for _frame in ("rows", "range"):
    _simple(f"q81_running_{_frame}", f"SELECT o_orderkey, sum(o_custkey) OVER (PARTITION BY o_orderstatus ORDER BY {'o_orderkey' if _frame == 'rows' else 'o_orderdate'} {_frame} BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)::BIGINT AS total FROM orders", lambda s, d, fr=_frame: ops.running(table(s, d, "orders"), ["o_orderstatus"], "o_orderkey" if fr == "rows" else "o_orderdate", "o_custkey", fr).select("o_orderkey", "total"))
_simple("q82_ecdf", f"WITH rel AS ({cat.GEO_SQL}) SELECT DISTINCT region, band, count(*) OVER (PARTITION BY region ORDER BY band)::BIGINT AS at_most FROM rel", lambda s, d: ops.ecdf(view(s, d, "geo"), ["region"], "band"))
_simple("q83_topk", "SELECT p_partkey FROM part ORDER BY p_size DESC, p_partkey LIMIT 20", lambda s, d: ops.topk(table(s, d, "part"), [F.desc("p_size"), "p_partkey"], 20).select("p_partkey"))
_simple("q83_topk_per_group", "SELECT p_brand, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_size DESC, p_partkey) <= 3", lambda s, d: ops.topk(table(s, d, "part"), [F.desc("p_size"), "p_partkey"], 3, ["p_brand"]).select("p_brand", "p_partkey"))


@register("q84_set_operations", " UNION ALL ".join(f"SELECT '{n}' AS kind, count(*)::BIGINT AS n FROM (SELECT c_nationkey AS k FROM customer {o} SELECT s_nationkey FROM supplier)" for n, o in (("except", "EXCEPT"), ("except_all", "EXCEPT ALL"), ("intersect", "INTERSECT"), ("intersect_all", "INTERSECT ALL"), ("union", "UNION"), ("union_all", "UNION ALL"))))
def set_operations(spark, sf_dir):
    a = table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k"))
    b, out = table(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("k")), None
    for kind in ("except", "except_all", "intersect", "intersect_all", "union", "union_all"):
        one = ops.set_op(a, b, kind).agg(F.lit(kind).alias("kind"), F.count(F.lit(1)).alias("n"))
        out = one if out is None else out.union(one)
    return out


_simple("q85_text", "SELECT doc_id, md5(lower(text)) AS digest, length(text)::INT AS n, split_part(source, 'c', 2) AS part FROM documents", lambda s, d: table(s, d, "documents").select("doc_id", F.md5(F.lower("text")).alias("digest"), F.length("text").alias("n"), F.split_part("source", F.lit("c"), F.lit(2)).alias("part")))
_simple("q86_dates", "SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, datediff('day', DATE '1992-01-01', o_orderdate::DATE)::INT AS d, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS first FROM orders", lambda s, d: table(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).alias("d"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("first")))
_simple("q87_arrays", "SELECT vec_id, len(list_filter(embedding, lambda v: v > 0))::INT AS plus, list_reduce(list_transform(embedding[1:8], lambda v: CASE WHEN v > 0 THEN 1 ELSE 0 END), lambda a, b: a * 2 + b)::INT AS sign FROM embeddings", lambda s, d: table(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda v: v > 0)).alias("plus"), F.aggregate(F.transform(F.slice("embedding", 1, 8), lambda v: F.when(v > 0, 1).otherwise(0)), F.lit(0), lambda a, b: a * 2 + b).alias("sign")))
_simple("q88_maps", "WITH g AS (SELECT o_orderpriority AS p, o_orderstatus AS k, count(*) AS n FROM orders GROUP BY 1, 2) SELECT p, array_to_string(list_sort(list(k)), ',') AS keys, max(n) FILTER (k = 'F')::BIGINT AS f FROM g GROUP BY p", lambda s, d: table(s, d, "orders").groupBy(F.col("o_orderpriority").alias("p"), F.col("o_orderstatus").alias("k")).count().groupBy("p").agg(F.map_from_entries(F.collect_list(F.struct("k", "count"))).alias("h")).select("p", F.array_join(F.array_sort(F.map_keys("h")), ",").alias("keys"), F.element_at("h", F.lit("F")).alias("f")))
_simple("q89_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events", lambda s, d: table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k")))
_simple("q90_tumbling", "SELECT strftime(time_bucket(INTERVAL 1 HOUR, ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*)::BIGINT AS n FROM events GROUP BY 1, 2", lambda s, d: streams.tumbling(table(s, d, "events"), "ts", "1 hour", ["event_type"]))
_simple("q91_sliding", "SELECT strftime(time_bucket(INTERVAL 1 HOUR, ts) - INTERVAL 1 HOUR * k, '%Y-%m-%d %H:%M:%S') AS start, count(*)::BIGINT AS n FROM events, (VALUES (0), (1)) v(k) GROUP BY 1", lambda s, d: streams.sliding(table(s, d, "events"), "ts", "2 hours", "1 hour"))
_simple("q92_sessions", "WITH o AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events), g AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM o) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S.%f') AS start, count(*)::BIGINT AS n FROM g GROUP BY user_id, g", lambda s, d: table(s, d, "events").groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss.SSSSSS").alias("start"), "n"))


@register("q93_violation_windows", "SELECT strftime(time_bucket(INTERVAL 1 HOUR, ts), '%Y-%m-%d %H:%M:%S') AS start, count(*)::BIGINT AS n FROM events WHERE event_type = 'purchase' AND NOT (value >= 50) GROUP BY 1")
def violation_windows(spark, sf_dir):
    bad = streams.violations(table(spark, sf_dir, "events"), "event_type = 'purchase'", "value >= 50", "ts")
    return bad.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@register("q94_user_predicate", "SELECT d.doc_id, b.item_id FROM documents d JOIN benchmark b ON contains(d.text, b.text)")
def user_predicate(spark, sf_dir):
    """A Boolean predicate given by the user as a column expression; the small side is checked."""
    d, b = table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")
    return ops.theta(d.select("doc_id", "text"), b.select("item_id", F.col("text").alias("item")), F.contains("text", F.col("item"))).select("doc_id", "item_id")


_NEIGHBOURS = _ANCHORS[: _ANCHORS.index(",\nmine AS")] + f""",
n AS (SELECT DISTINCT rhs, level, q | (1::BIGINT << b) AS x FROM anchor JOIN pools USING (rhs), (SELECT unnest(range(0, 12)) AS b) WHERE level > 0 AND (pool >> b) & 1 = 1 AND (q >> b) & 1 = 0 UNION SELECT rhs, level, q FROM anchor WHERE level = 0)
SELECT rhs::INT AS rhs, level::INT AS level, {_PIDS} AS x FROM n"""


# a million times the pairs of six million events needs more than 64 bits
@register("q95_neighbours", _sql_nodes(cat.CLICK_SQL, CLICK, classes=True) + (_sql_level(1, _sql_sigma("events", "0.0001"), 950000) + _NEIGHBOURS).replace("supp * ", "supp::HUGEINT * "))
def neighbours(spark, sf_dir):
    """The nodes that the anchors of the click relation's open nodes may stand for."""
    st = _mine(spark, sf_dir, "click", CLICK, 0.0001, 0.95)
    return summary.neighbours(_anchors(st), CLICK).select("rhs", "level", pid_list(F.col("x"), len(CLICK.predicates)).alias("x"))


@register("q96_violations", "SELECT t.conv_id * 1000 + t.turn AS t_row_id, s.conv_id * 1000 + s.turn AS s_row_id FROM conversations t JOIN conversations s ON t.conv_id = s.conv_id WHERE t.role = 'user' AND s.role = 'assistant' AND NOT (t.turn <= s.turn)")
def violations(spark, sf_dir):
    rule = apply.WrittenRule(_TURNS.atoms, (_TURNS.when[0], Predicate("t", "role", "=", const="user"), _TURNS.when[2]), _TURNS.then)
    c = table(spark, sf_dir, "conversations").withColumn("row_id", F.col("conv_id") * 1000 + F.col("turn"))
    return apply.violations({"conversations": c}, rule, _KEYS)


@register("q97_ordered_pairs", f"WITH rel AS ({cat.GEO_SQL}) SELECT count(*)::BIGINT AS n FROM rel t JOIN rel s ON t.nation = s.nation AND t.bal <= s.bal AND t.row_id <> s.row_id")
def ordered_pairs(spark, sf_dir):
    return grouped.ordered_pairs(view(spark, sf_dir, "geo"), ["nation"], "bal", "<=")


@register("q98_value_bitmaps", f"WITH rel AS ({cat.GEO_SQL}) SELECT seg AS value, count(*)::BIGINT AS n FROM rel GROUP BY 1")
def value_bitmaps(spark, sf_dir):
    b = ops.value_bitmaps(view(spark, sf_dir, "geo"), "row_id", ["seg"])
    return b.groupBy("value").agg(F.sum(F.bitmap_count("positions")).cast("bigint").alias("n"))


@register("q99_line_keys", f"WITH rel AS ({cat.LINE_SQL}) SELECT sum(w * (w - 1))::BIGINT AS n FROM (SELECT count(*) AS w FROM rel GROUP BY nation, status, returnflag, late)")
def line_keys(spark, sf_dir):
    """Equal-value pairs on the widest relation, all of it, from group sizes."""
    return ops.pair_count(view(spark, sf_dir, "line"), ["nation", "status", "returnflag", "late"])


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Minimal rules for the region of a customer at support 0.001 of all pairs and confidence 0.75."""
    return rule_table(_mine(spark, sf_dir, "geo", GEO.only(1), 0.001, 0.75))
