"""Base tables and the derived relations that the workloads mine."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulestep.model import Predicate, PredicateSpace

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Customers by place, with planted dependencies that hold only under some conditions.
GEO_SQL = """
SELECT c_custkey AS row_id, c_nationkey AS nation,
  CAST(CASE WHEN (c_mktsegment = 'FURNITURE' AND c_custkey % 2 = 0) OR (c_mktsegment = 'HOUSEHOLD' AND c_custkey % 5 = 0) OR c_custkey % 17 = 0
    THEN (n_regionkey + 1) % 5 ELSE n_regionkey END AS INT) AS region,
  c_mktsegment AS seg, CAST(floor(c_acctbal / 2500) AS INT) AS band,
  CAST(CASE WHEN c_mktsegment IN ('BUILDING', 'MACHINERY') AND c_custkey % 13 <> 0 THEN n_nationkey % 3 ELSE c_custkey % 3 END AS INT) AS tier,
  c_acctbal AS bal
FROM customer JOIN nation ON c_nationkey = n_nationkey
"""

DOC_SQL = "SELECT d.doc_id AS row_id, md5(text) AS text_key, lang, source, CAST(floor(n_chars / 500) AS INT) AS n_band, quality, toxic FROM documents d JOIN labels l ON d.doc_id = l.doc_id"

DIALOG_SQL = "SELECT conv_id * 1000 + turn AS row_id, conv_id, turn, role, CAST(floor(length(text) / 100) AS INT) AS len_band FROM conversations"

PAGE_SQL = r"SELECT page_id AS row_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '://([^/]*)', 1) AS host, regexp_extract(url, '://[^/]*/([a-z]+)/', 1) AS url_lang, regexp_extract(html, 'lang=\"([a-z]+)\"', 1) AS html_lang FROM pages"

CLICK_SQL = "SELECT event_id AS row_id, user_id, event_type, hour(ts) AS hour, day(ts) AS day, CAST(floor(value / 25) AS INT) AS value_band FROM events"

PART_SQL = "SELECT p_partkey AS row_id, p_brand AS brand, p_type AS type, CAST(floor(p_size / 10) AS INT) AS size_band, split_part(p_name, ' ', 1) AS word1, split_part(p_name, ' ', 2) AS word2 FROM part"

LINE_SQL = """
SELECT l_orderkey, l_linenumber AS linenumber, l_partkey, l_suppkey, l_returnflag AS returnflag, l_linestatus AS linestatus,
  CAST(round(l_discount * 100) AS INT) AS discount, CAST(round(l_tax * 100) AS INT) AS tax, o_orderstatus AS status, o_orderpriority AS priority,
  c_mktsegment AS seg, c_nationkey AS nation,
  CAST(CASE WHEN c_custkey % 17 = 0 THEN (n_regionkey + 1) % 5 ELSE n_regionkey END AS INT) AS region, year(l_shipdate) AS ship_year,
  CASE WHEN l_shipdate >= o_orderdate THEN 1 ELSE 0 END AS late
FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
"""

SUPPLIER_SQL = "SELECT s_suppkey AS row_id, s_nationkey AS s_nation, CAST(n_regionkey AS INT) AS s_region, CAST(floor(s_acctbal / 2500) AS INT) AS s_band, s_acctbal AS s_bal FROM supplier JOIN nation ON s_nationkey = n_nationkey"

VIEWS = {"supplier": (SUPPLIER_SQL, ("supplier", "nation")), "geo": (GEO_SQL, ("customer", "nation")), "doc": (DOC_SQL, ("documents", "labels")), "dialog": (DIALOG_SQL, ("conversations",)), "page": (PAGE_SQL, ("pages",)), "click": (CLICK_SQL, ("events",)), "part": (PART_SQL, ("part",)), "line": (LINE_SQL, ("lineitem", "orders", "customer", "nation"))}


def view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A derived relation; its tables are bound to the statement, no global view is left behind."""
    sql, tables = VIEWS[name]
    return spark.sql(_bound(sql, tables), **{t: table(spark, sf_dir, t) for t in tables})


def _bound(sql: str, tables: tuple[str, ...]) -> str:
    import re

    sql = sql.replace("\\", "\\\\") if "regexp" in sql else sql
    for t in tables:
        sql = re.sub(rf"\b(FROM|JOIN) {t}\b", rf"\1 {{{t}}}", sql)
    return sql


def eq(attr: str) -> Predicate:
    return Predicate("t", attr, "=", "s", attr)


def geo_space() -> PredicateSpace:
    """Twelve predicates over customers by place; targets region, tier and segment."""
    p = [eq(a) for a in ("nation", "region", "seg", "band", "tier")]
    p += [Predicate(v, "seg", "=", const=c) for c in ("BUILDING", "MACHINERY") for v in ("t", "s")]
    p += [Predicate("t", "bal", "<=", "s", "bal"), Predicate("t", "tier", "=", const=0), Predicate("t", "region", "<>", "s", "region")]
    rest = lambda *gone: tuple(i for i in range(12) if i not in gone)
    return PredicateSpace(tuple(p), {1: rest(1, 11), 4: rest(4), 2: rest(2)})


def equality_space(attrs: list[str], targets: list[str], constants: list[tuple[str, object]] = ()) -> PredicateSpace:
    """Equalities between two tuples on ``attrs``, with constants on both sides; every target may use all others."""
    p = [eq(a) for a in attrs] + [Predicate(v, a, "=", const=c) for a, c in constants for v in ("t", "s")]
    return PredicateSpace(tuple(p), {attrs.index(t): tuple(i for i in range(len(p)) if i != attrs.index(t)) for t in targets})


def line_space() -> PredicateSpace:
    """Nine predicates over all line items; targets region, segment and status."""
    p = [eq(a) for a in ("region", "seg", "status", "nation", "returnflag", "late")]
    p += [Predicate(v, "late", "=", const=1) for v in ("t", "s")] + [Predicate("t", "status", "<>", "s", "status")]
    rest = lambda *gone: tuple(i for i in range(9) if i not in gone)
    return PredicateSpace(tuple(p), {0: rest(0), 1: rest(1), 2: rest(2, 8)})


def trade_space() -> PredicateSpace:
    """Pairs of two relations, t a customer and s a supplier: same nation, region, rich or poor alike; targets region and band."""
    p = [Predicate("t", "nation", "=", "s", "s_nation"), Predicate("t", "region", "=", "s", "s_region"), Predicate("t", "band", "=", "s", "s_band")]
    p += [Predicate("t", "seg", "=", const="BUILDING"), Predicate("t", "bal", "<=", "s", "s_bal"), Predicate("s", "s_band", "=", const=3), Predicate("t", "region", "<>", "s", "s_region")]
    return PredicateSpace(tuple(p), {1: (0, 2, 3, 4, 5), 2: (0, 1, 3, 4, 5)})


def build_space(rel: DataFrame, targets: list[str], *, attrs: list[str] | None = None, order_attrs: tuple[str, ...] = (), order_ops: tuple[str, ...] = ("<=",), differ_attrs: tuple[str, ...] = (), cross: bool = False, const_top_k: int = 2, const_min_freq: float = 0.05, most_distinct: float = 0.9) -> PredicateSpace:
    """Predicate space from the data: equalities, order and difference predicates, and frequent constants.

    ``cross`` also compares different attributes of one type.  One aggregation
    per attribute finds its frequent values; attributes that are nearly unique
    give no constants.  The dictionary that reaches the driver is bounded by
    ``const_top_k`` per attribute.
    """
    attrs = attrs or [c for c in rel.columns if c != "row_id"]
    n = rel.count()
    constants = []
    for a in attrs:
        top = rel.where(F.col(a).isNotNull()).groupBy(a).count().orderBy(F.desc("count"), a).limit(const_top_k).collect()
        constants += [(a, r[0]) for r in top if r["count"] >= max(2, const_min_freq * n) and r["count"] < most_distinct * n]
    p = [eq(a) for a in attrs] + [Predicate(v, a, "=", const=c) for a, c in constants for v in ("t", "s")]
    p += [Predicate("t", a, op, "s", a) for a in order_attrs for op in order_ops] + [Predicate("t", a, "<>", "s", a) for a in differ_attrs]
    if cross:
        kinds = dict(rel.dtypes)
        p += [Predicate("t", a, "=", "s", b) for a in attrs for b in attrs if a != b and kinds[a] == kinds[b]]
    # a target's own difference says nothing about it
    at = {t: attrs.index(t) for t in targets}
    own = lambda t: {at[t]} | {i for i, q in enumerate(p) if q.op == "<>" and q.attr == q.attr2 == t}
    return PredicateSpace(tuple(p), {at[t]: tuple(i for i in range(len(p)) if i not in own(t)) for t in targets})


def select_pool(space: PredicateSpace, nodes: DataFrame, target: int, total: int, min_lift_ppm: int = 20_000) -> PredicateSpace:
    """Pool of ``target`` cut to predicates whose lift differs from 1; ``nodes`` has level-1 counts and the empty node."""
    base = nodes.where((F.col("rhs") == target) & (F.col("level") == 0)).select("supp").first()["supp"]
    rows = nodes.where((F.col("rhs") == target) & (F.col("level") == 1)).select("x", "supp", "xsupp").collect()
    keep = []
    for r in rows:
        lift = (r["supp"] * total * 1_000_000) // max(1, int(r["xsupp"]) * int(base))
        if abs(lift - 1_000_000) >= min_lift_ppm:
            keep.append(int(r["x"]).bit_length() - 1)
    return PredicateSpace(space.predicates, {**space.pools, target: tuple(sorted(keep))})
