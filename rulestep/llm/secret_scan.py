"""Secret scanning behind a trigram inverted index.

Each rule is a regular expression.  Its parse tree yields a Boolean query over
trigrams (an AND of ORs of ANDs) that every matching text satisfies.  The index
holds postings (trigram, document) for the trigrams that the rules ask for;
postings are intersected per document, and only candidates are verified with
the expression itself.  Rules from which no mandatory trigram follows scan all
texts.  Matching, positions and postings are DataFrame expressions; only the
few rules are parsed in the driver.

Defined results: null and empty texts have no spans; repeated rows each get
theirs; columns of the input stay, except those named like a result column.
Positions count code points, ends are exclusive.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rulestep.llm.common import asked_only, cut_lineage, doc_key, free_names

try:  # the parser's module has two names across Python versions
    from re import _parser as sre
except ImportError:
    import sre_parse as sre

#: Most strings that one run of a pattern may expand to before it is cut.
MOST_STRINGS = 64
_MARK, _STAND_IN = "", ""


@dataclass(frozen=True)
class SecretRule:
    """``least`` is the fewest characters of ``group`` for a match to count."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 1


#: The three base kinds and the kinds that this method adds.
_ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
BASE_RULES = [
    SecretRule("assign", _ASSIGN, 2, 6),
    SecretRule("access", r"AKIA[A-Z0-9]{16,}"),
    SecretRule("hex", r"[0-9a-f]{24,}"),
]
ADDED_RULES = [
    SecretRule("private_key", r"-----BEGIN [A-Z ]{0,20}PRIVATE KEY-----"),
    SecretRule("hosting_token", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    SecretRule("chat_token", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    SecretRule("web_token", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
]


def _expand(items) -> list[set[str] | None]:
    """Runs of a parsed sequence: a set of exact strings each, None where anything may stand."""
    out: list[set[str] | None] = []
    for op, arg in items:
        name = str(op)
        if name == "LITERAL":
            out.append({chr(arg)})
        elif name == "SUBPATTERN":
            out += _expand(arg[3])
        elif name == "BRANCH":
            ways: set[str] | None = set()
            for branch in arg[1]:
                runs = _joined(_expand(branch))
                if len(runs) != 1 or runs[0] is None:
                    ways = None
                    break
                ways |= runs[0]
            out.append(ways if ways and len(ways) <= MOST_STRINGS else None)
        elif name in ("MAX_REPEAT", "MIN_REPEAT") and arg[1] == 1 and arg[0] == 0:
            runs = _joined(_expand(arg[2]))
            out.append({""} | runs[0] if len(runs) == 1 and runs[0] is not None else None)
        elif name == "IN" and len(arg) <= 8 and all(str(o) == "LITERAL" for o, _ in arg):
            out.append({chr(c) for _, c in arg})
        else:
            out.append(None)
    return out


def _joined(runs: list[set[str] | None]) -> list[set[str] | None]:
    """Neighbouring exact runs multiplied out, as far as they stay small."""
    out: list[set[str] | None] = []
    for r in runs:
        if r is not None and out and out[-1] is not None and len(out[-1]) * len(r) <= MOST_STRINGS:
            out[-1] = {a + b for a, b in product(out[-1], r)}
        else:
            out.append(r)
    return out or [{""}]


def trigram_query(pattern: str) -> list[list[frozenset[str]]]:
    """AND over the list of OR over alternatives of AND over trigrams, in lower case; [] if none is mandatory."""
    clauses = []
    for run in _joined(_expand(sre.parse(pattern))):
        ways = {frozenset(s.lower()[i : i + 3] for i in range(len(s) - 2)) for s in run or {""}}
        if all(ways):
            clauses.append(sorted((w for w in ways if not any(v < w for v in ways)), key=sorted))
    return clauses


def build_index(docs: DataFrame, trigrams: list[str], *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Postings (trigram, _id, _h) of the given trigrams, one row per document that holds them."""
    low = docs.select(*doc_key(id_col, text_col), F.lower(F.col(text_col)).alias("_low"))
    held = F.array_compact(F.array(*[F.when(F.contains("_low", F.lit(t)), F.lit(t)) for t in trigrams]))
    return low.select("_id", "_h", F.explode(held).alias("trigram"))


def candidates(index: DataFrame, queries: dict[str, list]) -> DataFrame:
    """(_id, _h, kinds): documents whose intersected postings satisfy the query of at least one rule."""
    held = index.groupBy("_id", "_h").agg(F.collect_set("trigram").alias("_have"))
    have = F.col("_have")

    def holds(query: list) -> Column:
        every = F.lit(True)
        for ways in query:
            some = F.lit(False)
            for way in ways:
                some = some | (F.size(F.array_intersect(have, F.array(*[F.lit(t) for t in sorted(way)]))) == len(way))
            every = every & some
        return every

    kinds = F.array_compact(F.array(*[F.when(holds(q), F.lit(k)) for k, q in queries.items()]))
    return held.select("_id", "_h", kinds.alias("kinds")).where(F.size("kinds") > 0)


def match_spans(text: Column, rule: SecretRule) -> Column:
    """array<struct<start, end>> of the leftmost non-overlapping matches of ``rule`` that count."""
    clean = F.translate(F.coalesce(text, F.lit("")), _MARK, _STAND_IN)
    parts = F.split(F.regexp_replace(clean, F.lit(rule.pattern), F.lit(f"{_MARK}$0{_MARK}")), _MARK)
    zero = F.struct(F.lit(0).alias("at"), F.lit(False).alias("hit"), F.array().cast("array<struct<start:int,end:int>>").alias("got"))

    def step(acc, part):
        after = (acc["at"] + F.length(part)).cast("int")
        secret = F.regexp_extract(part, rule.pattern, rule.group) if rule.group else part
        found = F.array(F.struct(acc["at"].alias("start"), after.alias("end")))
        return F.struct(after.alias("at"), (~acc["hit"]).alias("hit"), F.when(acc["hit"] & (F.length(secret) >= rule.least), F.concat(acc["got"], found)).otherwise(acc["got"]).alias("got"))

    return F.when(F.size(parts) > 1, F.aggregate(parts, zero, step, lambda acc: acc["got"])).otherwise(F.array().cast("array<struct<start:int,end:int>>"))


def scan_secrets(docs: DataFrame, rules: list[SecretRule], *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with ``secrets``: array<struct<kind, start, end>> in the order of rules, then of starts."""
    docs = docs.drop(*[c for c in ("secrets",) if c in docs.columns])
    queries = {r.kind: trigram_query(r.pattern) for r in rules}
    indexed = [r for r in rules if queries[r.kind]]
    whole = [r for r in rules if not queries[r.kind]]
    text = F.col(text_col)
    column = dict(zip([r.kind for r in rules], free_names(docs, *[f"_s_{r.kind}" for r in rules])))
    out = docs.withColumns({column[r.kind]: match_spans(text, r) for r in whole})
    if indexed:
        needed = sorted({t for r in indexed for ways in queries[r.kind] for way in ways for t in way})
        found = candidates(build_index(docs, needed, id_col=id_col, text_col=text_col), {r.kind: queries[r.kind] for r in indexed})
        found = cut_lineage(found.withColumnsRenamed({"_id": "_cid", "_h": "_ch"}))
        # a candidate is verified once for each distinct text; equal (id, text) rows share the result
        texts = docs.select(*doc_key(id_col, text_col), text.alias("_text"))
        tested = asked_only(texts, found, found.count(), F.col("_cid").eqNullSafe(F.col("_id")) & (F.col("_ch") == F.col("_h")), F.col("_h"), F.col("_ch"))
        rid, rh, vid, vh = free_names(out, "_rid", "_rh", "_vid", "_vh")
        tested = tested.select(F.col("_id").alias(vid), F.col("_h").alias(vh), *[F.when(F.array_contains("kinds", r.kind), match_spans(F.col("_text"), r)).alias(column[r.kind]) for r in indexed])
        tested = tested.where(" OR ".join(f"size({column[r.kind]}) > 0" for r in indexed)).dropDuplicates([vid, vh])
        key = doc_key(id_col, text_col)
        out = out.withColumns({rid: key[0], rh: key[1]}).join(tested, F.col(rid).eqNullSafe(F.col(vid)) & (F.col(rh) == F.col(vh)), "left")
    empty = F.array().cast("array<struct<start:int,end:int>>")

    def tag(kind: str):
        return lambda s: F.struct(F.lit(kind).alias("kind"), s["start"].alias("start"), s["end"].alias("end"))

    tagged = [F.transform(F.coalesce(F.col(column[r.kind]), empty), tag(r.kind)) for r in rules]
    return out.select(*[F.col(c) for c in docs.columns], F.concat(*tagged).alias("secrets"))


def _listed(spans: Column, kinds: list[str]) -> Column:
    """kind:start:end by start, then kind as listed, comma-joined."""
    rank = F.create_map(*[x for i, k in enumerate(kinds) for x in (F.lit(k), F.lit(i))])
    keyed = F.array_sort(F.transform(spans, lambda s: F.struct(s["start"].alias("start"), F.element_at(rank, s["kind"]).alias("rank"), s["end"].alias("end"), s["kind"].alias("kind"))))
    return F.array_join(F.transform(keyed, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def query(spark, sf_dir: str) -> DataFrame:
    from rulestep.llm.common import table

    rules = BASE_RULES + ADDED_RULES
    found = scan_secrets(table(spark, sf_dir, "documents").select("doc_id", "text"), rules).select("doc_id", "secrets")
    base = F.filter("secrets", lambda s: s["kind"].isin("assign", "access", "hex"))
    count = lambda k: F.size(F.filter("secrets", lambda s: s["kind"] == k)).cast("bigint").alias(f"n_{k}")
    return found.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(_listed(base, ["assign", "access", "hex"]), 256).alias("base_sha256"), _listed(F.col("secrets"), [r.kind for r in rules]).alias("spans"))


def _oracle() -> str:
    """The same rows by SQL: each kind's matches are fenced, the text is split at the fences, lengths give positions."""
    rules = BASE_RULES + ADDED_RULES
    quote = lambda t: "'" + t.replace("'", "''") + "'"
    kinds = ", ".join(f"({quote(r.kind)}, {i}, {quote(r.pattern)}, {r.group}, {r.least})" for i, r in enumerate(rules))
    listed = lambda cond: f"coalesce(string_agg(kind || ':' || start::VARCHAR || ':' || stop::VARCHAR, ',' ORDER BY start, rank) FILTER ({cond}), '')"
    base = "kind IN ('assign', 'access', 'hex')"
    return rf"""
WITH k(kind, rank, pat, grp, least) AS (VALUES {kinds}),
cut AS (SELECT doc_id, k.*, string_split(regexp_replace(translate(coalesce(text, ''), chr(57344), chr(57345)), pat, chr(57344) || '\0' || chr(57344), 'g'), chr(57344)) AS parts FROM documents, k),
part AS (SELECT doc_id, kind, rank, pat, grp, least, unnest(parts) AS part, unnest(range(1, len(parts) + 1)) AS i FROM cut WHERE len(parts) > 1),
placed AS (SELECT *, (sum(length(part)) OVER (PARTITION BY doc_id, kind ORDER BY i))::BIGINT AS stop FROM part),
s AS (SELECT doc_id, kind, rank, stop - length(part) AS start, stop FROM placed WHERE i % 2 = 0 AND (grp = 0 OR length(regexp_extract(part, pat, 2)) >= least))
SELECT doc_id, count(*) FILTER (kind = 'assign')::BIGINT AS n_assign, count(*) FILTER (kind = 'access')::BIGINT AS n_access, count(*) FILTER (kind = 'hex')::BIGINT AS n_hex,
  sha256({listed(base)}) AS base_sha256, {listed("kind IS NOT NULL")} AS spans
FROM documents LEFT JOIN s USING (doc_id) GROUP BY doc_id
"""


ORACLE = _oracle()


def brute_force(text: str | None) -> list[tuple[str, int, int]]:
    """Plain reference for tests."""
    out = []
    for r in BASE_RULES + ADDED_RULES:
        out += [(r.kind, m.start(), m.end()) for m in re.finditer(r.pattern, text or "") if len(m.group(r.group)) >= r.least]
    return out
