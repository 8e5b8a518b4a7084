"""Using rules: violations, scores, SQL text and repairs; rules of any shape written by hand."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulestep.model import Predicate, PredicateSpace
from rulestep.plans import grouped


@dataclass(frozen=True)
class WrittenRule:
    """A rule over any number of tuple variables: ``atoms`` maps a variable to a relation."""

    atoms: dict[str, str]
    when: tuple[Predicate, ...]
    then: Predicate


def _columns(atoms: dict[str, str]):
    return {v: (lambda a, v=v: F.col(f"{v}.{a}")) for v in atoms}


def valuations(catalog: dict[str, DataFrame], rule: WrittenRule, *, pairs: str = "all", row_id: dict[str, str] | None = None, needed: set[str] | None = None) -> DataFrame:
    """Rows that satisfy the precondition, all variables joined; equalities are join keys.

    Relations are filtered by their constants first and joined in the order of
    the atoms, connected ones before others; every variable has to be connected
    by an equality.  ``needed`` names the variables whose rows are told apart: of
    the others only the join columns are kept, each combination once, also while
    joining, so that rows that agree on them do not multiply.
    """
    cols, used = _columns(rule.atoms), set()
    links = [p for p in rule.when if not p.is_const and p.var != p.var2]
    keep = set(rule.atoms) if needed is None else set(needed)

    def wanted(v: str, left: list[Predicate]) -> list[str]:
        """Columns of a variable that open links, the consequence or the result still read."""
        out = [a for p in [*left, rule.then] for x, a in ((p.var, p.attr), (p.var2, p.attr2)) if x == v]
        return list(dict.fromkeys(out + ([row_id[rule.atoms[v]]] if row_id and v in keep else [])))

    ready = {}
    for v, r in rule.atoms.items():
        df = catalog[r].alias(v)
        for p in rule.when:
            if p.var == v and (p.is_const or p.var2 == v):
                df = df.where(p.compare(cols))
        if needed is not None:
            same = [row_id[r]] if pairs != "all" and row_id and list(rule.atoms.values()).count(r) > 1 else []
            df = df.select(*dict.fromkeys(wanted(v, links) + same))
            df = (df if v in keep else df.distinct()).alias(v)
        ready[v] = df
    names = list(rule.atoms)
    done, out = [names[0]], ready[names[0]]
    while len(done) < len(names):
        open_ = {v: [p for p in links if p not in used and {p.var, p.var2} <= {*done, v} and v in (p.var, p.var2)] for v in names if v not in done}
        v = max(open_, key=lambda k: (any(p.op == "=" for p in open_[k]), len(open_[k])))
        if not any(p.op == "=" for p in open_[v]):
            raise ValueError(f"no equality connects {v} with {', '.join(done)}: all their rows would be paired")
        on = F.lit(True)
        for p in open_[v]:
            on = on & p.compare(cols)
            used.add(p)
        if pairs != "all" and row_id:
            for d in done:
                if rule.atoms[d] == rule.atoms[v]:
                    on = on & (F.col(f"{d}.{row_id[rule.atoms[d]]}") != F.col(f"{v}.{row_id[rule.atoms[v]]}"))
        out = out.join(ready[v], on)
        done.append(v)
        if needed is not None and len(done) < len(names) and pairs == "all":
            rest = [p for p in links if p not in used]
            columns = [(d, a) for d in done for a in wanted(d, rest)]
            slim = out.select(*[F.col(f"{d}.{a}").alias(f"{d}__{a}") for d, a in columns]).distinct()
            # the columns get their variables back as struct fields, which are read like those of an alias
            out = slim.select(*[F.struct(*[F.col(f"{d}__{a}").alias(a) for x, a in columns if x == d]).alias(d) for d in done if any(x == d for x, _ in columns)])
    return out


def _bridge(rule: WrittenRule, keys: dict[str, str]) -> tuple[Predicate, set[str]] | None:
    """The one equality between the two halves of a rule that compares the keys of two variables, one in each half, and
    the first one's half; None for rules of another shape, or without further variables.  Of several the one in the
    middle: a half is joined, and far from its variable it grows to pairs itself."""
    y, links = rule.then, [p for p in rule.when if not p.is_const and p.var != p.var2]
    if y.is_const or y.var == y.var2 or y.op not in ("=", "<>") or len(rule.atoms) == 2:
        return None
    if (y.attr, y.attr2) != (keys[rule.atoms[y.var]], keys[rule.atoms[y.var2]]):
        return None
    found = []
    for p in links:
        if p.op != "=":
            continue
        halves = []
        for start in (y.var, y.var2):
            half = {start}
            while more := {v for q in links if q is not p and half & {q.var, q.var2} for v in (q.var, q.var2)} - half:
                half |= more
            halves.append(half)
        if not halves[0] & halves[1] and halves[0] | halves[1] == set(rule.atoms):
            found.append((p, halves[0]))
    return max(found, key=lambda f: min(len(f[1]), len(rule.atoms) - len(f[1])), default=None)


def _half(catalog: dict[str, DataFrame], rule: WrittenRule, bridge: Predicate, half: set[str], key: tuple[str, str]) -> DataFrame:
    """(k, v), distinct: the keys of a variable with the values that their valuations bring to the bridge."""
    end = (bridge.var, bridge.attr) if bridge.var in half else (bridge.var2, bridge.attr2)
    atoms = {v: r for v, r in rule.atoms.items() if v in half}
    when = tuple(p for p in rule.when if {p.var, p.var2 or p.var} <= half)
    rows = valuations(catalog, WrittenRule(atoms, when, Predicate(*key, "=", *end)), needed={key[0]})
    return rows.select(F.col(".".join(key)).alias("k"), F.col(".".join(end)).alias("v")).where("v IS NOT NULL").distinct()


def quality(catalog: dict[str, DataFrame], rule: WrittenRule, keys: dict[str, str], *, pairs: str = "all") -> DataFrame:
    """One row (supp, xsupp): distinct tuple combinations of the consequence's variables.

    A rule that compares the keys of two variables, which one equality of
    further variables connects, is counted from the sets of values that each
    key brings to that equality, without pairs.
    """
    if pairs == "all" and (found := _bridge(rule, keys)):
        bridge, half = found
        y = rule.then
        t, s = (_half(catalog, rule, bridge, h, key) for h, key in ((half, (y.var, y.attr)), (set(rule.atoms) - half, (y.var2, y.attr2))))
        if t.schema["v"].dataType == s.schema["v"].dataType and t.schema["k"].dataType == s.schema["k"].dataType:
            met = grouped.meeting_pairs(t, s)
            return met.select((F.col("same") if y.op == "=" else F.col("known") - F.col("same")).alias("supp"), F.col("n").alias("xsupp"))
    vs = list(dict.fromkeys([rule.then.var] + ([rule.then.var2] if rule.then.var2 else [])))
    ok = rule.then.column(_columns(rule.atoms))
    rows = valuations(catalog, rule, pairs=pairs, row_id=keys, needed=set(vs))
    pairs_ = rows.select(*[F.col(f"{v}.{keys[rule.atoms[v]]}").alias(f"k_{v}") for v in vs], ok.alias("ok"))
    if set(vs) != set(rule.atoms):
        pairs_ = pairs_.distinct()
    return pairs_.agg(F.count_if("ok").alias("supp"), F.count(F.lit(1)).alias("xsupp"))


def violations(catalog: dict[str, DataFrame], rule: WrittenRule, keys: dict[str, str], *, pairs: str = "all") -> DataFrame:
    """Keys of the tuples for which the precondition holds and the consequence fails."""
    bad = valuations(catalog, rule, pairs=pairs, row_id=keys).where(~rule.then.column(_columns(rule.atoms)))
    return bad.select(*[F.col(f"{v}.{keys[r]}").alias(f"{v}_{keys[r]}") for v, r in rule.atoms.items()])


def satisfies(catalog: dict[str, DataFrame], rules: list[WrittenRule], keys: dict[str, str]) -> bool:
    """No rule has a violation; stops at the first one found."""
    return all(not violations(catalog, r, keys).limit(1).count() for r in rules)


def of_space(space: PredicateSpace, rel: str, rhs: int, x: int) -> WrittenRule:
    when = tuple(p for i, p in enumerate(space.predicates) if x >> i & 1)
    return WrittenRule({"t": rel, "s": rel}, when, space.predicates[rhs])


def violation_scores(catalog: dict[str, DataFrame], rules: list[WrittenRule], keys: dict[str, str], rel: str, *, pairs: str = "ordered") -> DataFrame:
    """(row, score): how often each row takes part, as the first variable, in a violation of any rule."""
    key = keys[rel]
    parts = [violations(catalog, r, keys, pairs=pairs).select(F.col(f"t_{key}").alias("row")) for r in rules]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out.groupBy("row").agg(F.count(F.lit(1)).alias("score"))


def rule_to_sql(rule: WrittenRule, keys: dict[str, str]) -> str:
    """A query that lists the violations of a rule."""
    lit = lambda c: "'" + str(c).replace("'", "''") + "'" if isinstance(c, str) else str(c)
    one = lambda p: f"{p.var}.{p.attr} {p.op} " + (lit(p.const) if p.is_const else f"{p.var2}.{p.attr2}")
    atoms = ", ".join(f"{r} {v}" for v, r in rule.atoms.items())
    cols = ", ".join(f"{v}.{keys[r]} AS {v}_{keys[r]}" for v, r in rule.atoms.items())
    when = " AND ".join([one(p) for p in rule.when] + [f"NOT ({one(rule.then)})"])
    return f"SELECT {cols} FROM {atoms} WHERE {when}"


def suggest_repair(rel: DataFrame, key: str, group: list[str], attr: str) -> DataFrame:
    """(key, old, new) for rows whose ``attr`` differs from the most frequent value of their group (ties: smallest)."""
    n = rel.dropna(subset=[*group, attr]).groupBy(*group, attr).count()
    best = n.groupBy(*group).agg(F.min_by(F.col(attr), F.struct(-F.col("count"), F.col(attr))).alias("new"))
    return rel.join(best, group).where(F.col(attr) != F.col("new")).select(key, F.col(attr).alias("old"), "new")
