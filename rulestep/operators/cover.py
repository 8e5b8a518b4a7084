"""Non-redundant covers of a rule set; a view, never the state of a miner."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulestep.model import PredicateSpace
from rulestep.plans import lattice


def mirror_mask(space: PredicateSpace, x: int) -> int | None:
    """The same condition with the two tuple variables exchanged, None if the space cannot say it."""
    where = {p: i for i, p in enumerate(space.predicates)}
    out = 0
    for i, p in enumerate(space.predicates):
        if x >> i & 1:
            j = where.get(p.mirror())
            if j is None:
                return None
            out |= 1 << j
    return out


def canonical_mask(space: PredicateSpace, x: int) -> int:
    """Equivalent spelling with the smallest mask: equality of an attribute plus a constant on one side
    says the same as the constant on both sides, and variables may be exchanged."""
    sides: dict = {}
    equal: dict = {}
    for i, p in enumerate(space.predicates):
        if p.op == "=" and p.is_const:
            sides.setdefault((p.attr, p.const), {})[p.var] = 1 << i
        elif p.op == "=" and p.attr == p.attr2:
            equal[p.attr] = 1 << i
    ways = {x}
    for (attr, _), by_var in sides.items():
        if len(by_var) == 2 and attr in equal:
            a, b, e = by_var["t"], by_var["s"], equal[attr]
            for w in list(ways):
                if bin(w & (a | b | e)).count("1") >= 2:
                    base = w & ~(a | b | e)
                    ways |= {base | a | b, base | a | e, base | b | e, base | a | b | e}
    for w in list(ways):
        m = mirror_mask(space, w)
        if m is not None:
            ways.add(m)
    return min(ways)


def cover(rules: DataFrame, space: PredicateSpace, *, level: str = "subset") -> DataFrame:
    """``subset`` drops rules with a smaller rule of the same target; ``mirror`` also keeps one spelling of
    equivalent rules; ``closure`` also drops rules that the others imply by chaining."""
    out = lattice.without_superset_of(rules, rules, len(space.predicates))
    if level == "subset":
        return out
    # metadata only: rules have no more rows than the lattice
    best: dict = {}
    for r in out.select("rhs", "x").collect():
        key = (r["rhs"], canonical_mask(space, r["x"]))
        best[key] = min(best.get(key, r["x"]), r["x"])
    pairs = sorted((rhs, x) for (rhs, _), x in best.items())
    if level == "closure":
        pairs = _irredundant(space, pairs)
    keep = rules.sparkSession.createDataFrame(pairs, "rhs int, x bigint")
    return out.join(F.broadcast(keep), ["rhs", "x"], "left_semi")


def closure(space: PredicateSpace, rules: list[tuple[int, int]], x: int) -> int:
    """All predicates that follow from ``x`` by the rules and by the meaning of constants on both sides."""
    told = [*rules, *_mirrored(space, rules), *_axioms(space)]
    grown = True
    while grown:
        grown = False
        for rhs, y in told:
            if y & x == y and not x >> rhs & 1:
                x |= 1 << rhs
                grown = True
    return x


def _mirrored(space: PredicateSpace, rules: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The same rules with the two tuple variables exchanged, where the space can say them."""
    out = []
    for rhs, y in rules:
        m, target = mirror_mask(space, y), mirror_mask(space, 1 << rhs)
        if m is not None and target is not None:
            out.append((target.bit_length() - 1, m))
    return out


#: Fixed meaning of the comparisons: what each implies by itself.
_WEAKER = {"=": ("<=", ">="), "<": ("<=", "<>"), ">": (">=", "<>")}


def _axioms(space: PredicateSpace) -> list[tuple[int, int]]:
    """(conclusion, premises) that hold for any data: constants on both sides, weaker comparisons, transitivity."""
    out = []
    by = {p: i for i, p in enumerate(space.predicates)}
    pairs = [(p, i) for p, i in by.items() if not p.is_const]
    for p, i in by.items():
        if p.is_const and p.op == "=" and p.var == "t":
            j = by.get(p.mirror())
            for e, k in pairs:
                if j is not None and e.op == "=" and e.attr == e.attr2 == p.attr:
                    out += [(k, 1 << i | 1 << j), (j, 1 << i | 1 << k), (i, 1 << j | 1 << k)]
    for p, i in by.items():
        for op in _WEAKER.get(p.op, ()):
            j = by.get(replace(p, op=op))
            if j is not None:
                out.append((j, 1 << i))
        if not p.is_const and p.op == "<=":
            up, same = by.get(replace(p, op=">=")), by.get(replace(p, op="="))
            if up is not None and same is not None:
                out.append((same, 1 << i | 1 << up))
    # t.a = s.b, t.c = s.b and t.c = s.d give t.a = s.d: equality passes through shared sides
    equal = {(p.attr, p.attr2): i for p, i in pairs if p.op == "=" and p.var != p.var2}
    for (a, b), i in equal.items():
        for (c, d), k in equal.items():
            j, goal = equal.get((c, b)), equal.get((a, d))
            if j is not None and goal is not None and len({i, j, k, goal}) == 4:
                out.append((goal, 1 << i | 1 << j | 1 << k))
    return out


def _irredundant(space: PredicateSpace, rules: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Longest rules go first; ties by (rhs, x), so that the cover is unique."""
    kept = list(rules)
    for r in sorted(rules, key=lambda r: (-bin(r[1]).count("1"), r)):
        rest = [q for q in kept if q != r]
        if closure(space, rest, r[1]) >> r[0] & 1:
            kept = rest
    return sorted(kept)
