"""Counting support without forming pairs of rows.

What a conjunction of predicates over a tuple pair asks for splits in three:
equalities between the tuples (a grouping key), conditions on one tuple
(constants; whether a value is null), and at most one order predicate.  The
number of pairs is then a sum over groups of (rows that may be the first
tuple) x (rows that may be the second), less the rows that pair with
themselves; an order predicate turns the first factor into a running count in
the order of the compared value.  ``a <> b`` is what remains of the pairs with
both values known after those with ``a = b`` are taken away.

``GroupedCounter`` answers whole levels of the lattice that way: the distinct
*atoms* (equalities, conditions, order) of the asked nodes are counted together,
one aggregation for all equality sets, and kept; nodes are looked up.  The cost
is rows x equality sets, never rows x rows, and nothing that grows with the
data is broadcast or collected.
"""

from __future__ import annotations

from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rulestep.model import PredicateSpace
from rulestep.operators.storage import held

#: Atoms that are counted ahead, when the space has no more; spaces with more count what each level asks.
AHEAD = 4096
#: Equality sets and conditions of one aggregation; more are done in several.
SETS_AT_ONCE, CONDITIONS_AT_ONCE = 64, 32
#: Rows of one range of the order column; a running count sorts inside ranges.
RANGE_ROWS = 1_000_000
#: From so many rows on, pair counts may pass 63 bits and are decimals.
LONG_ROWS = 3_000_000_000
#: Values of a key up to which all its subsets are counted; keys with more are joined.
MOST_VALUES = 10


def equal_pairs(rel: DataFrame, keys: list[str], t_consts: dict = {}, s_consts: dict = {}) -> DataFrame:
    """One row (n): ordered pairs of different rows that agree on ``keys`` (nulls never agree), the first
    row satisfying ``t_consts`` and the second ``s_consts``: sum over groups of a*b minus rows in both."""
    rel = rel.dropna(subset=keys) if keys else rel
    holds = lambda consts: reduce(lambda c, kv: c & F.coalesce(F.col(kv[0]) == F.lit(kv[1]), F.lit(False)), consts.items(), F.lit(True))
    both = holds(t_consts) & holds(s_consts)
    g = rel.groupBy(*keys).agg(F.count_if(holds(t_consts)).alias("a"), F.count_if(holds(s_consts)).alias("b"), F.count_if(both).alias("c"))
    return g.agg(F.coalesce(F.sum(F.col("a") * F.col("b") - F.col("c")), F.lit(0)).cast("bigint").alias("n"))


def equality_sets(rel: DataFrame, sets: list[list[str]]) -> DataFrame:
    """(gid, n): ordered pairs that agree on each attribute set, all sets in one scan by grouping sets.

    A null agrees with nothing, but only in the sets that hold its attribute.
    """
    attrs = sorted({a for s in sets for a in s})
    quoted = lambda s: "(" + ", ".join(f"`{a}`" for a in s) + ")"
    names = ", ".join(f"`{a}`" for a in attrs)
    sql = f"SELECT grouping_id({names}) AS gid, count(*) AS w, {', '.join(f'(grouping(`{a}`) = 0 AND `{a}` IS NULL)' for a in attrs)} FROM {{rel}} GROUP BY GROUPING SETS ({', '.join(quoted(s) for s in sets)})"
    g = rel.sparkSession.sql(sql, rel=rel.select(*attrs)).toDF("gid", "w", *[f"_null{i}" for i in range(len(attrs))])
    unknown = reduce(lambda a, b: a | b, [F.col(f"_null{i}") for i in range(len(attrs))])
    return g.groupBy("gid").agg(F.sum(F.when(unknown, 0).otherwise(F.col("w") * (F.col("w") - 1))).cast("bigint").alias("n"))


def ordered_pairs(rel: DataFrame, keys: list[str], attr: str, op: str) -> DataFrame:
    """One row (n): ordered pairs of different rows that agree on ``keys`` with t.attr op s.attr."""
    from rulestep.model import Predicate

    preds = tuple([Predicate("t", k, "=", "s", k) for k in keys] + [Predicate("t", attr, op, "s", attr)])
    space = PredicateSpace(preds, {})
    return GroupedCounter(rel, space).pairs((1 << len(preds)) - 1)


def meeting_pairs(left: DataFrame, right: DataFrame) -> DataFrame:
    """One row (n, known, same) for the pairs of a key of ``left`` and a key of ``right`` that share a value.

    Both have distinct rows (k, v) of one type each.  ``n`` counts all pairs,
    ``known`` those of two keys that are not null, ``same`` those of equal keys.
    A pair that shares j values shares 2^j - 1 nonempty sets of values, whose
    signs by size add up to 1: so the keys that hold a set are counted on each
    side, and no pair is formed.  A key of more than ``MOST_VALUES`` values has
    too many sets and is joined with the keys it meets.
    """
    left, right = held(left), held(right)
    sides = [held(a.join(b.select("v").distinct(), "v", "left_semi").groupBy("k").agg(F.array_sort(F.collect_list("v")).alias("s"))) for a, b in ((left, right), (right, left))]
    few = [d.where(F.size("s") <= MOST_VALUES) for d in sides]
    many = [d.where(F.size("s") > MOST_VALUES).select("k", F.explode("s").alias("v")) for d in sides]
    holders = []
    for d, n in zip(few, ("a", "b")):
        sets = d.select("k", "s", F.explode(F.expr("sequence(1, shiftleft(1, size(s)) - 1)")).alias("m")).select("k", F.expr("filter(s, (x, i) -> (shiftright(m, i) & 1) = 1)").alias("s"))
        holders.append(sets.groupBy("s").agg(F.count(F.lit(1)).alias(n), F.count("k").alias(f"{n}_known")))
    sign = F.when(F.size("s") % 2 == 1, F.lit(1)).otherwise(F.lit(-1))
    parts = [holders[0].join(holders[1], "s").select((sign * F.col("a") * F.col("b")).alias("n"), (sign * F.col("a_known") * F.col("b_known")).alias("known"))]
    each = lambda d: d.select("k", F.explode("s").alias("v"))
    for a, b in ((many[0], each(sides[1])), (each(few[0]), many[1])):
        pairs = a.withColumnRenamed("k", "t").join(b.withColumnRenamed("k", "u"), "v").select("t", "u").distinct()
        parts.append(pairs.select(F.lit(1).cast("bigint").alias("n"), F.when(F.col("t").isNotNull() & F.col("u").isNotNull(), 1).otherwise(0).cast("bigint").alias("known")))
    total = reduce(lambda x, y: x.unionByName(y), parts).agg(*[F.coalesce(F.sum(c), F.lit(0)).cast("bigint").alias(c) for c in ("n", "known")])
    return total.join(left.join(right, ["k", "v"]).agg(F.count_distinct("k").alias("same")), F.lit(True))


def _any_bit(mask: Column, bit: int) -> Column:
    return mask.bitwiseAND(F.lit(bit).cast("bigint")) != 0


class GroupedCounter:
    """Counts nodes over ordered pairs (t, s) of ``rel``, or of ``rel`` and ``other``.

    ``pairs='ordered'`` leaves out the pair of a row with itself, ``'all'``
    keeps it; two relations have no such pair.
    """

    def __init__(self, rel: DataFrame, space: PredicateSpace, *, other: DataFrame | None = None, pairs: str = "ordered"):
        if pairs not in ("ordered", "all"):
            raise ValueError(f"pairs are ordered or all, not {pairs}")
        self.space, self.rel, self.other = space, rel, other
        self.selfless = other is None and pairs == "ordered"
        self.left: dict[int, tuple[str, str]] = {}  # equality bit -> attributes of t and s
        self.unary: list[int] = []
        self.order: list[int] = []
        self.differ: dict[int, int] = {}  # bit of a <> -> bit of its equality
        where: dict[tuple[str, str], int] = {}
        for i, p in enumerate(space.predicates):
            if p.is_const:
                self.unary.append(i)
            elif (p.var, p.var2) != ("t", "s"):
                raise ValueError(f"write {p.text()} with t on the left")
            elif p.op == "=":
                self.left[i] = (p.attr, p.attr2)
                where.setdefault((p.attr, p.attr2), i)
            elif p.op != "<>":
                self.order.append(i)
        for i, p in enumerate(space.predicates):
            if not p.is_const and p.op == "<>":
                self.differ[i] = where.setdefault((p.attr, p.attr2), i)
                self.left.setdefault(self.differ[i], (p.attr, p.attr2))
        self.eq_mask = sum(1 << i for i, p in enumerate(space.predicates) if not p.is_const and p.op == "=")
        self.cond_mask = sum(1 << i for i in [*self.unary, *self.differ])
        self.ord_mask = sum(1 << i for i in self.order)
        self.atoms: DataFrame | None = None
        self._roles: DataFrame | None = None
        self._rows: int | None = None
        self.entries_read = 0  # rows of the index that counting has read

    @staticmethod
    def build(rel: DataFrame, space: PredicateSpace, *, other: DataFrame | None = None, pairs: str = "ordered") -> GroupedCounter:
        """A counter with its index made: the classes of rows by role, and all atoms if they are few."""
        c = GroupedCounter(rel, space, other=other, pairs=pairs)
        c.roles()
        c.count_ahead()
        return c

    # -- the index: rows by role ----------------------------------------------

    def _role(self, rel: DataFrame, side: str) -> DataFrame:
        k = 0 if side == "t" else 1
        keys = [F.col(self.left[b][k]).alias(f"k{b}") for b in sorted(self.left)]
        sig = F.lit(0).cast("bigint")
        for i, p in enumerate(self.space.predicates):
            if p.is_const:
                ok = p.column({side: lambda a: F.col(a)}) if p.var == side else F.lit(True)
            elif p.op == "<>":
                ok = F.col(p.attr if side == "t" else p.attr2).isNotNull()
            else:
                continue
            sig = sig.bitwiseOR(F.when(ok, F.lit(1 << i).cast("bigint")).otherwise(F.lit(0).cast("bigint")))
        values = [F.col(p.attr if side == "t" else p.attr2).alias(f"v{i}") for i, p in enumerate(self.space.predicates) if i in self.order]
        cols = [*keys, sig.alias("sig"), *values]
        names = [f"k{b}" for b in sorted(self.left)] + ["sig"] + [f"v{i}" for i in self.order]
        return rel.select(*cols).groupBy(*names).agg(F.count(F.lit(1)).alias("w")).withColumn("side", F.lit(side))

    def roles(self) -> DataFrame:
        """(k.., sig, v.., w, side): classes of rows as first and as second tuple, with the conditions they meet.

        Of a space with an order predicate the classes stand in ranges of its
        value (``part``): no range is more than about ``RANGE_ROWS`` rows, but
        for rows of one value, which are one class.
        """
        if self._roles is None:
            both = self._role(self.rel, "t").unionByName(self._role(self.other if self.other is not None else self.rel, "s"))
            nulls = F.lit(0).cast("bigint")
            for b in self.left:
                nulls = nulls.bitwiseOR(F.when(F.col(f"k{b}").isNull(), F.lit(1 << b).cast("bigint")).otherwise(F.lit(0).cast("bigint")))
            self._roles = held(both.withColumn("nulls", nulls))
            gaps = {i: f"k{e}" for i, e in self.differ.items()}
            seen = self._roles.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum("w"), F.lit(0)).alias("w"), *[F.count_if(F.col(k).isNull()).alias(f"gap{i}") for i, k in gaps.items()]).first()
            self._rows, self._wide = seen["n"], seen["w"] > LONG_ROWS
            # where a compared attribute has no null, its <> needs no condition
            self.cond_mask = sum(1 << i for i in [*self.unary, *[i for i in gaps if seen[f"gap{i}"]]])
        return self._roles

    def _selfs(self) -> DataFrame:
        """(eqself, sig, oself, w): what a row paired with itself satisfies; a handful of rows."""
        zero, one = F.lit(0).cast("bigint"), lambda i: F.lit(1 << i).cast("bigint")
        flag = lambda parts: reduce(lambda a, b: a.bitwiseOR(b), [F.when(F.coalesce(ok, F.lit(False)), one(i)).otherwise(zero) for i, ok in parts], zero)
        cols = {"t": lambda a: F.col(a), "s": lambda a: F.col(a)}
        eq = flag([(b, F.col(x) == F.col(y)) for b, (x, y) in self.left.items()])
        sig = flag([(i, self.space.predicates[i].column(cols)) for i in self.unary] + [(i, F.col(self.space.predicates[i].attr).isNotNull() & F.col(self.space.predicates[i].attr2).isNotNull()) for i in self.differ])
        order = flag([(i, self.space.predicates[i].column(cols)) for i in self.order])
        return self.rel.select(eq.alias("eqself"), sig.alias("sig"), order.alias("oself")).groupBy("eqself", "sig", "oself").agg(F.count(F.lit(1)).alias("w"))

    # -- atoms -----------------------------------------------------------------

    def _parts(self) -> tuple[int, int]:
        """Conditions that the first and the second tuple have to meet."""
        t = sum(1 << i for i in self.unary if self.space.predicates[i].var == "t") | sum(1 << i for i in self.differ)
        s = sum(1 << i for i in self.unary if self.space.predicates[i].var == "s") | sum(1 << i for i in self.differ)
        return t, s

    def _count_atoms(self, sets: list[int], conds: list[int], order: int) -> DataFrame:
        """(e, sel, o, n) for every equality set with every condition set, and the order predicate ``order`` (-1: none)."""
        t_part, s_part = self._parts()
        firsts, seconds = sorted({c & t_part for c in conds}), sorted({c & s_part for c in conds})
        rows = self.roles()
        if order >= 0:
            rows = rows.where(F.col(f"v{order}").isNotNull())
        rows = rows.withColumn("e", F.explode(F.array(*[F.lit(e).cast("bigint") for e in sets]))).where(F.col("nulls").bitwiseAND(F.col("e")) == 0)
        keyed = [F.when(_any_bit(F.col("e"), 1 << b), F.col(f"k{b}")).alias(f"k{b}") for b in sorted(self.left)]
        kind = self._kind()
        meets = lambda c: (F.col("sig").bitwiseAND(F.lit(c).cast("bigint")) == c)
        of = lambda side, c: F.sum(F.when((F.col("side") == side) & meets(c), F.col("w")).otherwise(0)).cast(kind)
        each = [of("t", c).alias(f"a{i}") for i, c in enumerate(firsts)] + [of("s", c).alias(f"b{i}") for i, c in enumerate(seconds)]
        names = ["e", *[f"k{b}" for b in sorted(self.left)]]
        first = {c: f"a{i}" for i, c in enumerate(firsts)}
        second = {c: f"b{i}" for i, c in enumerate(seconds)}
        if order < 0:
            g = rows.select("e", *keyed, "sig", "side", "w").groupBy(*names).agg(*each)
        else:
            g = self._running(rows.select("e", *keyed, "sig", "side", "w", F.col(f"v{order}").alias("v")), names, each, len(firsts), len(seconds), self.space.predicates[order].op)
        product = [F.coalesce(F.sum(F.col(first[c & t_part]) * F.col(second[c & s_part])), F.lit(0)).cast(kind).alias(f"n{i}") for i, c in enumerate(conds)]
        long = lambda df, kind=kind: df.select("e", F.posexplode(F.array(*[F.col(f"n{i}") for i in range(len(conds))])).alias("i", "n"))
        counted = long(g.groupBy("e").agg(*product))
        if self.selfless:
            selfs = self._selfs()
            if order >= 0:
                selfs = selfs.where(_any_bit(F.col("oself"), 1 << order))
            selfs = selfs.withColumn("e", F.explode(F.array(*[F.lit(e).cast("bigint") for e in sets]))).where(F.col("eqself").bitwiseAND(F.col("e")) == F.col("e"))
            own = selfs.groupBy("e").agg(*[(-F.sum(F.when(meets(c), F.col("w")).otherwise(0))).cast(kind).alias(f"n{i}") for i, c in enumerate(conds)])
            counted = counted.unionByName(long(own)).groupBy("e", "i").agg(F.sum("n").cast(kind).alias("n"))
        name = F.element_at(F.array(*[F.lit(c).cast("bigint") for c in conds]), F.col("i") + 1)
        return counted.select("e", name.alias("sel"), F.lit(1 << order if order >= 0 else 0).cast("bigint").alias("o"), "n")

    def _running(self, rows: DataFrame, names: list[str], each: list[Column], n_first: int, n_second: int, op: str) -> DataFrame:
        """Groups by value where one side's counts are running sums over the values before, so that products count ordered pairs."""
        parts = max(1, -(-self._rows // RANGE_ROWS))
        if parts > 1:
            # equal values share a range and ranges follow each other; stored, since a second sampling would cut elsewhere
            cut = held(rows.select("v").distinct().repartitionByRange(parts, "v").select("v", F.spark_partition_id().alias("part")))
            rows = rows.join(cut, "v")
        else:
            rows = rows.withColumn("part", F.lit(0))
        g = rows.groupBy(*names, "part", "v").agg(*each)
        # t.v <= s.v sums the first tuples up to v; t.v >= s.v sums the second ones
        run = [f"a{i}" for i in range(n_first)] if op in ("<", "<=") else [f"b{i}" for i in range(n_second)]
        last = 0 if op in ("<=", ">=") else -1
        inside = Window.partitionBy(*names, "part").orderBy("v").rowsBetween(Window.unboundedPreceding, last)
        out = g.withColumns({c: F.coalesce(F.sum(c).over(inside), F.lit(0)) for c in run} | {f"_{c}": F.col(c) for c in run})
        if parts > 1:
            before = Window.partitionBy(*names).orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
            total = g.groupBy(*names, "part").agg(*[F.sum(c).alias(f"s_{c}") for c in run])
            total = total.select(*[F.col(n).alias(f"j_{n}") for n in [*names, "part"]], *[F.coalesce(F.sum(f"s_{c}").over(before), F.lit(0)).alias(f"s_{c}") for c in run])
            same = reduce(lambda a, b: a & b, [F.col(n).eqNullSafe(F.col(f"j_{n}")) for n in [*names, "part"]])
            out = out.join(total, same).withColumns({c: F.col(c) + F.col(f"s_{c}") for c in run})
        return out

    def _add(self, wanted: list[tuple[int, int, int]]) -> None:
        """Counts the atoms (equalities, conditions, order) that are not known yet."""
        todo: dict[int, tuple[set, set]] = {}
        for e, sel, o in wanted:
            if bin(o).count("1") > 1:
                raise NotImplementedError("a node may hold one order predicate; count such spaces from evidence")
            sets, conds = todo.setdefault(o.bit_length() - 1, (set(), set()))
            sets.add(e)
            conds.add(sel)
        for order, (sets, conds) in todo.items():
            sets, conds = sorted(sets), sorted(conds)
            for i in range(0, len(sets), SETS_AT_ONCE):
                for j in range(0, len(conds), CONDITIONS_AT_ONCE):
                    new = self._count_atoms(sets[i : i + SETS_AT_ONCE], conds[j : j + CONDITIONS_AT_ONCE], order)
                    self.entries_read += self._rows * len(sets[i : i + SETS_AT_ONCE])
                    new = held(new.where("n <> 0").coalesce(1))
                    self.atoms = new if self.atoms is None else self.atoms.unionByName(new)
        self.atoms = held(self.atoms.distinct().coalesce(1))

    def count_ahead(self) -> bool:
        """Counts all atoms if the space has at most ``AHEAD``; nodes then need no look at the rows."""
        eq = sorted(set(self.left))
        self.roles()
        conds = [c for c in _subsets([i for i in range(len(self.space.predicates)) if self.cond_mask >> i & 1], AHEAD) if not self._contradiction(c)]
        if not conds or (1 << len(eq)) * len(conds) * (1 + len(self.order)) > AHEAD:
            return False
        sets = _subsets(eq, AHEAD)
        self._add([(e, c, o) for e in sets for c in conds for o in [0, *[1 << i for i in self.order]]])
        self.ahead = True
        return True

    ahead, _asks = False, None

    def _contradiction(self, cond: int) -> bool:
        seen: dict = {}
        for i in self.unary:
            p = self.space.predicates[i]
            if cond >> i & 1 and p.op == "=" and seen.setdefault((p.var, p.attr), p.const) != p.const:
                return True
        return False

    # -- nodes -----------------------------------------------------------------

    def _terms(self, x: Column) -> Column:
        """Signed atoms of a mask: each ``<>`` takes away the pairs that agree."""
        terms = F.array(F.struct(x.bitwiseAND(F.lit(self.eq_mask).cast("bigint")).alias("e"), F.lit(1).alias("sign")))
        if self.differ:
            each = F.array(*[F.struct(F.lit(1 << i).cast("bigint").alias("bit"), F.lit(1 << e).cast("bigint").alias("e")) for i, e in self.differ.items()])
            agree = lambda acc, d: F.transform(acc, lambda t: F.struct(t["e"].bitwiseOR(d["e"]).alias("e"), (-t["sign"]).alias("sign")))
            terms = F.aggregate(F.filter(each, lambda d: x.bitwiseAND(d["bit"]) != 0), terms, lambda acc, d: F.concat(acc, agree(acc, d)))
        return F.transform(terms, lambda t: F.struct(t["e"].alias("e"), x.bitwiseAND(F.lit(self.cond_mask).cast("bigint")).alias("sel"), x.bitwiseAND(F.lit(self.ord_mask).cast("bigint")).alias("o"), t["sign"].alias("sign")))

    def count_masks(self, masks: DataFrame, col: str, out: str = "pairs") -> DataFrame:
        """``masks`` with the number of pairs that satisfy all predicates of ``col``."""
        asked = masks.select("*", F.explode(self._terms(F.col(col))).alias("_t")).select(*masks.columns, "_t.*")
        found = self._looked_up(asked)
        return found.groupBy(*masks.columns).agg(F.coalesce(F.sum(F.col("n") * F.col("sign")), F.lit(0)).cast(self._kind()).alias(out))

    def _kind(self) -> str:
        return "decimal(38,0)" if self._wide else "bigint"

    def _looked_up(self, asked: DataFrame) -> DataFrame:
        """``asked`` (e, sel, o and more) with the atom's n, null for 0; unknown atoms are counted first."""
        if not self.ahead:
            want = asked.select("e", "sel", "o").distinct()
            if self.atoms is not None:
                want = want.join(self.atoms, ["e", "sel", "o"], "left_anti")
            # metadata of one level: distinct parts of predicate sets, whatever the rows
            got = [tuple(r) for r in want.collect()]
            if got:
                self._add(got)
        return asked.join(F.broadcast(self.atoms), ["e", "sel", "o"], "left")

    def count(self, nodes: DataFrame) -> DataFrame:
        """``nodes`` (rhs, x and more) with supp and xsupp; a node without any pair has 0."""
        if self._asks is None:
            goal = F.call_function("shiftleft", F.lit(1).cast("bigint"), F.col("rhs"))
            with_goal = F.transform(self._terms(F.col("x").bitwiseOR(goal)), lambda t: F.struct(F.lit(True).alias("goal"), t.alias("t")))
            alone = F.transform(self._terms(F.col("x")), lambda t: F.struct(F.lit(False).alias("goal"), t.alias("t")))
            self._asks = F.explode(F.concat(with_goal, alone)).alias("_g")
        found = self._looked_up(nodes.select("*", self._asks).select(*nodes.columns, F.col("_g.goal").alias("_goal"), "_g.t.*"))
        pick = lambda c: F.coalesce(F.sum(F.when(c, F.col("n") * F.col("sign"))), F.lit(0)).cast(self._kind())
        return found.groupBy(*nodes.columns).agg(pick(F.col("_goal")).alias("supp"), pick(~F.col("_goal")).alias("xsupp"))

    def pairs(self, mask: int) -> DataFrame:
        """One row (n): pairs that satisfy the predicates of ``mask``."""
        self.roles()
        one = self.rel.sparkSession.createDataFrame([(mask,)], "mask bigint")
        return self.count_masks(one, "mask", "n").select("n")

    def node(self, rhs: int, mask: int) -> tuple[int, int]:
        """(supp, xsupp)."""
        return tuple(int(self.pairs(m).first()["n"]) for m in (mask | 1 << rhs, mask))

    def index_bytes(self) -> int:
        """Stored bytes of the index: classes by role and known atoms."""
        from rulestep.operators.storage import bytes_of

        spark = self.rel.sparkSession
        files = set(self.roles().inputFiles()) | set(self.atoms.inputFiles() if self.atoms is not None else ())
        return sum(bytes_of(spark, f) for f in files)


def _subsets(bits: list[int], most: int) -> list[int]:
    """Masks of all subsets of ``bits``; none if there are more than ``most``."""
    if 1 << len(bits) > most:
        return []
    return [sum(1 << b for b in pick) for n in range(len(bits) + 1) for pick in combinations(bits, n)]


def unary_counts(rel: DataFrame, conditions: dict[str, object], targets: dict[str, object]) -> DataFrame:
    """One row (supp, xsupp) of a rule over a single tuple: conditions imply targets."""
    holds = lambda d: reduce(lambda c, kv: c & F.coalesce(F.expr(kv) if isinstance(kv, str) else kv, F.lit(False)), d, F.lit(True))
    x, y = holds(list(conditions)), holds(list(targets))
    return rel.agg(F.count_if(x & y).alias("supp"), F.count_if(x).alias("xsupp"))
