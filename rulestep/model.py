"""Predicates, predicate spaces, thresholds and mining state."""

from __future__ import annotations

import math
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PPM = 1_000_000
_COMPARE = {
    "=": lambda a, b: a == b, "<>": lambda a, b: a != b, "<": lambda a, b: a < b,
    "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b,
}
NEGATED = {"=": "<>", "<>": "=", "<": ">=", ">=": "<", "<=": ">", ">": "<="}
MIRRORED = {"=": "=", "<>": "<>", "<": ">", ">": "<", "<=": ">=", ">=": "<="}


@dataclass(frozen=True)
class Predicate:
    """``var.attr op var2.attr2`` or ``var.attr op const``; a null operand does not satisfy it."""

    var: str
    attr: str
    op: str
    var2: str | None = None
    attr2: str | None = None
    const: object = None

    @property
    def is_const(self) -> bool:
        return self.var2 is None

    def compare(self, columns: dict[str, object]) -> Column:
        """The bare comparison, null for a null operand: what filters and joins take, whose planner sees no key behind ``column``."""
        left = columns[self.var](self.attr)
        right = F.lit(self.const) if self.is_const else columns[self.var2](self.attr2)
        return _COMPARE[self.op](left, right)

    def column(self, columns: dict[str, object]) -> Column:
        """Boolean column; ``columns`` maps a variable to a function from attribute to column."""
        return F.coalesce(self.compare(columns), F.lit(False))

    def text(self) -> str:
        right = (repr(self.const) if isinstance(self.const, str) else str(self.const)) if self.is_const else f"{self.var2}.{self.attr2}"
        return f"{self.var}.{self.attr}{self.op}{right}"

    def mirror(self) -> Predicate:
        """The predicate with the two tuple variables exchanged, in its usual spelling."""
        swap = {"t": "s", "s": "t"}
        if self.is_const:
            return replace(self, var=swap[self.var])
        if self.attr == self.attr2 or self.var2 == self.var:
            return self if self.op in ("=", "<>") else replace(self, op=MIRRORED[self.op])
        return replace(self, attr=self.attr2, attr2=self.attr, op=MIRRORED[self.op])

    def negate(self) -> Predicate:
        return replace(self, op=NEGATED[self.op])


@dataclass(frozen=True)
class PredicateSpace:
    """Predicates by number (bit i of a mask is predicate i) and, for each target, its pool."""

    predicates: tuple[Predicate, ...]
    pools: dict[int, tuple[int, ...]]

    def __post_init__(self):
        if len(self.predicates) > 62:
            raise ValueError("a mask holds 62 predicates; split the pool by target")

    @property
    def attributes(self) -> list[str]:
        out: dict[str, None] = {}
        for p in self.predicates:
            out[p.attr] = None
            if p.attr2:
                out[p.attr2] = None
        return list(out)

    @property
    def targets(self) -> list[int]:
        return list(self.pools)

    def pool_mask(self, target: int) -> int:
        return sum(1 << p for p in self.pools[target])

    def restrict(self, kind: str) -> PredicateSpace:
        """Special classes: ``fd`` keeps equalities between variables, ``cfd`` also constants, ``dc`` all."""
        keep = {
            "fd": lambda p: not p.is_const and p.op == "=",
            "cfd": lambda p: p.op == "=",
            "dc": lambda p: True,
        }[kind]
        ok = {i for i, p in enumerate(self.predicates) if keep(p)}
        return PredicateSpace(self.predicates, {t: tuple(p for p in pool if p in ok) for t, pool in self.pools.items() if t in ok})

    def only(self, *targets: int) -> PredicateSpace:
        return PredicateSpace(self.predicates, {t: self.pools[t] for t in targets})

    def text(self, mask: int) -> str:
        return " & ".join(p.text() for i, p in enumerate(self.predicates) if mask >> i & 1)


@dataclass(frozen=True)
class Thresholds:
    """Support as a number of pairs (at least 1) and confidence in parts per million."""

    sigma: int
    delta_ppm: int

    def __post_init__(self):
        if self.sigma < 1 or not 0 <= self.delta_ppm <= PPM:
            raise ValueError(f"support must be at least 1 and confidence between 0 and {PPM}: {self}")

    @staticmethod
    def of(fraction: float, delta: float, rows_t: int, rows_s: int) -> Thresholds:
        """Support as a share of all tuple pairs."""
        return Thresholds(max(1, math.ceil(round(fraction * rows_t * rows_s, 6))), round(delta * PPM))

    def moved(self, *, factor: float = 1.0, add: int = 0, delta_add_ppm: int = 0) -> Thresholds:
        return Thresholds(max(1, math.ceil(round(self.sigma * factor, 6)) + add), min(PPM, max(0, self.delta_ppm + delta_add_ppm)))


def frequent(thr: Thresholds) -> Column:
    return F.col("supp") >= F.lit(thr.sigma)


def conf_ppm() -> Column:
    """Confidence in whole parts per million, -1 if no pair satisfies the precondition: ``conf >= delta`` holds
    exactly when supp / xsupp >= delta.  Counts are widened first, a support of 10^13 pairs is no rare thing."""
    return F.when(F.col("xsupp") > 0, F.expr(f"cast(supp as decimal(38, 0)) * {PPM}L div xsupp")).otherwise(F.lit(-1)).cast("int")


def confident(thr: Thresholds) -> Column:
    """supp / xsupp >= delta; an empty precondition is never confident."""
    return conf_ppm() >= F.lit(thr.delta_ppm)


@dataclass
class MinerState:
    """What a run leaves behind.

    ``nodes`` holds every evaluated node (rhs, x, level, supp, xsupp, conf, m),
    where m is the highest confidence among its proper subsets; the rules, the
    frontier of infrequent nodes and the expanded nodes at any thresholds are
    filters of it, so no sequence of steps can lose any.
    """

    space: PredicateSpace
    thresholds: Thresholds
    nodes: DataFrame
    rules: DataFrame
    counter: object
    log: dict = field(default_factory=dict)
