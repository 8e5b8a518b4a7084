"""Typed helpers around the methods; each is one native plan."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Bytes of a right side that a hint may broadcast: it passes through the driver, and each executor holds all of it.
MOST_BROADCAST = 16_000_000
_OPS = {"=": "__eq__", "<>": "__ne__", "<": "__lt__", "<=": "__le__", ">": "__gt__", ">=": "__ge__"}

# -- reading and writing ------------------------------------------------------


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema=None, columns: list[str] | None = None, where: str | None = None) -> DataFrame:
    """A pruned, filtered scan; filters and columns reach the reader."""
    r = spark.read.format(fmt)
    df = (r.schema(schema) if schema else r).load(path)
    df = df.where(where) if where else df
    return df.select(*columns) if columns else df


def roundtrip(df: DataFrame, path: str, fmt: str) -> DataFrame:
    df.write.mode("overwrite").format(fmt).option("header", "true").save(path)
    return df.sparkSession.read.format(fmt).option("header", "true").schema(df.schema).load(path)


# -- filters and projections --------------------------------------------------


def discretise(df: DataFrame, col: str, width: float, out: str = "band") -> DataFrame:
    return df.withColumn(out, F.floor(F.col(col) / F.lit(width)).cast("int"))


def filter_const(df: DataFrame, attr: str, op: str, const) -> DataFrame:
    return df.where(getattr(F.col(attr), _OPS[op])(F.lit(const)))


# -- joins --------------------------------------------------------------------


def equi(left: DataFrame, right: DataFrame, on, how: str = "inner", hint: str | None = None) -> DataFrame:
    """An equi-join by the hinted algorithm.

    A right side of over ``MOST_BROADCAST`` bytes (rows by their default width;
    counted) is not broadcast, whatever the hint says: both sides are then dealt
    out by key and merged, which gives the same rows and spills.
    """
    if hint == "broadcast" and right.count() * right._jdf.schema().defaultSize() > MOST_BROADCAST:
        hint = "merge"
    return left.join(right.hint(hint) if hint else right, on, how)


def semi(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "left_semi")


def anti(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "left_anti")


def theta(left: DataFrame, right: DataFrame, cond: Column, *, most_rows: int = 100_000) -> DataFrame:
    """Join on any condition; the right side is small, which is checked."""
    if right.limit(most_rows + 1).count() > most_rows:
        raise ValueError(f"the right side of a theta join may hold {most_rows} rows; use range_join or an equality")
    return left.join(F.broadcast(right), cond)


def range_join(left: DataFrame, right: DataFrame, col: str, lo: str, hi: str, bucket: int) -> DataFrame:
    """left.col between right.lo and right.hi (numbers), by buckets and an exact residual."""
    b = _free("b", left, right)
    l = left.withColumn(b, F.floor(F.col(col) / bucket))  # noqa: E741
    # an empty range matches nothing; its buckets would be counted backwards
    r = right.where(F.col(lo) <= F.col(hi)).withColumn(b, F.explode(F.sequence(F.floor(F.col(lo) / bucket), F.floor(F.col(hi) / bucket))))
    return l.join(r, b).where((F.col(col) >= F.col(lo)) & (F.col(col) <= F.col(hi))).drop(b)


def asof(left: DataFrame, right: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """left with the last ``value`` of right at or before its time, per ``by``; one sort, no pairs.

    Of several values of right at one time the largest counts; nulls do not.
    """
    own, kind, out = _free("v", left), _free("o", left), f"last_{value}"
    both = left.select("*", F.lit(None).cast(right.schema[value].dataType).alias(own), F.lit(1).alias(kind)).unionByName(right.select(by, ts, F.col(value).alias(own), F.lit(0).alias(kind)), allowMissingColumns=True)
    w = Window.partitionBy(by).orderBy(ts, kind, own).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(out, F.last(own, ignorenulls=True).over(w)).where(F.col(kind) == 1).drop(own, kind)


def _free(name: str, *frames: DataFrame) -> str:
    """A column name that none of the frames has."""
    taken = {c.lower() for f in frames for c in f.columns}
    while f"_{name}" in taken:
        name = "_" + name
    return f"_{name}"


def interval_join(left: DataFrame, right: DataFrame, by: str, ts: str, seconds: int) -> DataFrame:
    """Pairs with equal ``by`` and right's time within ``seconds`` after left's; both sides alias l and r."""
    at = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    step = lambda c: F.floor(at(c) / (seconds * 1_000_000))
    b = _free("b", left, right)
    l = left.withColumn(b, step(ts)).alias("l")  # noqa: E741
    r = right.withColumn(b, F.explode(F.array(step(ts), step(ts) - 1))).alias("r")
    d = at(f"r.{ts}") - at(f"l.{ts}")
    return l.join(r, (F.col(f"l.{by}") == F.col(f"r.{by}")) & (F.col(f"l.{b}") == F.col(f"r.{b}"))).where((d >= 0) & (d <= seconds * 1_000_000))


def pairs(df: DataFrame, block: list[str], row_id: str, mode: str = "ordered") -> DataFrame:
    """Tuple pairs (t, s) inside blocks."""
    t, s = df.alias("t"), df.alias("s")
    on = None
    for b in block:
        c = F.col(f"t.{b}") == F.col(f"s.{b}")
        on = c if on is None else on & c
    rel = {"ordered": F.col(f"t.{row_id}") != F.col(f"s.{row_id}"), "unordered": F.col(f"t.{row_id}") < F.col(f"s.{row_id}"), "all": F.lit(True)}[mode]
    return t.join(s, on & rel)


# -- aggregation --------------------------------------------------------------


def pair_count(df: DataFrame, attrs: list[str]) -> DataFrame:
    """One row (n): ordered pairs of rows that agree on ``attrs``, from group sizes alone."""
    g = df.dropna(subset=attrs).groupBy(*attrs).count()
    return g.agg(F.coalesce(F.sum(F.col("count") * (F.col("count") - 1)), F.lit(0)).cast("bigint").alias("n"))


def distinct_count(df: DataFrame, keys: list[str], col: str) -> DataFrame:
    return df.groupBy(*keys).agg(F.count_distinct(col).alias("n"))


def grouping(df: DataFrame, kind: str, attrs: list[str]) -> DataFrame:
    """cube or rollup with group sizes and the grouping number."""
    return getattr(df, kind)(*attrs).agg(F.grouping_id().cast("bigint").alias("gid"), F.count(F.lit(1)).alias("n"))


def approx_distinct(df: DataFrame, col: str, rsd: float = 0.02) -> DataFrame:
    return df.agg(F.approx_count_distinct(col, rsd).alias("n"))


def quantiles(df: DataFrame, col: str, qs: list[float], *, exact: bool = True) -> DataFrame:
    f = F.percentile if exact else F.percentile_approx
    return df.agg(*[f(col, q).alias(f"q{int(q * 100)}") for q in qs])


def mask_or_and(df: DataFrame, col: str) -> DataFrame:
    return df.agg(F.bit_or(col).alias("any"), F.bit_and(col).alias("every"), F.sum(F.bit_count(col)).cast("bigint").alias("bits"))


# -- windows and order --------------------------------------------------------


def rank(df: DataFrame, by: list[str], order: list, fn: str, out: str = "rank") -> DataFrame:
    f = {"row_number": F.row_number, "rank": F.rank, "dense_rank": F.dense_rank, "ntile": lambda: F.ntile(4)}[fn]()
    return df.withColumn(out, f.over(Window.partitionBy(*by).orderBy(*order)))


def shift(df: DataFrame, by: list[str], order: list, col: str, k: int, out: str) -> DataFrame:
    f = F.lag(col, k) if k > 0 else F.lead(col, -k)
    return df.withColumn(out, f.over(Window.partitionBy(*by).orderBy(*order)))


def running(df: DataFrame, by: list[str], order: str, col: str, frame: str = "rows", out: str = "total") -> DataFrame:
    w = Window.partitionBy(*by).orderBy(order)
    w = w.rowsBetween(Window.unboundedPreceding, 0) if frame == "rows" else w.rangeBetween(Window.unboundedPreceding, 0)
    return df.withColumn(out, F.sum(col).over(w))


def ecdf(df: DataFrame, by: list[str], col: str) -> DataFrame:
    """Distinct values with the number of rows at or below them, from counts."""
    g = df.groupBy(*by, col).count()
    w = Window.partitionBy(*by).orderBy(col).rowsBetween(Window.unboundedPreceding, 0)
    return g.select(*by, col, F.sum("count").over(w).alias("at_most"))


def topk(df: DataFrame, order: list, k: int, per: list[str] | None = None) -> DataFrame:
    if not per:
        return df.orderBy(*order).limit(k)
    n = _free("n", df)
    return df.withColumn(n, F.row_number().over(Window.partitionBy(*per).orderBy(*order))).where(F.col(n) <= k).drop(n)


# -- sets ---------------------------------------------------------------------


def set_op(a: DataFrame, b: DataFrame, kind: str) -> DataFrame:
    return {"union_all": a.unionByName, "union": lambda x: a.unionByName(x).distinct(), "intersect": a.intersect, "intersect_all": a.intersectAll, "except": a.subtract, "except_all": a.exceptAll}[kind](b)


# -- approximations and bitmaps -----------------------------------------------


def value_bitmaps(rel: DataFrame, row_id: str, attrs: list[str]) -> DataFrame:
    """Position lists: (attr, value, bucket, positions as a bitmap), for cheap intersection of values."""
    long = rel.select(F.col(row_id).cast("bigint").alias("_id"), F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).cast("string").alias("value")) for a in attrs])).alias("_v"))
    at = F.bitmap_bit_position("_id")
    return long.where("_v.value is not null").groupBy("_v.attr", "_v.value", F.bitmap_bucket_number("_id").alias("bucket")).agg(F.bitmap_construct_agg(at).alias("positions"))


def position_lists(rel: DataFrame, row_id: str, attrs: list[str]) -> DataFrame:
    """(attr, value, row): the inverted index of a relation, one shuffle away from buckets by value."""
    return rel.select(F.col(row_id).alias("row"), F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).cast("string").alias("value")) for a in attrs])).alias("_v")).where("_v.value is not null").select("_v.attr", "_v.value", "row")


def sample_rows(df: DataFrame, row_id: str, keep_of: tuple[int, int], seed: int = 42) -> DataFrame:
    """A stable sample: the same rows on every run, chosen by a hash of the key."""
    k, m = keep_of
    return df.where(F.pmod(F.xxhash64(F.col(row_id), F.lit(seed)), F.lit(m)) < k)
