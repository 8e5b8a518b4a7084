"""SQL surface: state tables as views, lattice functions as table functions, user predicates."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from rulestep.model import MinerState
from rulestep.operators import metrics

_MASK = T.StructType([T.StructField("x", T.LongType())])


@udtf(returnType=_MASK)
class ExpandNode:
    """Immediate supersets of mask ``x`` inside the mask ``pool``."""

    def eval(self, x: int, pool: int):
        b = 0
        while pool >> b:
            if pool >> b & 1 and not x >> b & 1:
                yield (x | 1 << b,)
            b += 1


@udtf(returnType=_MASK)
class Neighbours:
    """Nodes that an anchor with mask ``x`` and radius ``k`` may stand for, distinct."""

    def eval(self, x: int, k: int, pool: int):
        if x == 0:
            yield (0,)
            return
        bits = [b for b in range(x.bit_length() - 1, -1, -1) if x >> b & 1]
        out = set()
        for b in bits[:k]:
            p = x ^ (1 << b)
            out |= {p | 1 << q for q in range(pool.bit_length()) if pool >> q & 1 and not p >> q & 1}
        for y in sorted(out):
            yield (y,)


@pandas_udf(T.BooleanType())
def contains_passage(text: pd.Series, passage: pd.Series) -> pd.Series:
    """Vectorised twin of the column form, for predicates that only exist in Python."""
    return pd.Series([t is not None and p is not None and p in t for t, p in zip(text, passage)])


def contains_column(text: Column, passage: Column) -> Column:
    return F.coalesce(F.contains(text, passage), F.lit(False))


def register(spark: SparkSession, state: MinerState | None = None, anchors: DataFrame | None = None) -> None:
    """Registers the table functions, and the views ``rules``, ``frontier``, ``evidence`` and ``anchors`` of a state."""
    spark.udtf.register("expand_node", ExpandNode)
    spark.udtf.register("neighbours", Neighbours)
    spark.udf.register("contains_passage", contains_passage)
    if state is not None:
        state.rules.createOrReplaceTempView("rules")
        metrics.frontier(state).createOrReplaceTempView("frontier")
        if hasattr(state.counter, "table"):
            state.counter.table.createOrReplaceTempView("evidence")
    if anchors is not None:
        anchors.createOrReplaceTempView("anchors")
