"""Position lists as a data source: one partition per attribute shard, read from stored Parquet."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulestep.functions.ops import position_lists


def write_position_lists(rel: DataFrame, row_id: str, attrs: list[str], path: str) -> None:
    """Stores (attr, value, row), one folder per attribute, sorted by value so that scans for a value skip row groups."""
    lists = position_lists(rel, row_id, attrs)
    lists.repartition("attr", "value").sortWithinPartitions("attr", "value", "row").write.mode("overwrite").partitionBy("attr").parquet(path)


def rows_with(spark: SparkSession, path: str, values: dict[str, str]) -> DataFrame:
    """Rows that have all given values: the intersection of their position lists."""
    lists = spark.read.parquet(path)
    wanted = F.lit(False)
    for a, v in values.items():
        wanted = wanted | ((F.col("attr") == a) & (F.col("value") == v))
    return lists.where(wanted).groupBy("row").agg(F.count_distinct("attr").alias("n")).where(F.col("n") == len(values)).select("row")
