"""Versioned state on disk: tables first, manifest last, so a failed write leaves the version before intact."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulestep.model import MinerState, PredicateSpace, Thresholds


def save(state: MinerState, path: str, version: int, anchors: DataFrame | None = None) -> None:
    base = f"{path}/v={version}"
    state.nodes.write.mode("overwrite").parquet(f"{base}/nodes")
    state.rules.write.mode("overwrite").parquet(f"{base}/rules")
    if anchors is not None:
        # sorted by confidence, so that readers skip row groups below the new threshold
        anchors.sortWithinPartitions("max_conf").write.mode("overwrite").parquet(f"{base}/anchors")
    spark = state.nodes.sparkSession
    spark.createDataFrame([(version, state.thresholds.sigma, state.thresholds.delta_ppm)], "version int, sigma bigint, delta_ppm int").coalesce(1).write.mode("overwrite").json(f"{path}/manifest/version={version}")


def stored(spark: SparkSession, path: str) -> set[int]:
    """Versions whose manifest is written."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{path}/manifest")
    fs = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(where):
        return set()
    return {int(f.getPath().getName().split("=")[1]) for f in fs.listStatus(where) if fs.exists(spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f.getPath(), "_SUCCESS"))}


def load(spark: SparkSession, path: str, space: PredicateSpace, counter, version: int | None = None) -> MinerState:
    done = spark.read.schema("version int, sigma bigint, delta_ppm int").json(f"{path}/manifest/*")
    row = (done.where(F.col("version") == version) if version is not None else done.orderBy(F.desc("version"))).first()
    base, order = f"{path}/v={row['version']}", ["rhs", "x", "level", "supp", "xsupp", "conf", "m"]
    read = lambda n: spark.read.parquet(f"{base}/{n}").select(*order)
    return MinerState(space, Thresholds(row["sigma"], row["delta_ppm"]), read("nodes"), read("rules"), counter)
