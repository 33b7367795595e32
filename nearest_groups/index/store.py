"""Indexes on disk: Parquet by source, sorted along the curve, so that row groups have tight boxes; the leaf directory beside it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearest_groups.index.build import BOX, leaf_directory, pack_curve

POINTS = "object_id bigint, x double, y double, curve_key bigint, leaf_id bigint, source string"
LEAVES = "leaf_id bigint, x_lo double, y_lo double, x_hi double, y_hi double, n_objects bigint, curve_lo bigint, curve_hi bigint, curve_key bigint, source string"


def save(indexed: DataFrame, path: str, buckets: int | None = None) -> None:
    """buckets: for very many sources, folders by hash of the source instead of one each."""
    if buckets:
        spread = indexed.withColumn("bucket", F.pmod(F.xxhash64("source"), F.lit(buckets)).cast("int"))
        spread.repartition("bucket").sortWithinPartitions("source", "curve_key").write.mode("overwrite").partitionBy("bucket").parquet(path)
    else:
        indexed.repartitionByRange("source", "curve_key").sortWithinPartitions("source", "curve_key").write.mode("overwrite").partitionBy("source").parquet(path)


def load(spark: SparkSession, path: str, sources: list[str] | None = None) -> DataFrame:
    df = spark.read.schema(POINTS).parquet(path)
    return df if sources is None else df.where(df.source.isin(sources))


def build(points: DataFrame, path: str, leaf_cap: int = 10, order: int = 16, curve: str = "hilbert") -> None:
    """Pack points along the curve, save them under path/points and their leaf directory under path/leaves, both by source."""
    save(pack_curve(points, leaf_cap, order, curve).select("source", "object_id", "x", "y", "curve_key", "leaf_id"), f"{path}/points")
    leaves = leaf_directory(load(points.sparkSession, f"{path}/points"), order, curve)
    leaves = leaves.select("source", "leaf_id", *BOX, "n_objects", "curve_lo", "curve_hi", "curve_key")
    leaves.repartitionByRange("source", "leaf_id").sortWithinPartitions("source", "leaf_id").write.mode("overwrite").partitionBy("source").parquet(f"{path}/leaves")


def load_leaves(spark: SparkSession, path: str, sources: list[str] | None = None) -> DataFrame:
    df = spark.read.schema(LEAVES).parquet(f"{path}/leaves")
    return df if sources is None else df.where(df.source.isin(sources))


def build_cost(spark: SparkSession, path: str, sources: list[str] | None = None) -> DataFrame:
    """source, objects, leaves, files, bytes of a stored index: what building has cost in space."""
    hadoop = spark.sparkContext._jsc.hadoopConfiguration()
    rows = []
    for kind in ("points", "leaves"):
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{path}/{kind}")
        for folder in where.getFileSystem(hadoop).listStatus(where):  # one folder a source
            if folder.isDirectory():
                size = where.getFileSystem(hadoop).getContentSummary(folder.getPath())
                rows.append((folder.getPath().getName().removeprefix("source="), kind, int(size.getFileCount()), int(size.getLength())))
    sizes = spark.createDataFrame(rows, "folder string, kind string, files bigint, bytes bigint").groupBy("folder").agg(F.sum("files").alias("files"), F.sum("bytes").alias("bytes"))
    counted = load_leaves(spark, path, sources).groupBy("source").agg(F.sum("n_objects").alias("objects"), F.count("*").alias("leaves"))
    return counted.join(sizes, F.col("source") == F.col("folder"), "left").drop("folder")
