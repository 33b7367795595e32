"""Points from files, and a Python data source over saved indexes that prunes by source and by curve range."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThanOrEqual, In, InputPartition, LessThanOrEqual

from nearest_groups.sources.views import valid


def read_points(spark: SparkSession, path: str, kind: str = "parquet", source: str = "source", key: str = "object_id", x: str = "x", y: str = "y", **options: str) -> DataFrame:
    """Points from Parquet, CSV or JSON with columns of any names (lon/lat, for instance)."""
    df = spark.read.format(kind).options(**({"header": "true", "inferSchema": "true"} if kind == "csv" else {}) | options).load(path)
    return valid(df.select(F.col(source).cast("string").alias("source"), F.col(key).cast("bigint").alias("object_id"), F.col(x).cast("double").alias("x"), F.col(y).cast("double").alias("y")))


class IndexSource(DataSource):
    """spark.read.format('nearest_groups_index').load(path): rows of an index saved by index.store.save.

    Filters on source and curve_key reach the Parquet scan of each folder. The path must be one that pyarrow
    reads; clusters whose store only Spark reads use index.store.load instead.
    """

    @classmethod
    def name(cls) -> str:
        return "nearest_groups_index"

    def schema(self) -> str:
        return "source string, object_id bigint, x double, y double, curve_key bigint, leaf_id bigint"

    def reader(self, schema) -> IndexReader:
        return IndexReader(self.options["path"])


class IndexReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path
        self.sources: set[str] | None = None
        self.low: int | None = None
        self.high: int | None = None

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("source",):
                self.sources = {f.value}
            elif isinstance(f, In) and f.attribute == ("source",):
                self.sources = set(f.value)
            elif isinstance(f, GreaterThanOrEqual) and f.attribute == ("curve_key",):
                self.low = f.value
            elif isinstance(f, LessThanOrEqual) and f.attribute == ("curve_key",):
                self.high = f.value
            else:
                yield f

    def partitions(self):
        import pyarrow.dataset as ds

        files = ds.dataset(self.path, partitioning="hive").files
        wanted = None if self.sources is None else {f"source={s}" for s in self.sources}
        return [InputPartition(f) for f in files if wanted is None or any(f"/{w}/" in f for w in wanted)] or [InputPartition(None)]

    def read(self, partition):
        import re
        from urllib.parse import unquote

        import pyarrow.dataset as ds
        import pyarrow as pa

        if partition.value is None:
            return
        source = unquote(re.search(r"/source=([^/]*)/", partition.value)[1])
        keep = None
        if self.low is not None:
            keep = ds.field("curve_key") >= self.low
        if self.high is not None:
            upper = ds.field("curve_key") <= self.high
            keep = upper if keep is None else keep & upper
        for batch in ds.dataset(partition.value).to_batches(columns=["object_id", "x", "y", "curve_key", "leaf_id"], filter=keep):
            yield pa.RecordBatch.from_arrays([pa.array([source] * batch.num_rows, pa.string()), *batch.columns], ["source", *batch.schema.names])
