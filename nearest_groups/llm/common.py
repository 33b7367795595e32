"""Helpers shared by the corpus operators: table access, shared-folder tables, Arrow maps."""

from __future__ import annotations

import atexit
import re
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, read through Spark so that any store that Spark reads will do."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_of(column: str = "text") -> Column:
    """The whole text; null counts as empty."""
    return F.coalesce(F.col(column).cast("string"), F.lit(""))


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir. Only a local session, as in tests, gets one of its own where it is unset."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = _own.setdefault(spark.sparkContext.applicationId, "") or "file://" + tempfile.mkdtemp(prefix="ng-shared-")
        _own[spark.sparkContext.applicationId] = found
    return found.rstrip("/")


_own: dict[str, str] = {}
_written: dict[str, SparkSession] = {}


def _delete(path: str) -> None:
    spark = _written.pop(path, None)
    if spark is None:
        return
    try:
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    except Exception:  # noqa: BLE001  the session may be gone by now
        pass


@atexit.register
def _delete_all() -> None:
    for path in list(_written):
        _delete(path)


@contextmanager
def shuffles_dropped(spark: SparkSession) -> Iterator[None]:
    """Shuffle files go as soon as the query that made them ends; else they stay until the driver happens to collect its garbage.

    Only for queries that are run once: a result that is asked for again would look for its files in vain.
    """
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(name)
        else:
            spark.conf.set(name, before)


def written(df: DataFrame, **options: str) -> DataFrame:
    """Cut the lineage: write a Parquet table to the shared folder and read it again.

    Lost executors cost nothing then: the files stay readable from everywhere. They go when all that was read from them
    is written itself (forget), or when the driver ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/ng-{uuid.uuid4().hex}"
    schema = df.schema
    with shuffles_dropped(spark):
        df.write.options(**options).parquet(path)
    _written[path] = spark
    out = spark.read.schema(schema).parquet(path)
    out.written_path = path
    return out


def forget(*tables: DataFrame) -> None:
    """Delete written tables; nothing that is still to run may read them."""
    for t in tables:
        _delete(t.written_path)


def bounded_sample(df: DataFrame, most: int, total: int) -> DataFrame:
    """At most `most` rows of a table of `total` rows, by chance but the same each time: those of least hash.

    A hash range of about twice as many rows is cut out first, so that tasks hand on a few rows each.
    """
    share = min(1.0, (2 * most + 1000) / max(1, total))
    key = F.xxhash64(*df.columns)
    part = df if share == 1.0 else df.where(F.pmod(key, F.lit(1 << 30)) < int(share * (1 << 30)))
    return part.orderBy(F.pmod(key, F.lit(1 << 30)), key).limit(most)


#: Rows of whole texts that one Arrow batch brings to Python, and that one step works on.
BATCH_ROWS, STEP_ROWS = 1000, 250


def small_batches(spark: SparkSession) -> None:
    """Texts are long: lower the session's rows per Arrow batch, so that a batch is some MB."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= BATCH_ROWS:
        spark.conf.set(name, str(BATCH_ROWS))


def arrow_map(df: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], pa.RecordBatch]], schema: str) -> DataFrame:
    """mapInArrow with a function made once for each task; a few rows are held at a time."""
    small_batches(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = make()
        for batch in batches:
            for at in range(0, batch.num_rows, STEP_ROWS):
                yield step(batch.slice(at, STEP_ROWS))

    return df.mapInArrow(run, schema)
