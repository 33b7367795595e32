"""Spark settings that the engine is written for; sessions given from outside work as they are."""

from __future__ import annotations

import atexit
import re
import tempfile
import threading
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


def session(master: str = "local[8]", partitions: int = 8, **conf: str) -> SparkSession:
    builder = SparkSession.builder.master(master).appName("nearest-groups").config("spark.sql.shuffle.partitions", str(partitions))
    fixed = {"spark.sql.session.timeZone": "UTC", "spark.sql.adaptive.enabled": "true", "spark.sql.adaptive.skewJoin.enabled": "true", "spark.ui.enabled": "false"}
    for key, value in (fixed | conf).items():
        builder = builder.config(key, value)
    return builder.getOrCreate()


_own: dict[str, str] = {}


def shared_folder(spark: SparkSession) -> str:
    """The folder that the cluster shares, spark.checkpoint.dir; only a local session gets a temporary one where it is unset, as in tests."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = _own.setdefault(spark.sparkContext.applicationId, "") or "file://" + tempfile.mkdtemp(prefix="ng-shared-")
        _own[spark.sparkContext.applicationId] = found
    return found.rstrip("/")


def _delete(spark: SparkSession, path: str) -> None:
    try:
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    except Exception:  # noqa: BLE001  the session may be gone by now
        pass


_made = threading.local()


@contextmanager
def released() -> Iterator[Callable[[DataFrame], DataFrame]]:
    """Tables kept inside go at the end, so what is read from them must be written by then; those given to the function stay."""
    before, own = getattr(_made, "tables", None), []
    _made.tables = own

    def spared(table: DataFrame) -> DataFrame:
        own[:] = [(spark, path) for spark, path in own if path != table.kept_path]
        return table

    try:
        yield spared
    finally:
        _made.tables = before
        for spark, path in own:
            _delete(spark, path)


def dropped(*tables: DataFrame) -> None:
    """Delete kept tables at once; nothing that is still to run may read them."""
    for t in tables:
        _delete(t.sparkSession, t.kept_path)


def kept_table(df: DataFrame) -> DataFrame:
    """df written to the shared folder and read again: short lineage, safe from lost executors. Gone when the driver ends, or before (released, dropped)."""
    spark = df.sparkSession
    path, schema = f"{shared_folder(spark)}/ng-{uuid.uuid4().hex}", df.schema
    df.write.parquet(path)
    atexit.register(_delete, spark, path)
    if getattr(_made, "tables", None) is not None:
        _made.tables.append((spark, path))
    out = spark.read.schema(schema).parquet(path)
    out.kept_path = path
    return out
