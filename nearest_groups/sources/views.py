"""Point views over the given tables: source STRING, object_id LONG, x DOUBLE, y DOUBLE.

Literals are Python floats (DOUBLE), so that other engines compute the same bits. Sources are predicates on one
column, which partition pruning understands, not tables of their own.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

POINTS = "source string, object_id bigint, x double, y double"


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def hashed(key: Column, which: int) -> Column:
    """Eight hex digits of the key's MD5 as a number in [0, 1): the first eight, or the second."""
    return F.conv(F.substring(F.md5(key.cast("string")), 1 + 8 * which, 8), 16, 10).cast("bigint") / F.lit(4294967296.0)


def _points(df: DataFrame, source: Column, key: Column, x: Column, y: Column) -> DataFrame:
    return df.select(source.cast("string").alias("source"), key.cast("bigint").alias("object_id"), x.cast("double").alias("x"), y.cast("double").alias("y"))


def _days(column: str) -> Column:
    return F.datediff(F.col(column), F.lit("1995-01-01"))


def order_points(spark: SparkSession, sf_dir: str, source: str = "o_orderpriority") -> DataFrame:
    return _points(read(spark, sf_dir, "orders"), F.col(source), F.col("o_orderkey"), _days("o_orderdate") / F.lit(2405.0), F.col("o_totalprice") / F.lit(500000.0))


def event_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    micros = F.timestamp_diff("MICROSECOND", F.expr("TIMESTAMP_NTZ'2024-01-01 00:00:00'"), F.col("ts"))
    return _points(read(spark, sf_dir, "events"), F.col("event_type"), F.col("event_id"), micros / F.lit(2592000000000.0), F.col("value") / F.lit(600.0))


def line_points(spark: SparkSession, sf_dir: str, buckets: int = 100) -> DataFrame:
    """Line items by composite id, one row an id; buckets: percent of the ids kept, by MD5, for smaller sources."""
    key = ((F.col("l_orderkey") * 8 + F.col("l_linenumber")) * 20000 + F.col("l_partkey")) * 1000 + F.col("l_suppkey")
    rows = _points(read(spark, sf_dir, "lineitem"), F.concat("l_returnflag", F.lit("-"), "l_linestatus"), key, _days("l_shipdate") / F.lit(2500.0), F.col("l_extendedprice") / F.lit(105000.0))
    rows = rows.groupBy("source", "object_id").agg(F.min("x").alias("x"), F.min("y").alias("y"))
    return rows if buckets >= 100 else rows.where(bucket(F.col("object_id")) < buckets)


def bucket(key: Column) -> Column:
    """0..99 by the key's MD5."""
    return F.conv(F.substring(F.md5(key.cast("string")), 1, 8), 16, 10).cast("bigint") % 100


def part_points(spark: SparkSession, sf_dir: str, source: str = "p_brand") -> DataFrame:
    return _points(read(spark, sf_dir, "part"), F.col(source), F.col("p_partkey"), F.col("p_size") / F.lit(51.0), (F.col("p_retailprice") - F.lit(900.0)) / F.lit(100.0))


def _hashed_view(df: DataFrame, source: Column, key: str) -> DataFrame:
    return _points(df, source, F.col(key), hashed(F.col(key), 0), hashed(F.col(key), 1))


def customer_points(spark: SparkSession, sf_dir: str, source: str = "c_mktsegment") -> DataFrame:
    return _hashed_view(read(spark, sf_dir, "customer"), F.col(source), "c_custkey")


def supplier_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """query_id, x, y."""
    return _hashed_view(read(spark, sf_dir, "supplier"), F.lit("supplier"), "s_suppkey").select(F.col("object_id").alias("query_id"), "x", "y")


def venue_points(spark: SparkSession, sf_dir: str, source: str = "source") -> DataFrame:
    return _hashed_view(read(spark, sf_dir, "documents"), F.col(source), "doc_id")


def page_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages by the host's last two labels."""
    host = F.regexp_extract("url", r"^https?://(?:[^/]*\.)?([a-z]+\.(?:com|org|net))", 1)
    return _hashed_view(read(spark, sf_dir, "pages"), host, "page_id")


def vector_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """source, object_id, coords: all entries of the embeddings."""
    return read(spark, sf_dir, "embeddings").select(F.col("label").cast("string").alias("source"), F.col("vec_id").cast("bigint").alias("object_id"), F.col("embedding").alias("coords"))


def postings(documents: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """doc_id, word, x, y: one row for each distinct lower-case word of at least four letters."""
    words = F.array_distinct(F.filter(F.split(F.lower("text"), "[^a-z]+"), lambda w: F.length(w) >= 4))
    rows = documents.select(F.col(id_col).cast("bigint").alias("doc_id"), F.explode(words).alias("word"))
    return rows.select("doc_id", "word", hashed(F.col("doc_id"), 0).alias("x"), hashed(F.col("doc_id"), 1).alias("y"))


def frequent(posted: DataFrame, min_df: int) -> DataFrame:
    """word, df of the words in at least min_df documents."""
    return posted.groupBy("word").agg(F.count("*").alias("df")).where(F.col("df") >= min_df)


def keyword_points(posted: DataFrame, words: list[str]) -> DataFrame:
    """Postings of the words as points: the word is the source."""
    return _points(posted.where(F.col("word").isin(words)), F.col("word"), F.col("doc_id"), F.col("x"), F.col("y"))


def md5_queries(spark: SparkSession, n: int) -> DataFrame:
    """n query points from the MD5 of 'q0', 'q1', ..."""
    key = F.concat(F.lit("q"), F.col("id").cast("string"))
    return spark.range(n).select(F.col("id").alias("query_id"), hashed(key, 0).alias("x"), hashed(key, 1).alias("y"))


def normalised(df: DataFrame, x: str, y: str) -> DataFrame:
    """Columns x and y scaled into [0, 1) by their least and greatest values, which are one row."""
    ends = df.agg(F.min(x).alias("_ax"), F.max(x).alias("_bx"), F.min(y).alias("_ay"), F.max(y).alias("_by"))
    scale = lambda v, a, b: (F.col(v) - F.col(a)) / F.greatest(F.col(b) - F.col(a), F.lit(1e-300)) * (1 - 2.0**-40)
    return df.crossJoin(F.broadcast(ends)).withColumns({x: scale(x, "_ax", "_bx"), y: scale(y, "_ay", "_by")}).drop("_ax", "_bx", "_ay", "_by")


def valid(points: DataFrame) -> DataFrame:
    """Without rows that can be in no group: null or NaN coordinates, null source or id."""
    return points.where("source is not null and object_id is not null and x is not null and y is not null and not isnan(x) and not isnan(y)")


def validate_points(points: DataFrame) -> DataFrame:
    """rule, violations."""
    missing = {c: t for c, t in (("source", "string"), ("object_id", "bigint"), ("x", "double"), ("y", "double")) if dict(points.dtypes).get(c) != t}
    if missing:
        raise TypeError(f"points need columns {missing}")
    rules = {"null source or id": "source is null or object_id is null", "null coordinate": "x is null or y is null", "not a number": "isnan(x) or isnan(y)"}
    one = points.agg(*[F.count_if(F.coalesce(F.expr(r), F.lit(False))).alias(n) for n, r in rules.items()])
    return one.select(F.inline(F.array(*[F.struct(F.lit(n).alias("rule"), F.col(f"`{n}`").alias("violations")) for n in rules])))
