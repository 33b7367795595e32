"""One tree over the objects of all sources, each node annotated with the keywords below it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearest_groups.functions import curves
from nearest_groups.index.build import ranked


def vocabulary(posted: DataFrame, min_df: int = 1) -> DataFrame:
    """word, df, bit: bits by falling frequency. The vocabulary is the frequent words only."""
    words = posted.groupBy("word").agg(F.count("*").alias("df")).where(F.col("df") >= min_df)
    placed = ranked(words.withColumns({"all": F.lit("*"), "rare": -F.col("df")}), ["all"], ["rare", "word"], "bit")
    return placed.select("word", "df", F.col("bit").cast("int").alias("bit"))


def pack(posted: DataFrame, vocab: DataFrame, node_cap: int = 100, order: int = 16, annotate: str = "bitmap") -> DataFrame:
    """Leaves: node_id, box, n_objects and keyword_bits ARRAY<LONG> (64 words each), or terms ARRAY<STRING>."""
    known = posted.join(vocab.select("word", "bit"), "word")
    objects = known.groupBy("doc_id", "x", "y").agg(F.collect_list(F.struct("word", "bit")).alias("words"))  # a document's words
    objects = objects.withColumns({"curve_key": curves.hilbert(F.col("x"), F.col("y"), order), "all": F.lit("*")})
    placed = ranked(objects, ["all"], ["curve_key", "doc_id"], "rank").withColumn("node_id", F.floor(F.col("rank") / node_cap).cast("bigint"))
    boxes = placed.groupBy("node_id").agg(F.min("x").alias("x_lo"), F.min("y").alias("y_lo"), F.max("x").alias("x_hi"), F.max("y").alias("y_hi"), F.count("*").alias("n_objects"))
    words = placed.select("node_id", F.explode("words").alias("w"))
    if annotate == "terms":
        return boxes.join(words.groupBy("node_id").agg(F.array_sort(F.collect_set("w.word")).alias("terms")), "node_id")
    bits = words.groupBy("node_id", F.floor(F.col("w.bit") / 64).cast("int").alias("slot")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("bigint"), (F.col("w.bit") % 64).cast("int"))).alias("bits"))
    slots = bits.groupBy("node_id").agg(F.map_from_entries(F.collect_list(F.struct("slot", "bits"))).alias("m"))
    top = vocab.agg(F.floor(F.max("bit") / 64).cast("int")).first()[0] or 0
    array = F.transform(F.sequence(F.lit(0), F.lit(top)), lambda i: F.coalesce(F.element_at("m", i), F.lit(0).cast("bigint")))
    return boxes.join(slots.select("node_id", array.alias("keyword_bits")), "node_id")
