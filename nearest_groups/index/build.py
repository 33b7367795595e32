"""Packed trees as tables. Ranks inside a source come in two passes, never from a window over a whole source."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nearest_groups.functions import curves
from nearest_groups.session import kept_table
from nearest_groups.sources.views import valid


def ranked(df: DataFrame, keys: list[str], order: list[str], name: str) -> DataFrame:
    """df with column `name`: 0-based rank of each row among the rows of its keys.

    Rows are range-partitioned and ranked in their partition; the counts of earlier partitions, one number for
    each partition and key found in it, are added by a join.
    """
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = kept_table(df.repartitionByRange(n, *keys, *order).withColumn("_part", F.spark_partition_id()))
    counts = dealt.groupBy("_part", *keys).agg(F.count("*").alias("_n"))
    before = Window.partitionBy(*keys).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("_part", *keys, F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_offset"))
    local = F.row_number().over(Window.partitionBy("_part", *keys).orderBy(*order)) - 1
    return dealt.withColumn("_local", local).join(offsets, ["_part", *keys]).withColumn(name, (F.col("_local") + F.col("_offset")).cast("bigint")).drop("_part", "_local", "_offset")


def pack_curve(points: DataFrame, leaf_cap: int = 10, order: int = 16, curve: str = "hilbert") -> DataFrame:
    """points with curve_key and leaf_id: runs of leaf_cap points along the curve. Equal keys go by id."""
    key = (curves.hilbert if curve == "hilbert" else curves.zorder)(F.col("x"), F.col("y"), order)
    rows = ranked(valid(points).withColumn("curve_key", key), ["source"], ["curve_key", "object_id"], "rank")
    return rows.withColumn("leaf_id", F.floor(F.col("rank") / leaf_cap).cast("bigint")).drop("rank")


def pack_tiles(points: DataFrame, leaf_cap: int = 15, order: int = 16) -> DataFrame:
    """points with curve_key and leaf_id: strips by x, each cut into tiles by y."""
    rows = valid(points)
    sizes = rows.groupBy("source").agg(F.count("*").alias("_size"))
    strips = F.ceil(F.sqrt(F.ceil(F.col("_size") / float(leaf_cap))))
    rows = ranked(rows, ["source"], ["x", "y", "object_id"], "_rank").join(sizes, "source")
    per_strip = F.ceil(F.ceil(F.col("_size") / float(leaf_cap)) / strips) * leaf_cap
    rows = rows.withColumn("_per", per_strip).withColumn("_strip", F.floor(F.col("_rank") / F.col("_per")).cast("bigint"))
    rows = ranked(rows.drop("_rank"), ["source", "_strip"], ["y", "x", "object_id"], "_place")
    leaf = F.floor((F.col("_strip") * F.col("_per") + F.col("_place")) / leaf_cap).cast("bigint")
    return rows.withColumns({"leaf_id": leaf, "curve_key": curves.hilbert(F.col("x"), F.col("y"), order)}).drop("_size", "_per", "_strip", "_place")


BOX = ("x_lo", "y_lo", "x_hi", "y_hi")


def leaf_directory(indexed: DataFrame, order: int = 16, curve: str = "hilbert") -> DataFrame:
    """One row a leaf: box, number of objects, curve range, and the curve key of the box's centre."""
    leaves = indexed.groupBy("source", "leaf_id").agg(
        F.min("x").alias("x_lo"), F.min("y").alias("y_lo"), F.max("x").alias("x_hi"), F.max("y").alias("y_hi"),
        F.count("*").alias("n_objects"), F.min("curve_key").alias("curve_lo"), F.max("curve_key").alias("curve_hi"),
    )
    key = curves.hilbert if curve == "hilbert" else curves.zorder
    return leaves.withColumn("curve_key", key((F.col("x_lo") + F.col("x_hi")) / 2.0, (F.col("y_lo") + F.col("y_hi")) / 2.0, order))


def levels(directory: DataFrame, fanout: int = 15) -> DataFrame:
    """All nodes from the leaves (level 0) to one root a source, with parent ids."""
    level = directory.select("source", F.lit(0).alias("level"), F.col("leaf_id").alias("node_id"), *BOX, "n_objects")
    out = None
    most = directory.agg(F.max("leaf_id")).first()[0] or 0
    number = 0
    while True:
        last = most == 0
        level = level.withColumn("parent_id", F.lit(None).cast("bigint") if last else F.floor(F.col("node_id") / fanout).cast("bigint"))
        out = level if out is None else out.unionByName(level)
        if last:
            break
        most, number = most // fanout, number + 1
        level = level.groupBy("source", F.col("parent_id").alias("node_id")).agg(
            F.min("x_lo").alias("x_lo"), F.min("y_lo").alias("y_lo"), F.max("x_hi").alias("x_hi"), F.max("y_hi").alias("y_hi"), F.sum("n_objects").alias("n_objects")
        ).withColumn("level", F.lit(number))
    return out.withColumn("area", (F.col("x_hi") - F.col("x_lo")) * (F.col("y_hi") - F.col("y_lo")))


def check(indexed: DataFrame, nodes: DataFrame, leaf_cap: int, along_curve: bool = True) -> DataFrame:
    """rule, violations: counts add up, children inside parents, leaves not over full, runs disjoint along the curve."""
    leaves = nodes.where("level = 0")
    child, parent = nodes.alias("c"), nodes.alias("p")
    outside = child.join(parent, F.expr("c.source = p.source and c.level + 1 = p.level and c.parent_id = p.node_id")).where("c.x_lo < p.x_lo or c.y_lo < p.y_lo or c.x_hi > p.x_hi or c.y_hi > p.y_hi")
    total = nodes.where("parent_id is null").groupBy("source").agg(F.sum("n_objects").alias("n"))
    counted = indexed.groupBy("source").agg(F.count("*").alias("m"))
    rules = [
        ("counts add up", total.join(counted, "source", "full").where("n <> m or n is null or m is null")),
        ("one root a source", nodes.where("parent_id is null").groupBy("source").count().where("count > 1")),
        ("child inside parent", outside),
        ("leaf not over full", leaves.where(F.col("n_objects") > leaf_cap)),
    ]
    if along_curve:
        runs = indexed.groupBy("source", "leaf_id").agg(F.min("curve_key").alias("lo"), F.max("curve_key").alias("hi"))
        after = runs.select("source", (F.col("leaf_id") - 1).alias("leaf_id"), F.col("lo").alias("next_lo"))
        rules.append(("runs in curve order", runs.join(after, ["source", "leaf_id"]).where("next_lo < hi")))
    out = None
    for name, bad in rules:
        row = bad.agg(F.count("*").alias("violations")).select(F.lit(name).alias("rule"), "violations")
        out = row if out is None else out.unionByName(row)
    return out


def append(indexed: DataFrame, new_points: DataFrame, leaf_cap: int = 10, order: int = 16) -> DataFrame:
    """Index with more points: only sources that get points are cut anew; others keep their leaves."""
    touched = new_points.select("source").distinct()
    kept = indexed.join(touched, "source", "left_anti")
    again = indexed.join(touched, "source", "left_semi").select("source", "object_id", "x", "y").unionByName(new_points.select("source", "object_id", "x", "y"))
    return kept.select("source", "object_id", "x", "y", "curve_key", "leaf_id").unionByName(pack_curve(again, leaf_cap, order).select("source", "object_id", "x", "y", "curve_key", "leaf_id"))


def box_of(prefix: str = "") -> tuple[Column, Column, Column, Column]:
    return tuple(F.col(f"{prefix}{c}") for c in BOX)
