"""Cost model as Columns, counters beside it, and accuracy against the exhaustive answer."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def window_leaves(n: Column, side: Column, c_avg: Column, sigma: Column) -> Column:
    """Leaves of side sigma that a square window of the given side meets, of n / c_avg leaves over the unit square."""
    return n / c_avg * (side + sigma) * (side + sigma)


def io_leaf_cost(n: Column, m: Column, c_avg: Column, sigma: Column, delta: Column, form: str = "printed") -> Column:
    """Leaves read for m sources. 'printed' takes the cutoff as the window's side, 'window' twice the cutoff."""
    return m * window_leaves(n, delta if form == "printed" else delta * 2.0, c_avg, sigma)


def candidate_cost(n: Column, m: Column, delta: Column) -> Column:
    """Groups evaluated: the product of the points in a disc of the cutoff."""
    return F.pow(F.lit(math.pi) * delta * delta * (n - 1.0), m)


def nn_distance(n: Column) -> Column:
    return 1.0 / (math.sqrt(math.pi) * F.sqrt(n - 1.0))


def cutoff_range(n: Column, form: str = "printed") -> tuple[Column, Column]:
    """From the nearest neighbour's distance to twice it; 'triangle': to three times it, which the inequality gives."""
    nn = nn_distance(n)
    return nn, nn * (2.0 if form == "printed" else 3.0)


def sweep(grid: DataFrame) -> DataFrame:
    """grid: n, m, c_avg (numbers) -> the model at both ends of the cutoff range, a row for each end."""
    n, m, c = (F.col(x).cast("double") for x in ("n", "m", "c_avg"))
    sigma = F.sqrt(c / n)
    low, high = cutoff_range(n)
    rows = grid.withColumn("sigma", sigma).withColumn("e", F.explode(F.array(F.struct(F.lit("low").alias("at"), low.alias("delta")), F.struct(F.lit("high").alias("at"), high.alias("delta"))))).select("n", "m", "c_avg", "sigma", "e.at", "e.delta")
    return rows.withColumns({"io_printed": io_leaf_cost(n, m, c, F.col("sigma"), F.col("delta")), "io_window": io_leaf_cost(n, m, c, F.col("sigma"), F.col("delta"), "window"), "cpu": candidate_cost(n, m, F.col("delta"))})


def profile(directory: DataFrame) -> DataFrame:
    """source, n, leaves, sigma (mean leaf side), c_avg (mean leaf count), measured from a leaf directory."""
    side = (F.col("x_hi") - F.col("x_lo") + F.col("y_hi") - F.col("y_lo")) / 2.0
    return directory.groupBy("source").agg(F.sum("n_objects").alias("n"), F.count("*").alias("leaves"), F.avg(side).alias("sigma"), F.avg("n_objects").alias("c_avg"))


def replication(cells: DataFrame, sizes: DataFrame) -> DataFrame:
    """Points sent to query cells, estimated: cells (cell_id, x_lo, y_lo, x_hi, y_hi, n_queries, cutoff), sizes (pos, n)."""
    both = cells.crossJoin(F.broadcast(sizes))  # a row a source
    window = (F.col("x_hi") - F.col("x_lo") + 2 * F.col("cutoff")) * (F.col("y_hi") - F.col("y_lo") + 2 * F.col("cutoff"))
    discs = F.col("n_queries") * math.pi * F.col("cutoff") * F.col("cutoff")
    return both.agg(F.sum(F.col("n") * F.least(F.lit(1.0), window, discs)).alias("points_sent"))


def best_cell_cap(bounded: DataFrame, rows: DataFrame, caps: tuple[int, ...] = (1, 4, 8, 16, 32)) -> int:
    """Capacity with the least estimated replication, from means: queries spread evenly, cells square."""
    q = bounded.where(F.col("cutoff") < 1e300).agg(F.count("*").alias("n"), F.avg("cutoff").alias("d"), F.min("x").alias("a"), F.max("x").alias("b"), F.min("y").alias("c"), F.max("y").alias("e")).first()
    if not q["n"]:
        return 8
    area = max((q["b"] - q["a"]) * (q["e"] - q["c"]), 1e-12)

    def sent(cap: int) -> float:
        side = math.sqrt(area * cap / q["n"]) if cap > 1 else 0.0
        return q["n"] / cap * min((side + 2 * q["d"]) ** 2, cap * math.pi * q["d"] ** 2)

    return min(caps, key=sent)


def recall(got: DataFrame, exact: DataFrame, keys: list[str]) -> DataFrame:
    """found, wanted, recall: how many of the exact rows the other has, by the given id columns."""
    wanted = exact.agg(F.count("*").alias("wanted"))
    found = exact.join(got.select(*keys), keys, "left_semi").agg(F.count("*").alias("found"))
    return found.crossJoin(wanted).withColumn("recall", F.when(F.col("wanted") > 0, F.col("found") / F.col("wanted")).otherwise(1.0))


def distance_ratio(got: DataFrame, exact: DataFrame) -> DataFrame:
    """k-th distance of one over that of the other."""
    a, b = got.agg(F.max("dist").alias("a")), exact.agg(F.max("dist").alias("b"))
    return a.crossJoin(b).select((F.col("a") / F.col("b")).alias("distance_ratio"))


def pruning_ratio(evaluated: int, sizes: list[int]) -> float:
    """1 minus the share of all combinations that were evaluated."""
    return 1.0 - evaluated / math.prod(sizes) if all(sizes) else 0.0


def growth(measured: DataFrame) -> DataFrame:
    """measured: method, m, leaves_read, groups_evaluated -> slope of reads in m and of the logarithm of groups in m."""
    return measured.groupBy("method").agg(F.regr_slope(F.col("leaves_read").cast("double"), F.col("m").cast("double")).alias("io_slope"), F.regr_slope(F.log(F.col("groups_evaluated").cast("double")), F.col("m").cast("double")).alias("log_cpu_slope"))
