"""Mixing sources to target weights by hierarchical budgets, in DataFrame operations only.

Sources are leaves of a tree of domain, language and source. A budget of tokens runs down the tree: children
share their parent's budget by weight; a child that cannot take its share (its supply times the allowed epochs)
is filled and what it leaves goes to its siblings by weight, and only what all siblings together cannot take is
left to their parent's siblings. In closed form: the children of one parent in the order of capacity over weight
are filled from the front while capacity is under the fair share of what is left.

Each leaf's budget is spent in seeded epochs: whole epochs first, then the prefix of the last epoch's order, the
order of a hash of seed, epoch and id, up to the budget. Running sums have three levels: sums of 1024 slices of the
hash order, then of 1024 slices of the one in which the budget ends, then the rows of the last such slice, a millionth of
the leaf. So no leaf is sorted in one task, and texts take no part in the first two.

Cases: null text counts as empty and has no tokens; documents without tokens are never picked; null language or
source are leaves of their own; ties in the order go by id and text; repeated rows are picked each for itself;
extra columns stay, whatever their names (domain, n_tokens and copies are replaced); very long texts are counted whole;
no supply gives an empty table.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nearest_groups.llm.common import text_of, written

LEVELS = ("domain", "lang", "source")
SLICE_BITS, ORDER_BITS = 10, 60
#: The leaf tables are small by contract; beyond this number of leaves the operator refuses.
MAX_LEAVES = 100_000


def tokens_of(text: Column) -> Column:
    """Tokens as words parted by spaces; empty texts have none."""
    return F.when(text == "", 0).otherwise(F.length(text) - F.length(F.replace(text, F.lit(" "), F.lit(""))) + 1).cast("bigint")


def domain_of(source: Column) -> Column:
    """Domains by source where the table has none: four, by the source's MD5."""
    return F.concat(F.lit("domain"), (F.conv(F.substring(F.md5(source), 1, 4), 16, 10).cast("bigint") % 4).cast("string"))


def weight_of(level: str, name: Column, weights: dict[str, dict[str, float]]) -> Column:
    """Target weight of a node at its level; nodes that are not named weigh 1."""
    out = F.lit(1.0)
    for key, w in weights.get(level, {}).items():
        out = F.when(name == key, float(w)).otherwise(out)
    return out


def budgets(leaves: DataFrame, total: Column, weights: dict[str, dict[str, float]], max_epochs: int) -> DataFrame:
    """leaves (domain, lang, source, supply) with column budget (tokens, whole numbers)."""
    nodes = leaves.withColumn("capacity", F.col("supply") * F.lit(max_epochs))
    for depth, level in enumerate(LEVELS):
        path = list(LEVELS[: depth + 1])
        level_nodes = nodes.groupBy(*path).agg(F.sum("capacity").alias("c"))
        if depth == 0:
            level_nodes = level_nodes.withColumn("b", total)
        else:
            level_nodes = level_nodes.join(above, path[:-1])
        level_nodes = level_nodes.withColumn("w", weight_of(level, F.col(level), weights))
        order = Window.partitionBy(*path[:-1]).orderBy((F.col("c") / F.col("w")).asc(), level)
        before = order.rowsBetween(Window.unboundedPreceding, -1)
        rest = order.rowsBetween(0, Window.unboundedFollowing)
        fair = (F.col("b") - F.coalesce(F.sum("c").over(before), F.lit(0))) / F.sum("w").over(rest)
        # full while under the fair share; the first that is over sets the share of all that follow
        marked = level_nodes.withColumn("fair", fair).withColumn("over", F.when(F.col("c") > F.col("w") * F.col("fair"), F.col("fair")))
        share = F.first("over", ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, 0))
        above = marked.withColumn("share", share).select(*path, F.when(F.col("share").isNull(), F.col("c").cast("double")).otherwise(F.greatest(F.lit(0.0), F.col("w") * F.col("share"))).alias("b"))
    return leaves.join(above, list(LEVELS)).select(*leaves.columns, F.floor(F.col("b") + F.lit(1e-6)).cast("bigint").alias("budget"))


def mix(docs: DataFrame, share: float = 0.5, weights: dict[str, dict[str, float]] | None = None, max_epochs: int = 2, seed: int = 7, id_col: str = "doc_id") -> DataFrame:
    """Picked rows of docs with columns domain, n_tokens and copies: how many epochs picked the row.

    The total is the share of the supply of tokens, rounded down.
    """
    if any(w <= 0 for level in (weights or {}).values() for w in level.values()):
        raise ValueError("weights must be over 0")
    names = [c for c in docs.columns if c not in ("domain", "n_tokens", "copies")]
    site = F.coalesce(F.col("source").cast("string"), F.lit(""))
    leaf = [domain_of(site).alias("domain"), F.coalesce(F.col("lang").cast("string"), F.lit("")).alias("lang"), site.alias("source")]
    own = F.struct(*[F.col(f"`{c}`") for c in names]).alias("own")  # one column, so that no name of the table can clash
    rows = docs.select(own, *leaf, F.col(id_col).alias("id"), text_of().alias("text"), tokens_of(text_of()).alias("n_tokens")).where("n_tokens > 0")
    key = list(LEVELS)
    light = written(rows.select(*key, "id", "n_tokens"))
    leaves = light.groupBy(*key).agg(F.sum("n_tokens").alias("supply"))
    total = leaves.agg(F.floor(F.sum("supply") * F.lit(share)).alias("total"), F.count("*").alias("n")).first()
    if total["n"] > MAX_LEAVES:
        raise ValueError(f"{total['n']} leaves; the limit is {MAX_LEAVES}")
    plan = budgets(leaves, F.lit(total["total"] or 0), weights or {}, max_epochs)
    plan = plan.select(*key, F.floor(F.col("budget") / F.col("supply")).alias("epochs"), (F.col("budget") % F.col("supply")).alias("rest"))
    plan = written(plan.withColumns({"upper": F.lit(0).cast("bigint"), "before": F.lit(0).cast("bigint")}))

    def placed(what: DataFrame, of: DataFrame) -> DataFrame:
        """Rows with their leaf's plan and their turn in the last epoch. The plan has at most MAX_LEAVES rows."""
        return what.join(F.broadcast(of), key).withColumn("turn", order_key(seed, F.col("epochs"), F.col("id")))

    run = Window.partitionBy(*key).orderBy("slice").rowsBetween(Window.unboundedPreceding, 0)
    for level in (1, 2):  # `upper`: the slice of the level in which the budget ends, null where it ends nowhere; `before`: tokens ahead of it
        shift = ORDER_BITS - level * SLICE_BITS
        slices = placed(light, plan).where(F.shiftright("turn", shift + SLICE_BITS) == F.col("upper")).withColumn("slice", F.shiftright("turn", shift))
        slices = slices.where("rest > 0").groupBy(*key, "slice", "rest", "before").agg(F.sum("n_tokens").alias("s"))
        ends = slices.withColumn("upto", F.col("before") + F.sum("s").over(run)).where("upto > rest").groupBy(*key).agg(F.min("slice").alias("end"), F.min(F.col("upto") - F.col("s")).alias("ahead"))
        plan = written(plan.join(ends, key, "left").select(*key, "epochs", "rest", F.col("end").alias("upper"), F.col("ahead").alias("before")))
    ready = placed(rows, plan).withColumn("slice", F.shiftright("turn", ORDER_BITS - 2 * SLICE_BITS))
    clear = ready.where("upper is null or slice <> upper").withColumn("copies", F.col("epochs") + F.when(F.coalesce(F.col("slice") < F.col("upper"), F.lit(False)), 1).otherwise(0))
    inside = Window.partitionBy(*key).orderBy("turn", "id", "text").rowsBetween(Window.unboundedPreceding, 0)
    edge = ready.where("slice = upper").withColumn("copies", F.col("epochs") + F.when(F.col("before") + F.sum("n_tokens").over(inside) <= F.col("rest"), 1).otherwise(0))
    return clear.unionByName(edge).where("copies > 0").select(*[F.col(f"own.`{c}`") for c in names], "domain", "n_tokens", F.col("copies").cast("bigint").alias("copies"))


def order_key(seed: int, epoch: Column, doc_id: Column) -> Column:
    """Place of a document in an epoch's order: 60 bits of an MD5, which SQL engines share."""
    text = F.concat(F.lit(f"{seed}:"), epoch.cast("string"), F.lit(":"), F.coalesce(doc_id.cast("string"), F.lit("")))
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("bigint")


def sql(documents: str = "documents", share: float = 0.5, max_epochs: int = 2, seed: int = 7, weights: dict[str, dict[str, float]] | None = None) -> str:
    """DuckDB: the same budgets, level by level, and plain running sums over whole leaves."""
    tokens = "CASE WHEN coalesce(text, '') = '' THEN 0 ELSE length(text) - length(replace(text, ' ', '')) + 1 END"
    head = f"""
rows AS (SELECT *, coalesce(lang, '') AS l3, coalesce(source, '') AS s3, {tokens} AS n_tokens FROM {documents}),
named AS (SELECT *, 'domain' || (('0x' || substr(md5(s3), 1, 4))::BIGINT % 4) AS d3 FROM rows WHERE n_tokens > 0),
leaves AS (SELECT d3, l3, s3, sum(n_tokens)::BIGINT AS supply, sum(n_tokens)::BIGINT * {max_epochs} AS c FROM named GROUP BY ALL)"""
    steps, above = "", f"(SELECT floor(sum(supply) * {share}::DOUBLE) AS b FROM leaves)"
    paths = ("d3", "d3, l3", "d3, l3, s3")
    for i, path in enumerate(paths):
        up = paths[i - 1] if i else ""
        part = f"PARTITION BY {up}" if up else ""
        on = f"USING ({up})" if up else "ON true"
        name = path.split(", ")[-1]
        own = " ".join(f"WHEN '{k}' THEN {float(w)}::DOUBLE" for k, w in (weights or {}).get(LEVELS[i], {}).items())
        weigh = f"CASE {name} {own} ELSE 1.0::DOUBLE END" if own else "1.0::DOUBLE"
        steps += f""",
n{i} AS (SELECT *, {weigh} AS w FROM (SELECT {path}, sum(c)::DOUBLE AS c FROM leaves GROUP BY ALL) JOIN {above} {on}),
f{i} AS (SELECT *, (b - coalesce(sum(c) OVER ({part} ORDER BY c / w, {name} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) / sum(w) OVER ({part} ORDER BY c / w, {name} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS fair FROM n{i}),
o{i} AS (SELECT *, CASE WHEN c > w * fair THEN fair END AS over FROM f{i}),
g{i} AS (SELECT {path}, first_value(over IGNORE NULLS) OVER ({part} ORDER BY c / w, {name} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS share, c, w FROM o{i}),
b{i} AS (SELECT {path}, CASE WHEN share IS NULL THEN c ELSE greatest(0, w * share) END AS b FROM g{i})"""
        above = f"b{i}"
    return f"""WITH {head}{steps},
plan AS (SELECT d3, l3, s3, floor(b + 1e-6)::BIGINT // supply AS e, floor(b + 1e-6)::BIGINT % supply AS rest FROM leaves JOIN b2 USING (d3, l3, s3)),
turns AS (SELECT *, ('0x' || substr(md5('{seed}:' || e || ':' || coalesce(doc_id::VARCHAR, '')), 1, 15))::BIGINT AS turn FROM named JOIN plan USING (d3, l3, s3)),
sums AS (SELECT *, sum(n_tokens) OVER (PARTITION BY d3, l3, s3 ORDER BY turn, doc_id, text ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto FROM turns),
picked AS (SELECT *, e + CASE WHEN upto <= rest THEN 1 ELSE 0 END AS copies FROM sums)"""
