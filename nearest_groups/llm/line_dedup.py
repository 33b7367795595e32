"""Line dedup by distinct-site spread, in DataFrame operations only.

A line (trimmed, not empty) on many sites is boilerplate. Lines are hashed; each hash with at least min_sites
occurrences and more than one site gets a HyperLogLog sketch of its sites. Sketches merge by aggregation: one
for each (line, part of the rows) first, their union next, so a line on a third of all rows costs no task more
than others. Estimates far below or above min_sites decide at once; those near it (within the sketch's error
band) get exact distinct counts. The first occurrence of a boilerplate line, by document id and line number,
stays; all other occurrences go, and nothing else changes in a text.

Cases: very long texts are cut and joined whole, in time linear in their lines; null text counts as empty and stays so; a null site is a site of its own; lines of white space are never
boilerplate; repeated rows of one id count as one document: a line's first occurrence stays in each of them;
rows with a null id never hold a first occurrence; extra columns stay, whatever their names (n_lines and n_removed are
replaced); empty tables give empty tables.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearest_groups.llm.common import written

MIN_SITES = 5
#: Sketches of 2^10 registers err by about 3 %; estimates within the band around the threshold are counted exactly.
LG_REGISTERS, BAND = 10, 0.25
SALTS = 16
WHITE = " \t\r\v\f"


def lines_of(text: Column) -> Column:
    return F.split(text, "\n", -1)


def line_hash(line: Column) -> Column:
    """A 64-bit hash of the trimmed line, null for one of white space."""
    bare = F.btrim(line, F.lit(WHITE))
    return F.when(bare != "", F.xxhash64(bare))


def boilerplate(lines: DataFrame, min_sites: int = MIN_SITES) -> DataFrame:
    """(line) of the hashes on at least min_sites sites. lines: (line, site), one row an occurrence or more."""
    spread = written(lines.groupBy("line", "site").agg(F.count("*").alias("n")))
    # fewer occurrences than min_sites cannot have min_sites sites: those lines need no sketch
    busy = spread.groupBy("line").agg(F.sum("n").alias("n"), F.min("site").alias("low"), F.max("site").alias("high")).where((F.col("n") >= min_sites) & ((F.col("low") != F.col("high")) | F.lit(min_sites <= 1)))
    rows = spread.join(busy.select("line"), "line")
    salted = rows.groupBy("line", F.pmod(F.xxhash64("site"), F.lit(SALTS)).alias("salt")).agg(F.hll_sketch_agg("site", LG_REGISTERS).alias("sketch"))
    about = written(salted.groupBy("line").agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("about")))
    sure = about.where(F.col("about") > min_sites * (1 + BAND)).select("line")
    near = about.where(F.col("about").between(min_sites * (1 - BAND), min_sites * (1 + BAND))).select("line")
    exact = spread.join(near, "line").groupBy("line").agg(F.count("*").alias("sites")).where(F.col("sites") >= min_sites).select("line")
    return sure.unionByName(exact)


def dedup_lines(docs: DataFrame, min_sites: int = MIN_SITES, id_col: str = "doc_id", site_col: str = "source") -> DataFrame:
    """docs with the text cleaned, and columns n_lines, n_removed (bigint)."""
    names = [c for c in docs.columns if c not in ("n_lines", "n_removed")]
    # all but the text in one column, so that no name of the table can clash and the text is shuffled once
    own = F.struct(F.lit(0).alias("n_lines"), *[F.col(f"`{c}`") for c in names if c != "text"]).alias("own")
    rows = docs.select(own, F.col(id_col).alias("doc"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("whole"), F.xxhash64(F.coalesce(F.col(site_col).cast("string"), F.lit("\x00"))).alias("site"))
    hashed = rows.select("doc", "site", F.transform(lines_of(F.col("whole")), line_hash).alias("hashes"))
    flat = hashed.select("doc", "site", F.posexplode("hashes").alias("at", "line")).where("line is not null")
    common = written(boilerplate(flat.select("line", "site"), min_sites))
    found = written(flat.select("doc", "at", "line").join(common, "line").distinct())
    first = found.where("doc is not null").groupBy("line").agg(F.min(F.struct("doc", "at")).alias("first"))
    out = found.join(first, "line", "left").where(F.col("first").isNull() | (F.struct("doc", "at") != F.col("first")))
    gone = out.groupBy("doc").agg(F.collect_set("at").alias("gone")).withColumnRenamed("doc", "of")
    kept = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), "gone")
    text = F.when(F.col("gone").isNull(), F.col("whole")).otherwise(F.array_join(F.transform(kept, lambda i: F.get("lines", i)), "\n"))
    # the lines are a column of their own, so that they are cut once a text and not once a line
    joined = rows.join(gone.hint("shuffle_hash"), F.col("doc").eqNullSafe(F.col("of")), "left").withColumn("lines", lines_of(F.col("whole")))
    return joined.select(
        *[text.alias("text") if c == "text" else F.col(f"own.`{c}`") for c in names],
        F.when(F.col("whole") == "", 0).otherwise(F.size("lines")).cast("bigint").alias("n_lines"),
        F.coalesce(F.size("gone"), F.lit(0)).cast("bigint").alias("n_removed"),
    )


#: DuckDB: exact distinct counts, no sketches. Hashing does not matter there.
_BARE = "trim(x, ' ' || chr(9) || chr(13) || chr(11) || chr(12))"
SQL = f"""
WITH lines AS (
  SELECT doc_id, coalesce(source, chr(0)) AS site, unnest(string_split(coalesce(text, ''), chr(10))) AS x,
         generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos
  FROM documents),
common AS (SELECT {_BARE} AS line FROM lines WHERE {_BARE} <> '' GROUP BY 1 HAVING count(DISTINCT site) >= {MIN_SITES}),
firsts AS (SELECT line, min((doc_id, pos)) AS f FROM lines JOIN common ON {_BARE} = line GROUP BY 1),
kept AS (SELECT doc_id, string_agg(x, chr(10) ORDER BY pos) FILTER (WHERE f IS NULL OR f = (doc_id, pos)) AS text, count(*) AS n_lines,
                count(*) FILTER (WHERE f IS NOT NULL AND f <> (doc_id, pos)) AS n_removed
         FROM lines LEFT JOIN firsts ON {_BARE} = line GROUP BY 1)
SELECT doc_id, CASE WHEN coalesce(d.text, '') = '' THEN 0 ELSE n_lines END AS n_lines, n_removed, sha256(coalesce(k.text, '')) AS text_sha256
FROM documents d JOIN kept k USING (doc_id)
"""
