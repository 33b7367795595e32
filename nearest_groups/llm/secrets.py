"""Secret scans with corpus-wide ownership frequency, in DataFrame operations only.

Base kinds are found by pattern, leftmost and without overlap in each kind. Positions come from the text itself:
every match is wrapped in marker characters, the marked text is cut at them, and running lengths of the pieces
give starts and ends in code points.

The method: every candidate value's hash is counted by distinct owners (source) and distinct repositories
(document) over the whole corpus. A value that many owners hold, or that stands in many repositories of a few owners, is
a widely copied example; one that few owners hold in few repositories looks live and is theirs. Long mixed tokens that
no base kind covers are candidates too; those that look live by these counts become spans of kind `rare`.

Cases: null text counts as empty; a null owner is an owner of its own; marker characters in a text are first
replaced by another control character, which no pattern matches, so positions stay; equal rows get equal
results; an empty table gives an empty table; extra columns are ignored. Very long texts are searched whole: time and
memory grow with the text and its matches.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearest_groups.llm.common import text_of, written

# The patterns of the base kinds as the contract states them, in its order.
ASSIGN = r"""((?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?)([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"()(AKIA[A-Z0-9]+)"
HEX = r"()([0-9a-f]+)"
LEAST = {"assign": 6, "access": 20, "hex": 24}

#: Long tokens of mixed letters and digits, for the method's own kind.
RARE = r"()([A-Za-z0-9+/_-]{20,})"
#: A value of at most so many owners and repositories looks live; of more of either, it is a copied example.
MAX_OWNERS, MAX_REPOSITORIES = 2, 10
_OPEN, _MID, _CLOSE, _OTHER = "\x01", "\x02", "\x03", "\x04"


def _found(text: Column, pattern: str, least: int, kind: str) -> Column:
    """array<struct<kind, start, end, value>> of the matches whose second group has at least `least` characters."""
    marked = F.regexp_replace(text, F.lit(pattern), F.lit(f"{_OPEN}$1{_MID}$2{_CLOSE}"))
    pieces = F.split(marked, _OPEN, -1)
    zero = F.struct(F.lit(0).cast("bigint").alias("at"), F.array().cast("array<struct<kind:string,start:bigint,end:bigint,value:string>>").alias("out"))

    def step(state: Column, piece: Column) -> Column:
        lead, rest = F.substring_index(piece, _MID, 1), F.substring_index(piece, _MID, -1)
        value = F.substring_index(rest, _CLOSE, 1)
        # a piece without marks is the text before the first match
        plain = ~F.contains(piece, F.lit(_MID))
        begin = state["at"]
        end = begin + F.length(lead) + F.length(value)
        hit = F.struct(F.lit(kind).alias("kind"), begin.alias("start"), end.alias("end"), value.alias("value"))
        return F.struct(
            (begin + F.when(plain, F.length(piece)).otherwise(F.length(piece) - 2)).cast("bigint").alias("at"),
            F.when(plain | (F.length(value) < least), state["out"]).otherwise(F.concat(state["out"], F.array(hit))).alias("out"),
        )

    return F.aggregate(pieces, zero, step, lambda s: s["out"])


def _only(text: Column, test: str, found: Column) -> Column:
    """The search runs only on texts that hold what a match needs."""
    return F.when(F.rlike(text, F.lit(test)), found).otherwise(F.array().cast("array<struct<kind:string,start:bigint,end:bigint,value:string>>"))


def scan(docs: DataFrame, max_owners: int = MAX_OWNERS, max_repositories: int = MAX_REPOSITORIES, id_col: str = "doc_id", owner_col: str = "source") -> DataFrame:
    """(id, base, rare, n_live, n_copied): spans as array<struct<kind, start, end, value, owners, repositories>>.

    base: the base kinds by start, then kind; rare: the method's spans, outside all base spans. n_live counts base
    values of at most max_owners owners and max_repositories repositories, n_copied the others.
    """
    text = F.translate(text_of(), _OPEN + _MID + _CLOSE, _OTHER * 3)
    rows = docs.select(F.col(id_col).alias("_id"), F.xxhash64(text_of()).alias("_x"), F.coalesce(F.col(owner_col).cast("string"), F.lit("\x00")).alias("_owner"), text.alias("_t"))
    base = F.concat(
        _only(F.col("_t"), r"(?i)(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]", _found(F.col("_t"), ASSIGN, LEAST["assign"], "assign")),
        _only(F.col("_t"), "AKIA[A-Z0-9]{16}", _found(F.col("_t"), ACCESS, LEAST["access"], "access")),
        _only(F.col("_t"), "[0-9a-f]{24}", _found(F.col("_t"), "()([0-9a-f]{24,})", LEAST["hex"], "hex")),
    )
    rare = _only(F.col("_t"), "[A-Za-z0-9+/_-]{20}", _found(F.col("_t"), RARE, 20, "rare"))
    spans = rows.select("_id", "_x", "_owner", base.alias("base"), rare.alias("rare"))
    # long runs of letters alone are words; a rare token mixes both cases or a sign with digits
    mixed = F.filter("rare", lambda s: F.rlike(s["value"], F.lit("[0-9]")) & F.rlike(s["value"], F.lit("[A-Za-z]")) & ~F.exists("base", lambda b: (b["start"] < s["end"]) & (s["start"] < b["end"])))
    spans = written(spans.withColumn("rare", mixed).where((F.size("base") > 0) | (F.size("rare") > 0)))
    single = spans.select("_id", "_x", "_owner", F.explode(F.concat("base", "rare")).alias("s")).withColumn("h", F.xxhash64("s.value"))
    owners = single.select("h", "_owner").distinct().groupBy("h").agg(F.count("*").alias("owners"))
    repositories = single.select("h", "_id").distinct().groupBy("h").agg(F.count("*").alias("repositories"))
    known = owners.join(repositories, "h")
    wide = F.struct("s.kind", "s.start", "s.end", "s.value", "owners", "repositories")
    told = single.select("_id", "_x", "s", "h").distinct().join(known, "h").groupBy("_id", "_x").agg(F.collect_list(wide).alias("spans"))
    place = {"assign": 0, "access": 1, "hex": 2, "rare": 3}
    rank = lambda k: F.when(k == "assign", place["assign"]).when(k == "access", place["access"]).when(k == "hex", place["hex"]).otherwise(place["rare"])
    ordered = F.array_sort(F.transform("spans", lambda s: F.struct(s["start"].alias("start"), rank(s["kind"]).alias("rank"), s["end"].alias("end"), s["kind"].alias("kind"), s["value"].alias("value"), s["owners"].alias("owners"), s["repositories"].alias("repositories"))))
    kinds = F.transform(ordered, lambda s: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end"), s["value"].alias("value"), s["owners"].alias("owners"), s["repositories"].alias("repositories")))
    told = told.select(F.col("_id").alias("_tid"), F.col("_x").alias("_tx"), kinds.alias("all"))
    keys = rows.select("_id", "_x")
    out = keys.join(told.hint("shuffle_hash"), F.col("_id").eqNullSafe(F.col("_tid")) & (F.col("_x") == F.col("_tx")), "left")
    live = lambda s: (s["owners"] <= max_owners) & (s["repositories"] <= max_repositories)
    spans_of = F.coalesce("all", F.array().cast(told.schema["all"].dataType))
    out = out.select(F.col("_id").alias(id_col), F.filter(spans_of, lambda s: s["kind"] != "rare").alias("base"), F.filter(spans_of, lambda s: (s["kind"] == "rare") & live(s)).alias("rare"))
    return out.withColumns({"n_live": F.size(F.filter("base", live)).cast("bigint"), "n_copied": F.size(F.filter("base", lambda s: ~live(s))).cast("bigint")})


def joined(spans: Column) -> Column:
    """kind:start:end of each span, comma-joined."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
