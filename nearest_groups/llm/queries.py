"""The queries opN_<name> of the corpus operators, over whole tables with production parameters, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearest_groups.llm import bpe, byte_dedup, fingerprints, line_dedup, matroska, mixing, near_dup, quality, secrets, toxicity
from nearest_groups.llm.common import table


def op1_line_spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with the lines that many sites share taken out; the cleaned text as a digest."""
    out = line_dedup.dedup_lines(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_lines", "n_removed", F.sha2("text", 256).alias("text_sha256"))


#: Target weights of op4; nodes that are not named weigh 1.
WEIGHTS = {"domain": {"domain0": 2.0, "domain3": 0.5}, "lang": {"en": 1.5, "de": 3.0}, "source": {"src0": 0.25, "src1": 4.0}}


def op4_source_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The documents picked for half of all tokens by target weights, with how many epochs picked them."""
    return mixing.mix(table(spark, sf_dir, "documents"), weights=WEIGHTS).select("doc_id", "domain", "lang", "source", "n_tokens", "copies")


def op2_secret_owners(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secrets in every document: the base kinds, and rare tokens that corpus-wide counts show to be owner-specific."""
    found = secrets.scan(table(spark, sf_dir, "documents"))
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("bigint")
    both = F.array_sort(F.transform(F.concat("base", "rare"), lambda s: F.struct(s["start"].alias("a"), F.array_position(F.array(*map(F.lit, ("assign", "access", "hex", "rare"))), s["kind"]).alias("b"), s["end"].alias("c"), s["kind"].alias("kind"), s["owners"].alias("owners"), s["repositories"].alias("repositories"))))
    spans = F.array_join(F.transform(both, lambda s: F.concat_ws(":", s["kind"], s["a"].cast("string"), s["c"].cast("string"))), ",")
    return found.select(
        "doc_id",
        count("assign").alias("n_assign"),
        count("access").alias("n_access"),
        count("hex").alias("n_hex"),
        F.sha2(secrets.joined(F.col("base")), 256).alias("base_sha256"),
        spans.alias("spans"),
        "n_live",
        "n_copied",
        F.array_join(F.transform(both, lambda s: F.concat_ws(":", s["owners"].cast("string"), s["repositories"].cast("string"))), ",").alias("owners_repositories"),
    )


def op3_bpe_round_trip(spark: SparkSession, sf_dir: str, tokenizer_path: str | None = None) -> DataFrame:
    """Ids and decoded text of every document, as digests. Null text is empty: no ids and an empty decoded text."""
    if tokenizer_path is None:
        from nearest_groups import _tokenizer_assets

        tokenizer_path = _tokenizer_assets.path("word_bpe_49k.json")
    coded = bpe.encode_documents(table(spark, sf_dir, "documents"), tokenizer_path, decoded=True)
    return coded.select(
        "doc_id",
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(F.array_join(F.col("ids").cast("array<string>"), " "), 256).alias("ids_sha256"),
        F.sha2(F.col("decoded"), 256).alias("decoded_sha256"),
    )


def op5_repeated_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document without the bytes that 400-byte strings starting elsewhere too cover."""
    out = byte_dedup.remove_repeats(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_bytes", "n_removed", F.size("removed").cast("bigint").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


def op6_matroska_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document stored as a Matroska file and read back; digests of the payload, of the file and of its packet table."""
    packet = lambda p: F.concat_ws(":", *[p[c].cast("string") for c in matroska.PACKET])
    media = matroska.read_media(matroska.store_texts(table(spark, sf_dir, "documents")))
    return media.select(
        "doc_id",
        "n_bytes",
        F.octet_length("payload").cast("long").alias("payload_bytes"),
        F.sha2("payload", 256).alias("payload_sha256"),
        F.crc32(F.substring("payload", -64, 64)).alias("tail_crc32"),
        F.octet_length("media").cast("long").alias("media_bytes"),
        F.sha2("media", 256).alias("media_sha256"),
        "feature",
        F.size("packets").cast("long").alias("n_packets"),
        F.sha2(F.array_join(F.transform("packets", packet), ","), 256).alias("packets_sha256"),
        "error",
    )


def op7_quality_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Score of every document by the linear scorer that the weak-label model taught; kept: not rejected as junk."""
    docs = table(spark, sf_dir, "documents")
    return quality.score(docs.select("doc_id", "text"), quality.train(docs)).select("doc_id", "quality", (F.col("quality") >= 0.5).alias("kept"))


def op8_weighted_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint of every document and of its edited text, and their likeness to each other and to the next document's."""
    pairs = fingerprints.edited_pairs(table(spark, sf_dir, "documents"))
    return pairs.select("doc_id", F.length("text").cast("long").alias("n_chars"), F.sha2("edited_text", 256).alias("edited_sha256"), "fingerprint", "edited_fingerprint", "near_edited", "near_next")


def op9_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near-duplicate class of every document: two-word shingles, similarity of 0.8 or more, smallest reachable id."""
    found = near_dup.near_classes(table(spark, sf_dir, "documents"), words_each=2)
    return found.withColumn("kept", F.col("doc_id") == F.col("component_id"))


def op10_toxicity_models(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Score of every document by the class-conditional models, learnt from the rows that are not held out."""
    docs = table(spark, sf_dir, "documents")
    model = toxicity.train(toxicity.labelled(docs, table(spark, sf_dir, "labels")))
    scored = toxicity.score(docs, model)
    return scored.select("doc_id", (toxicity.fold_of("doc_id") == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    named = (op1_line_spread, op2_secret_owners, op3_bpe_round_trip, op4_source_mixture, op5_repeated_bytes, op6_matroska_media, op7_quality_labels, op8_weighted_fingerprints, op9_near_duplicates, op10_toxicity_models)
    return {f.__name__: f for f in named}


def oracle_sql() -> dict[str, str]:
    return {
        "op1_line_spread": line_dedup.SQL,
        "op4_source_mixture": mixing.sql(weights=WEIGHTS) + " SELECT doc_id, d3 AS domain, lang, source, n_tokens, copies FROM picked WHERE copies > 0",
    }
