"""Document fingerprints by consistent weighted sampling.

A document is a weighted set of terms (lower-cased words, weight: count). For each of n_samples samples every
term draws from its own hash a gamma pair and a uniform number; the quantised weight and the arrival value
follow in the improved form of consistent weighted sampling, and the term of least arrival is the sample
together with its quantum. Two documents agree in a sample with the probability of their generalised Jaccard
similarity, sum of minima over sum of maxima; the share of agreeing samples estimates it.

Cases: null text counts as empty; a text without words is the set of one special term, so such texts are alike
and unlike others; equal texts have equal fingerprints; repeated ids are neighbours in the order of their
texts; null ids come first; extra columns are ignored; an empty table gives an empty one. Very long texts are sampled
whole, BLOCK terms at a time.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearest_groups.llm.common import small_batches, text_of

N_SAMPLES = 64
_words = re.compile(r"\w+").findall
_EMPTY = "\x00empty"
_M1, _M2, _STEP = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB), np.uint64(0x9E3779B97F4A7C15)
#: Terms whose draws are made at once: 4096 terms of 64 samples take 2 MB an array.
BLOCK = 4096
#: Bytes of text that one part of the ordered table holds, so long as there are no more than MOST_PARTS.
PART_BYTES, MOST_PARTS = 8 << 20, 100_000


def _mix(z: np.ndarray) -> np.ndarray:
    """The finaliser of splitmix64."""
    z = (z ^ (z >> np.uint64(30))) * _M1
    z = (z ^ (z >> np.uint64(27))) * _M2
    return z ^ (z >> np.uint64(31))


def draws(terms: np.ndarray, n_samples: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(r, log c, beta) of each term and sample: r and c are gamma(2, 1), beta uniform; all from the term's hash."""
    low, unit = np.uint64(0xFFFFFFFF), np.float32(2.0**-32)
    seeds = _mix(np.arange(1, n_samples + 1, dtype=np.uint64) * _STEP)
    a = _mix(terms[:, None] ^ seeds[None, :])
    b = _mix(a + _STEP)
    part = lambda z: ((z.astype(np.uint32)).astype(np.float32) + np.float32(0.5)) * unit
    one, two, three, four = part(a & low), part(a >> np.uint64(32)), part(b & low), part(b >> np.uint64(32))
    beta = ((a ^ (b << np.uint64(7))) >> np.uint64(40)).astype(np.float32) * np.float32(2.0**-24)
    r = -np.log(one * two)
    return r, np.log(-np.log(three * four)), beta


def sign(counts: list[dict[str, int]], n_samples: int = N_SAMPLES) -> np.ndarray:
    """One row of n_samples 32-bit sample values for each weighted set."""
    vocabulary: dict[str, int] = {}
    sizes, flat, weights = [], [], []
    for c in counts:
        sizes.append(len(c))
        flat += [vocabulary.setdefault(w, len(vocabulary)) for w in c]
        weights += c.values()
    hashes = np.fromiter((xxhash.xxh64_intdigest(w) for w in vocabulary), np.uint64, len(vocabulary))
    ends = np.cumsum([0, *sizes])
    out = np.empty((len(counts), n_samples), np.uint32)
    if not counts:
        return out
    term, log_w = np.array(flat, np.int64), np.log(np.array(weights, np.float32))
    r, log_c, beta = (np.empty((len(vocabulary), n_samples), np.float32) for _ in range(3))
    for i in range(0, len(vocabulary), BLOCK):
        r[i : i + BLOCK], log_c[i : i + BLOCK], beta[i : i + BLOCK] = draws(hashes[i : i + BLOCK], n_samples)
    for d, (a, b) in enumerate(zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)):
        own = term[a:b]
        ro, be = r[own], beta[own]
        quantum = np.floor(log_w[a:b, None] / ro + be)
        arrival = log_c[own] - ro * (quantum - be) - ro
        best = arrival.argmin(0)
        at = np.arange(n_samples)
        mixed = _mix(hashes[own[best]] + quantum[best, at].astype(np.int64).astype(np.uint64) * _STEP)
        out[d] = (mixed >> np.uint64(32)).astype(np.uint32)
    return out


def terms_of(text: str) -> dict[str, int]:
    return Counter(_words(text.lower())) or {_EMPTY: 1}


def likeness(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Share of agreeing samples, row by row."""
    return (a == b).mean(1) if len(a) else np.zeros(0)


def fingerprint(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", n_samples: int = N_SAMPLES) -> DataFrame:
    """(id, samples array<bigint>) of each row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                part = batch.slice(i, 256)
                got = sign([terms_of(t) for t in part.column(1).to_pylist()], n_samples)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(got.astype(np.int64).tolist(), pa.list_(pa.int64()))], [id_col, "samples"])

    small_batches(df.sparkSession)
    kind = df.schema[id_col].dataType.simpleString()
    return df.select(id_col, text_of(text_col).alias("text")).mapInArrow(run, f"`{id_col}` {kind}, samples array<bigint>")


def in_order(df: DataFrame, id_col: str, parts: int) -> DataFrame:
    """(part, extra, id, text), dealt out by ranges of the id and sorted in each part; the first row of a part stands,
    marked extra, at the end of the part before (the very first: of the last), so every row finds its next one locally.

    Bounds are sampled quantiles, at most `parts`; the heads are one row a part.
    """
    docs = df.select(F.col(id_col).cast("bigint").alias("id"), text_of().alias("text"))
    marks = sorted(map(int, set(docs.select("id").approxQuantile("id", [i / parts for i in range(1, parts)], 0.2 / parts)))) if parts > 1 else []
    part = F.lit(0)
    if marks:  # a row's part is the number of marks up to its id, counted by blocks of marks and within one block
        key, step = F.coalesce(F.col("id"), F.lit(-(1 << 63))), math.isqrt(len(marks)) + 1
        blocks = [marks[i : i + step] for i in range(0, len(marks), step)]
        count = lambda bounds: F.size(F.filter(bounds, lambda b: b <= key))
        block = count(F.array(*[F.lit(b[0]) for b in blocks]))
        part = F.when(block == 0, 0).otherwise((block - 1) * step + count(F.get(F.array(*[F.array(*map(F.lit, b)) for b in blocks]), F.greatest(block - 1, F.lit(0)))))
    docs = docs.withColumn("part", part)
    heads = [(r["part"], r["id"]) for r in docs.groupBy("part").agg(F.min(F.coalesce("id", F.lit(-(1 << 63)))).alias("id")).orderBy("part").collect()]
    if not heads:
        return docs.select("part", F.lit(False).alias("extra"), "id", "text")
    to = {key: heads[i - 1][0] for i, (_, key) in enumerate(heads)}
    key = F.coalesce("id", F.lit(-(1 << 63)))
    moved = docs.where(key.isin([k for _, k in heads])).withColumn("part", F.create_map(*[F.lit(x) for kv in to.items() for x in kv])[key])
    first = moved.groupBy("part", "id").agg(F.min("text").alias("text"))
    both = docs.select("part", F.lit(False).alias("extra"), "id", "text").unionByName(first.select("part", F.lit(True).alias("extra"), "id", "text"))
    return both.repartition(parts, "part").sortWithinPartitions("part", "extra", F.col("id").asc_nulls_first(), "text")


def edited_pairs(df: DataFrame, id_col: str = "doc_id", n_samples: int = N_SAMPLES, parts: int | None = None) -> DataFrame:
    """Every row with its edited text and the samples of both, and how like they are to each other and to the next row's.

    The edited text is the text whose last quarter, in code points, gives way to the beginning of the next row's. The table
    is ordered in so many parts as its texts have PART_BYTES, or as `parts` says.
    """
    if parts is None:
        size = df.agg(F.sum(F.octet_length(text_of()))).first()[0] or 0
        parts = max(1, min(MOST_PARTS, -(-size // PART_BYTES)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[int, bool, int, str]] = []
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                held += zip(*(batch.column(c).slice(i, 256).to_pylist() for c in range(4)), strict=True)
                if len(held) > 1:
                    yield work(held)
                    held = held[-1:]
        if held and not held[0][1]:
            yield work([*held, None])

    def work(rows: list) -> pa.RecordBatch:
        texts = [r[3] if r else "" for r in rows]
        pairs = [(n, r) for n, r in enumerate(rows[:-1]) if not r[1]]
        edited = []
        for n, r in pairs:
            cut = len(r[3]) // 4
            edited.append(r[3][: len(r[3]) - cut] + texts[n + 1][:cut])
        got = sign([terms_of(t) for t in [*texts, *edited]], n_samples)
        at = [n for n, _ in pairs]
        base, other = got[at], got[len(texts) :]
        return pa.RecordBatch.from_arrays(
            [
                pa.array([r[2] for _, r in pairs], pa.int64()),
                pa.array([r[3] for _, r in pairs], pa.string()),
                pa.array(edited, pa.string()),
                pa.array([x.tobytes().hex() for x in base], pa.string()),
                pa.array([x.tobytes().hex() for x in other], pa.string()),
                pa.array(likeness(base, other), pa.float64()),
                pa.array(likeness(base, got[[n + 1 for n in at]]), pa.float64()),
            ],
            ["id", "text", "edited_text", "fingerprint", "edited_fingerprint", "near_edited", "near_next"],
        )

    small_batches(df.sparkSession)
    schema = "id bigint, text string, edited_text string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    return in_order(df, id_col, parts).mapInArrow(run, schema).withColumnRenamed("id", id_col)
