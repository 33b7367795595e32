"""Removal of byte strings that repeat anywhere in the corpus, found by hash-compared suffix sorting.

A string of `least` bytes that starts at two places makes both places' bytes go. The search is exact:

1. Anchors. Of the K-byte strings inside a window of `least` bytes, the one of least hash (the leftmost of equals)
   is the window's anchor. Equal windows have equal anchors at equal offsets, so only windows of one anchor string
   need comparing. Windows that follow one another and share their anchor form a run; the bytes that its windows
   span are its piece.
2. Equal pieces (128 bits of BLAKE2 over the very bytes) are one suffix class: where a piece stands at two places, all
   its windows repeat, and one of them goes on to the sort, so that the sort sees distinct pieces only.
3. Suffix sort. The windows of an anchor's pieces are suffixes of these pieces; those of one offset are ordered by
   mergesort with hash comparisons (suffixes.py), and neighbours with `least` common bytes, verified, repeat.
4. A group of more than `group_pieces` pieces would be long work for one task. It is dealt out more finely before the
   same sort: its windows are halved by their anchor's offset, and each half is grouped by the bytes (again by digest)
   that all windows of the half share, which are the more the narrower the half is. Equal halves are one class as in
   step 2. Halving goes on while groups are long; at the end a half is a single window and all of its group are equal.
5. Repeated windows become ranges of a text; the bytes that ranges cover are removed. Equal texts repeat whole.

Anchor hashes only bring pieces together, so their collisions cost time and no exactness. Texts are known by 128 bits
of SHA-256, pieces and shared bytes by 128 bits of BLAKE2; suffix neighbours are verified byte by byte. A text's
ranges are gathered with the text; runs and pieces are only aggregated.

Cases: null text counts as empty; texts under `least` bytes lose nothing; repeated rows are copies and lose all
if long enough; null ids are kept; extra columns are ignored; empty tables give empty tables. Very long texts are cut
into runs in overlapping parts of PART_BYTES, so memory does not grow with them beyond the text itself.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearest_groups.llm.common import forget, small_batches, text_of, written
from nearest_groups.llm.suffixes import LETTERS, Pieces, repeated

LEAST = 400
#: Share of a window that its anchor string takes: longer anchors mean shorter runs but more of them.
ANCHOR_SHARE = 0.5
#: Pieces of one group that one task sorts; more are dealt out more finely.
GROUP_PIECES = 2000
#: Texts are hashed in parts of so many window starts; parts overlap by a window.
PART_BYTES = 1 << 20
BLOCK_PIECES = 2000
_BASE = np.uint64(0x9E3779B97F4A7C15)
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_PIECE = "x binary, first int, lead int, piece binary"


def mix(z: np.ndarray) -> np.ndarray:
    z = (z ^ (z >> np.uint64(30))) * _M1
    z = (z ^ (z >> np.uint64(27))) * _M2
    return z ^ (z >> np.uint64(31))


class _Wrapping:
    """Powers of an odd base and of its inverse modulo 2^64, for anchor hashes."""

    up = down = np.ones(1, np.uint64)

    @classmethod
    def get(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls.up) < n:
            inverse = np.uint64(pow(int(_BASE), -1, 1 << 64))
            cls.up, cls.down = (np.concatenate([[np.uint64(1)], np.cumprod(np.full(n - 1, b))]) for b in (_BASE, inverse))
        return cls.up[:n], cls.down[:n]


def anchor_hashes(part: np.ndarray, k: int) -> np.ndarray:
    """A hash of every k-byte string of the part, whatever its place."""
    up, down = _Wrapping.get(len(part))
    prefix = np.zeros(len(part) + 1, np.uint64)
    np.cumsum(LETTERS[part] * up, out=prefix[1:])
    return mix((prefix[k:] - prefix[:-k]) * down[: len(part) - k + 1])


def text_key(text: Column) -> Column:
    """128 bits of SHA-256."""
    return F.substring(F.unhex(F.sha2(text, 256)), 1, 16)


def digest(data: bytes | memoryview) -> bytes:
    return blake2b(data, digest_size=16).digest()


def runs(data: np.ndarray, least: int = LEAST) -> tuple[np.ndarray, ...]:
    """(anchor hash, first window, last window, anchor's place after the first window) of each run."""
    k = max(1, int(least * ANCHOR_SHARE))
    width, out = least - k + 1, []
    for begin in range(0, max(0, len(data) - least + 1), PART_BYTES):
        part = data[begin : begin + PART_BYTES + least - 1]
        starts, windows = len(part) - k + 1, len(part) - least + 1
        anchor = anchor_hashes(part, k)
        # order by 40 bits of the hash, then by place: the leftmost of equals
        low = np.full(-(-starts // width) * width, np.uint64(0xFFFFFFFFFFFFFFFF))
        low[:starts] = (anchor >> np.uint64(24) << np.uint64(24)) | np.arange(starts, dtype=np.uint64)
        low = low.reshape(-1, width)
        ahead = np.minimum.accumulate(low, 1).ravel()
        behind = np.minimum.accumulate(low[:, ::-1], 1)[:, ::-1].ravel()
        at = (np.minimum(behind[:windows], ahead[width - 1 : width - 1 + windows]) & np.uint64((1 << 24) - 1)).astype(np.int64)
        first = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
        last = np.concatenate([first[1:], [windows]]) - 1
        at = at[first]
        out.append((anchor[at], first + begin, last + begin, at - first))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True)) if out else tuple(np.zeros(0, np.int64) for _ in range(4))


def _batches(columns: list[list], kinds: list[pa.DataType], names: list[str]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names)


def _runs_table(docs: DataFrame, least: int) -> DataFrame:
    """(x, anchor, piece's digest, first, last, lead) of each run of each text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 50):
                part = batch.slice(i, 50)
                keys, spans, found = [], [], []
                for x, t in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                    data = t.encode("utf-8")
                    got = runs(np.frombuffer(data, np.uint8), least)
                    view = memoryview(data)
                    keys += [x] * len(got[0])
                    spans += [digest(view[a:b]) for a, b in zip(got[1].tolist(), (got[2] + least).tolist(), strict=True)]
                    found.append(got)
                columns = [np.concatenate(c) for c in zip(*found, strict=True)]
                numbers = [pa.array(c.astype(k)) for c, k in zip(columns, (np.int64, np.int32, np.int32, np.int32), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.binary()), numbers[0], pa.array(spans, pa.binary()), *numbers[1:]], ["x", "anchor", "span", "first", "last", "lead"])

    return docs.where(F.octet_length("text") >= least).select("x", "text").mapInArrow(run, "x binary, anchor bigint, span binary, first int, last int, lead int")


def _pieces_of(docs: DataFrame, wanted: DataFrame, least: int) -> DataFrame:
    """(long, key, span, whole, x, first, lead, piece) of the wanted runs: the bytes that their windows span."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 50):
                part = batch.slice(i, 50)
                rows = []
                for x, t, want in zip(*(part.column(c).to_pylist() for c in range(3)), strict=True):
                    data = t.encode("utf-8")
                    rows += [(w["long"], w["anchor"].to_bytes(8, "big", signed=True), w["span"], w["whole"], x, w["first"], w["lead"], data[w["first"] : w["last"] + least]) for w in want]
                columns = list(zip(*rows, strict=True)) or [[]] * 8
                yield _batches(columns, [pa.bool_(), pa.binary(), pa.binary(), pa.bool_(), pa.binary(), pa.int32(), pa.int32(), pa.binary()], ["long", "key", "span", "whole", "x", "first", "lead", "piece"])

    per_text = wanted.groupBy("x").agg(F.collect_list(F.struct("long", "anchor", "span", "whole", "first", "last", "lead")).alias("want"))
    both = docs.join(per_text.hint("shuffle_hash"), "x").select("x", "text", "want")
    return both.mapInArrow(run, f"long boolean, key binary, span binary, whole boolean, {_PIECE}")


def _sorted_ranges(pieces: DataFrame, least: int, parts: int) -> DataFrame:
    """(x, first, last) of repeated windows, by suffix sort within each key and offset of the anchor."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if len(held) >= BLOCK_PIECES and row[0] != held[-1][0]:
                    yield work(held)
                    held = []
                if not held or row[:2] != held[-1][:2]:  # copies of one text bring a piece again
                    held.append(row)
        if held:
            yield work(held)

    def work(rows: list[tuple]) -> pa.RecordBatch:
        pieces = Pieces([r[6] for r in rows])
        count = np.array([len(r[6]) - least + 1 for r in rows])
        piece = np.repeat(np.arange(len(rows)), count)
        start = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
        number = {k: n for n, k in enumerate(dict.fromkeys(r[0] for r in rows))}
        key = np.array([number[r[0]] for r in rows])
        group = key[piece] * (2 * least) + (np.array([r[5] for r in rows])[piece] - start)
        hit = repeated(pieces, group, piece, start, least)
        hit &= ~np.array([r[2] for r in rows])[piece]  # pieces at two places are told as a whole
        edge = np.diff(np.concatenate([[0], hit.astype(np.int8), [0]]))
        new = np.zeros(len(hit) + 1, bool)
        new[np.cumsum(count) - count] = True  # a range ends with its piece
        opened = np.flatnonzero(hit & ((edge[:-1] == 1) | new[:-1]))
        closed = np.flatnonzero(hit & ((edge[1:] == -1) | np.concatenate([new[1:-1], [True]])))
        own = piece[opened]
        first = np.array([r[4] for r in rows], np.int64)[own]
        return _batches([[rows[i][3] for i in own.tolist()], first + start[opened], first + start[closed]], [pa.binary(), pa.int64(), pa.int64()], ["x", "first", "last"])

    small_batches(pieces.sparkSession)
    dealt = pieces.repartition(parts, "key").sortWithinPartitions("key", "span")
    return dealt.mapInArrow(run, "x binary, first bigint, last bigint")


def _halved(pieces: DataFrame, least: int) -> DataFrame:
    """Pieces cut in two by the offset low..high of the anchor in a window; the new key adds the bytes that all windows of a half share."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 500):
                rows = []
                for key, whole, low, high, x, first, lead, piece in zip(*(c.to_pylist() for c in batch.slice(i, 500).columns), strict=True):
                    middle = (low + high) // 2
                    for side, (a, b) in enumerate(((low, middle), (middle + 1, high))):
                        begin, end = max(0, lead - b), min(len(piece) - least, lead - a)
                        if a <= b and begin <= end:
                            part = piece[begin : end + least]
                            rows.append((digest(key + bytes([side]) + piece[lead - a : lead - b + least]), digest(part), whole, a, b, x, first + begin, lead - begin, part))
                columns = list(zip(*rows, strict=True)) or [[]] * 9
                yield _batches(columns, [pa.binary(), pa.binary(), pa.bool_(), pa.int32(), pa.int32(), pa.binary(), pa.int32(), pa.int32(), pa.binary()], ["key", "span", "whole", "low", "high", "x", "first", "lead", "piece"])

    small_batches(pieces.sparkSession)
    return pieces.select("key", "whole", "low", "high", "x", "first", "lead", "piece").mapInArrow(run, f"key binary, span binary, whole boolean, low int, high int, {_PIECE}")


def _dealt_ranges(pieces: DataFrame, least: int, group_pieces: int, parts: int) -> DataFrame:
    """Ranges of long groups, a written table: halved until no group has more than group_pieces pieces, then sorted like the others.

    A half whose offsets are one number is a single window: all of its group are equal, so halving ends by itself.
    """
    out, made = [], []
    rows = pieces.withColumns({"low": F.lit(0), "high": F.lit(least - max(1, int(least * ANCHOR_SHARE)))})
    while rows is not None:
        halves = written(_halved(rows, least))
        place = F.struct("x", "first")
        reps = halves.groupBy("key", "span").agg(F.min(place).alias("one"), F.max(place).alias("other"), F.max("whole").alias("told"), F.min_by(F.struct("low", "high", "x", "first", "lead", "piece"), place).alias("r"))
        reps = written(reps.select("key", "span", (F.col("told") | (F.col("one") != F.col("other"))).alias("whole"), "r.*"))
        twice = written(reps.where("whole").select("key", "span"))
        told = halves.where("not whole").join(twice, ["key", "span"])
        out.append(told.select("x", F.col("first").cast("bigint"), (F.col("first") + F.octet_length("piece") - least).cast("bigint").alias("last")))
        sizes = written(reps.groupBy("key").agg(F.count("*").alias("n")).where("n > 1"))
        out.append(_sorted_ranges(reps.join(sizes.where(f"n <= {group_pieces}").select("key"), "key").select("key", "span", "whole", "x", "first", "lead", "piece"), least, parts))
        long = sizes.where(f"n > {group_pieces}").select("key")
        made += [halves, reps, twice, sizes]
        rows = reps.join(long, "key") if long.limit(1).count() else None
    found = written(reduce(DataFrame.unionByName, out))
    forget(*made)
    return found


def repeated_ranges(docs: DataFrame, least: int = LEAST, group_pieces: int = GROUP_PIECES) -> DataFrame:
    """(x, first, last), a written table: windows of texts, known by their digest x, that start anywhere else too. docs: (x, text)."""
    small_batches(docs.sparkSession)
    copies = docs.groupBy("x").agg(F.count("*").alias("n"), F.max(F.octet_length("text")).cast("bigint").alias("size")).where(f"n > 1 and size >= {least}")
    copies = copies.select("x", F.lit(0).cast("bigint").alias("first"), (F.col("size") - least).alias("last"))
    every = written(_runs_table(docs, least))
    twice = written(every.groupBy("anchor").agg(F.count("*").alias("n")).where("n > 1").select("anchor"))
    found = written(every.join(twice, "anchor"))  # both sides are plain shuffles, so a hot anchor is split
    forget(every, twice)
    place = F.struct("x", "first", "last", "lead")
    spans = found.groupBy("anchor", "span").agg(F.min(place).alias("one"), F.max(place).alias("other"))
    spans = written(spans.select("anchor", "span", "one.*", (F.col("one") != F.col("other")).alias("whole")))
    twice = written(spans.where("whole").select("anchor", "span"))
    whole = found.join(twice, ["anchor", "span"]).select("x", F.col("first").cast("bigint"), F.col("last").cast("bigint")).distinct()
    mixed = written(spans.groupBy("anchor").agg(F.count("*").alias("n"), F.min("whole").alias("all_whole")).where("n > 1 and not all_whole").select("anchor", (F.col("n") > group_pieces).alias("long")))
    wanted = written(spans.join(mixed, "anchor"))
    n_wanted, n_long = wanted.agg(F.count("*"), F.coalesce(F.sum(F.col("long").cast("bigint")), F.lit(0))).first()
    parts = max(8, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), n_wanted // 20_000)
    pieces = written(_pieces_of(docs, wanted, least))  # the texts are shuffled once for pieces of short and long groups
    forget(spans, mixed, wanted)
    ranges = copies.unionByName(whole).unionByName(_sorted_ranges(pieces.where("not long").drop("long"), least, parts))
    more = _dealt_ranges(pieces.where("long").drop("long"), least, group_pieces, parts) if n_long else None
    ranges = written(ranges if more is None else ranges.unionByName(more))
    forget(found, twice, pieces, *([more] if more is not None else []))
    return ranges


def remove_repeats(df: DataFrame, least: int = LEAST, id_col: str = "doc_id", text_col: str = "text", group_pieces: int = GROUP_PIECES) -> DataFrame:
    """(id, n_bytes, n_removed, removed array<struct<start, end>> in bytes, kept binary) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 100):
                part = batch.slice(i, 100)
                sizes, gone, spans, kept = [], [], [], []
                for t, ranges in zip(part.column(1).to_pylist(), part.column(2).to_pylist(), strict=True):
                    data = t.encode("utf-8")
                    merged: list[list[int]] = []
                    for r in sorted((r["first"], r["last"]) for r in ranges or ()):
                        if merged and r[0] <= merged[-1][1]:
                            merged[-1][1] = max(merged[-1][1], r[1] + least)
                        else:
                            merged.append([r[0], r[1] + least])
                    sizes.append(len(data))
                    gone.append(sum(b - a for a, b in merged))
                    spans.append([{"start": a, "end": b} for a, b in merged])
                    kept.append(b"".join(data[a:b] for a, b in zip([0, *[m[1] for m in merged]], [*[m[0] for m in merged], len(data)], strict=True)))
                kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sizes, pa.int64()), pa.array(gone, pa.int64()), pa.array(spans, kind), pa.array(kept, pa.binary())], [id_col, "n_bytes", "n_removed", "removed", "kept"])

    docs = df.select(F.col(id_col), text_of(text_col).alias("text")).withColumn("x", text_key(F.col("text")))
    ranges = repeated_ranges(docs.select("x", "text"), least, group_pieces).distinct()
    per_text = ranges.groupBy("x").agg(F.collect_list(F.struct("first", "last")).alias("ranges"))
    both = docs.join(per_text.hint("shuffle_hash"), "x", "left").select(id_col, "text", "ranges")
    kind = df.schema[id_col].dataType.simpleString()
    return both.mapInArrow(run, f"`{id_col}` {kind}, n_bytes bigint, n_removed bigint, removed array<struct<start:bigint,end:bigint>>, kept binary")
