import random
from collections import Counter
from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F
from tests.llm.helpers import SCHEMA, frame, prose, rows, sha

from nearest_groups.llm import byte_dedup, common, suffixes


def brute(data, least):
    texts = [(t or "").encode() for _, t, *_ in data]
    places = Counter(t[i : i + least] for t in texts for i in range(len(t) - least + 1))
    out = Counter()
    for (d, *_), t in zip(data, texts, strict=True):
        gone = np.zeros(len(t), bool)
        for i in range(len(t) - least + 1):
            if places[t[i : i + least]] > 1:
                gone[i : i + least] = True
        runs = int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum())
        out[d, len(t), int(gone.sum()), runs, sha(np.frombuffer(t, np.uint8)[~gone].tobytes())] += 1
    return out


def found(df):
    return Counter((r["doc_id"], r["n_bytes"], r["n_removed"], len(r["removed"]), sha(bytes(r["kept"]))) for r in df.collect())


@pytest.mark.parametrize(("least", "most"), [(400, 2000), (400, 1), (40, 2)])
def test_against_brute_force(spark, least, most):
    data = [r for r in rows() if r[0] != 8] + [(200, "ab" * 700, "en", "s", 1), (201, "xyz " + "ab" * 300 + prose(5, 40), "en", "s", 1), (202, "é" * 500, "en", "s", 1)]
    assert found(byte_dedup.remove_repeats(frame(spark, data), least, group_pieces=most)) == brute(data, least)


def test_long_texts_in_parts(spark, monkeypatch):
    monkeypatch.setattr(byte_dedup, "PART_BYTES", 700)
    data = [(1, prose(1, 500) + prose(2, 400), "en", "s", 1), (2, prose(3, 300) + prose(2, 400)[50:1500], "en", "s", 1)]
    want = brute(data, 100)
    got = Counter()
    windows = {}
    for d, t, *_ in data:
        b = np.frombuffer(t.encode(), np.uint8)
        anchor, first, last, lead = byte_dedup.runs(b, 100)
        assert (first[1:] == last[:-1] + 1).all() and first[0] == 0 and last[-1] == len(b) - 100
        windows[d] = len(first)
    got = found(byte_dedup.remove_repeats(frame(spark, data), 100))
    assert got == want


def test_regular_texts(spark):
    """Words that every polynomial modulo a power of two takes for equal, and ones of a short period."""
    bits = [bin(i).count("1") % 2 for i in range(1024)]
    word = lambda a, b, n: "".join((a, b)[x] for x in bits[:n])
    texts = [word("z", "x", 512), word("x", "z", 512), word("a", "b", 1024), word("b", "a", 1024), word("z", "x", 1024), "ab" * 300, "ba" * 300 + "c", "\0" * 450]
    data = [(i, t, "en", "s", 1) for i, t in enumerate(texts)]
    for most in (2000, 1):
        assert found(byte_dedup.remove_repeats(frame(spark, data), group_pieces=most)) == brute(data, 400)


def test_one_anchor_in_very_many_pieces(spark):
    """Passages of 390 and 450 bytes in texts that all differ: their anchors stand in as many pieces as there are texts."""
    short, long = prose(1, 120).replace("\n", " ")[:390], prose(2, 140).replace("\n", " ")[:450]
    data = [(i, prose(1000 + i, 12) + short + prose(3000 + i, 15) + (long if i % 3 else long[:410]) + prose(5000 + i, 12), "en", "s", 1) for i in range(240)]
    assert found(byte_dedup.remove_repeats(frame(spark, data), group_pieces=20)) == brute(data, 400)


def test_texts_meet_their_runs_once(spark, monkeypatch):
    """Long groups took a second shuffle of all texts, so disk grew by more than the input."""
    calls, own = [], byte_dedup._pieces_of
    monkeypatch.setattr(byte_dedup, "_pieces_of", lambda *args: calls.append(1) or own(*args))
    short = prose(1, 120).replace("\n", " ")[:390]
    data = [(i, prose(1000 + i, 40) + short + prose(3000 + i, 40) + prose(i // 2, 90), "en", "s", 1) for i in range(12)]
    assert found(byte_dedup.remove_repeats(frame(spark, data), group_pieces=3)) == brute(data, 400)
    assert len(calls) == 1


def test_shuffle_files_go_with_their_query(spark):
    before = set(shuffle_files(spark))
    table = common.written(spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count())
    assert set(shuffle_files(spark)) <= before
    assert len(table.collect()) == 7


def shuffle_files(spark):
    for folder in spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirsString():
        yield from Path(folder).glob("*/shuffle_*")


def test_empty_table(spark):
    assert byte_dedup.remove_repeats(spark.createDataFrame([], SCHEMA)).count() == 0


def test_suffix_sort_orders_like_bytes():
    r = random.Random(1)
    pieces = [bytes(r.choice(b"ab") for _ in range(60)) for _ in range(12)]
    pieces += [pieces[0][:30] + pieces[1][:30], pieces[2]]
    p = suffixes.Pieces(pieces)
    piece = np.repeat(np.arange(len(pieces)), 40)
    start = np.tile(np.arange(40), len(pieces))
    group = start % 3
    order = suffixes.sort_suffixes(p, group, piece, start, 20)
    text = [pieces[i][s : s + 20] for i, s in zip(piece, start, strict=True)]
    assert order.tolist() == sorted(range(len(text)), key=lambda i: (group[i], text[i], i))
    twice = Counter(zip(group.tolist(), text, strict=True))
    assert suffixes.repeated(p, group, piece, start, 20).tolist() == [twice[g, t] > 1 for g, t in zip(group.tolist(), text, strict=True)]


def test_collisions_are_settled_by_bytes(monkeypatch):
    """With hashes that all agree, only verification can tell suffixes apart."""
    pieces = suffixes.Pieces([b"aaaa", b"aaab", b"aaaa"])
    monkeypatch.setattr(suffixes.Pieces, "head", lambda self, piece, start, n: np.zeros(len(piece), np.uint64))
    got = suffixes.repeated(pieces, np.zeros(3, int), np.arange(3), np.zeros(3, int), 4)
    assert got.tolist() == [True, False, True]
