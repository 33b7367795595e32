"""Small fixtures and brute-force versions for the corpus operators."""

from __future__ import annotations

import hashlib
import random

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"
WORDS = [a + b for a in ("ka", "lo", "mi", "ne", "ru", "so", "ti", "vu") for b in ("ban", "der", "fol", "gim", "hut", "jas")]


def prose(seed: int, n: int, per_line: int = 12) -> str:
    r = random.Random(seed)
    words = [r.choice(WORDS) for _ in range(n)]
    return "\n".join(" ".join(words[i : i + per_line]) + "." for i in range(0, n, per_line))


def edited(text: str, seed: int, changes: int) -> str:
    r, words = random.Random(seed), text.split(" ")
    for _ in range(changes):
        words[r.randrange(len(words))] = f"edit{r.randrange(10**6)}"
    return " ".join(words)


def rows() -> list[tuple]:
    """Nulls in every column, empty and long texts, exact and near copies, repeated rows, shared lines."""
    base = prose(1, 300)
    out = [
        (1, base, "en", "src0", 1),
        (2, base, "en", "src1", 1),
        (3, edited(base, 2, 6), "de", "src1", 1),
        (4, edited(base, 3, 120), "de", "src2", 1),
        (5, None, None, None, None),
        (6, "", "en", "src0", 0),
        (7, " \n\t ", "en", "src0", 4),
        (8, prose(8, 30_000), "fr", "src3", 1),
        (9, "one", "fr", None, 3),
        (9, "one", "fr", None, 3),
        (None, prose(10, 80), None, "src4", 1),
        (11, "Ünïcödé ΣΑΣ ß — “quotes” 漢字 🙂 é", "es", "src0", 1),
        (12, prose(12, 90) + "\n" + prose(1, 300)[:600] + "\n" + prose(13, 90), "es", "src5", 1),
    ]
    out += [(20 + i, prose(100 + i, 120) + "\nall rights reserved by the makers\n" + prose(200 + i, 60), "en", f"src{i % 8}", 1) for i in range(24)]
    out += [(60 + i, edited(base, 300 + i, 4), "en", "src0", 1) for i in range(40)]
    return out


def frame(spark, data=None, extra: bool = True):
    df = spark.createDataFrame(rows() if data is None else data, SCHEMA)
    if extra:  # extra columns, with names that operators use inside
        df = df.selectExpr("*", "1 as id", "'z' as x", "2 as n", "3 as keys", "4 as first", "'t' as turn", "5 as line", "6 as own", "7 as gone", "8 as _doc", "9 as _text", "10 as _gone", "11 as _domain", "12 as _end", "13 as _turn", "14 as _slice", "15 as slice", "16 as `of`", "17 as whole", "18 as upper")
    return df


def sha(data: str | bytes) -> str:
    return hashlib.sha256(data.encode() if isinstance(data, str) else data).hexdigest()
