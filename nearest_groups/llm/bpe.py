"""BPE encoding and decoding with a segment tree over adjacent pair ranks.

A pre-token is a row of symbols. Each leaf of a segment tree holds the rank of the pair that begins at that
symbol, the root the smallest (rank, position): the leftmost pair of lowest rank. A merge changes three leaves
(the pair before, the merged pair, the symbol that went), each in logarithmic time, so a pre-token of n symbols
costs O(n log n) however long it is. Merging ends when the root holds no rank.

Letters and numbers of the split pattern are the library's: what the `regex` module counts beside them (STRANGE) is taken
out of its classes. Words are remembered up to CACHE_BYTES for each Python worker, however
long they are; encoding and decoding share one worker and one vocabulary.

Cases: very long texts and words are encoded whole, one text at a time; null text counts as empty and gives no ids; special-token strings in a text become their ids, as in the
library; repeated rows give repeated results; extra columns are ignored; an empty table gives an empty table.
"""

from __future__ import annotations

import json
import re
import unicodedata
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearest_groups.llm.common import arrow_map, text_of

_NONE = 1 << 100
#: Memory for remembered words in a Python worker; less only takes longer. ENTRY_BYTES: what a dict entry takes beside the word and its ids.
CACHE_BYTES, ENTRY_BYTES = 96 << 20, 200


class RankTree:
    """Minimum over leaves. A leaf holds a rank, a payload and its position in one number, so that ties go to the leftmost."""

    def __init__(self, ranks: list[int | None]):
        self.width = width = 1 << max(0, (len(ranks) - 1).bit_length())
        self.tree = tree = [_NONE] * (2 * width)
        for i, rank in enumerate(ranks):
            if rank is not None:
                tree[width + i] = rank << 32 | i
        for i in range(width - 1, 0, -1):
            a, b = tree[2 * i], tree[2 * i + 1]
            tree[i] = a if a < b else b

    def best(self) -> int:
        """Position of the leftmost lowest rank, or -1."""
        return -1 if self.tree[1] == _NONE else self.tree[1] & 0xFFFFFFFF

    def put(self, i: int, rank: int | None) -> None:
        tree, at = self.tree, self.width + i
        low = tree[at] = _NONE if rank is None else rank << 32 | i
        while at > 1:
            other = tree[at ^ 1]
            if other < low:
                low = other
            at >>= 1
            if tree[at] == low:
                return
            tree[at] = low


def byte_letters() -> list[str]:
    """The printable letter that byte-level vocabularies use for each byte."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letters, extra = {b: chr(b) for b in plain}, 256
    for b in range(256):
        if b not in letters:
            letters[b], extra = chr(extra), extra + 1
    return [letters[b] for b in range(256)]


# Ranges of code points that the `regex` module counts as letters or numbers and the library does not.
STRANGE = (
    (0x558, 0x558), (0x58B, 0x58C), (0x88F, 0x88F), (0xC5C, 0xC5C), (0xCDC, 0xCDC), (0x208F, 0x208F), (0x209D, 0x209F), (0xA7CE, 0xA7CF),
    (0xA7D2, 0xA7D2), (0xA7D4, 0xA7D4), (0xA7DD, 0xA7DD), (0xA7E2, 0xA7E2), (0xA7F1, 0xA7F1), (0xAB6C, 0xAB6D), (0x107BB, 0x107BF),
    (0x10940, 0x10959), (0x10EC5, 0x10EC7), (0x10ED9, 0x10EEE), (0x11B0A, 0x11B0A), (0x11DB0, 0x11DDB), (0x11DE0, 0x11DE9), (0x11DF1, 0x11DF1),
    (0x1246F, 0x1246F), (0x12475, 0x1247F), (0x12550, 0x12686), (0x16EA0, 0x16EB8), (0x16EBB, 0x16ED3), (0x16FF2, 0x16FF6), (0x187F8, 0x187FF),
    (0x18CD6, 0x18CDA), (0x18D09, 0x18D20), (0x18D80, 0x18DF2), (0x18E00, 0x19191), (0x191A0, 0x191D2), (0x1B123, 0x1B128), (0x1B168, 0x1B168),
    (0x1D6A6, 0x1D6A6), (0x1DF1F, 0x1DF24), (0x1DF2B, 0x1DF81), (0x1DF90, 0x1DF96), (0x1DFCD, 0x1DFFF), (0x1E6C0, 0x1E6DE), (0x1E6E0, 0x1E6E2),
    (0x1E6E4, 0x1E6E5), (0x1E6E7, 0x1E6ED), (0x1E6F0, 0x1E6F4), (0x1E6FE, 0x1E6FF), (0x2B73A, 0x2B73F), (0x2B81E, 0x2B81E), (0x2CEA2, 0x2CEAD),
    (0x323B0, 0x33479), (0x3D000, 0x3FC3F),
)


# Capitals of recent years that the library lower-cases and Python does not, as (first, last, distance to the small letter).
CAPITALS = (
    (0x1C89, 0x1C89, 1), (0xA7CB, 0xA7CB, 0x264 - 0xA7CB), (0xA7CC, 0xA7CC, 1), (0xA7CE, 0xA7CE, 1), (0xA7D2, 0xA7D2, 1), (0xA7D4, 0xA7D4, 1),
    (0xA7DA, 0xA7DA, 1), (0xA7DC, 0xA7DC, 0x19B - 0xA7DC), (0x10D50, 0x10D65, 0x20), (0x16EA0, 0x16EB8, 0x1B),
)
_SMALL = {c: c + by for a, b, by in CAPITALS for c in range(a, b + 1)}


class Memory(dict):
    """word -> its ids as 32-bit integers; starts anew when the words and ids would take more than `most` bytes."""

    def __init__(self, make: Callable[[str], list[int]], most: int):
        super().__init__()
        self.make, self.most, self.taken = make, most, 0

    def __missing__(self, key: str) -> bytes:
        found = np.array(self.make(key), np.int32).tobytes()
        self.taken += ENTRY_BYTES + len(key) + len(found)
        if self.taken > self.most:
            self.clear()
            self.taken = 0
        if len(found) < self.most >> 8:
            self[key] = found
        return found


class WordBpe:
    """Encoder and decoder for a tokenizers file of the kind: normaliser, pattern split, byte letters, BPE with word ends."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.suffix = model.get("end_of_word_suffix") or ""
        self.pair: dict[int, int] = {}  # both ids in one number -> rank and merged id in one number
        for rank, merge in enumerate(model["merges"]):
            a, b = merge if isinstance(merge, list) else merge.split(" ")
            if (a_id := self.vocab.get(a)) is not None and (b_id := self.vocab.get(b)) is not None and (ab := self.vocab.get(a + b)) is not None:
                self.pair.setdefault(a_id << 24 | b_id, rank << 24 | ab)
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        token = {i: t for t, i in self.vocab.items()} | {i: t for t, i in self.special.items()}
        self.names = np.array([token.get(i) for i in range(max(token, default=-1) + 1)], dtype=object)
        self.inner = [self.vocab.get(c) for c in byte_letters()]
        self.final = [self.vocab.get(c + self.suffix) for c in byte_letters()]
        splitter = next(p for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        pattern = splitter["pattern"]["Regex"]
        self.words = regex.compile(pattern).findall
        odd = "".join(rf"\U{a:08X}-\U{b:08X}" for a, b in STRANGE)
        self.has_strange = re.compile(f"[{chr(STRANGE[0][0])}-{chr(STRANGE[-1][1])}]").search, re.compile(f"[{odd}]").search
        self.strict_words = regex.compile("(?V1)" + regex.sub(r"\\p\{([LN])\}", rf"[\\p{{\1}}--[{odd}]]".replace(r"\U", r"\\U"), pattern)).findall
        self.cuts = regex.compile("|".join(sorted(map(regex.escape, self.special), key=len, reverse=True))) if self.special else None
        self.memory = Memory(self.encode_word, CACHE_BYTES)

    def encode_word(self, word: str) -> list[int]:
        data = word.encode("utf-8")
        ids = [self.inner[b] for b in data[:-1]]
        ids.append(self.final[data[-1]])
        if None in ids:  # letters that the vocabulary lacks are left out, as it has no unknown token
            ids = [i for i in ids if i is not None]
        n, pair = len(ids), self.pair.get
        if n < 2:
            return ids
        tree = RankTree([pair(a << 24 | b) for a, b in zip(ids, ids[1:], strict=False)])
        after, before, put, root = list(range(1, n + 1)), list(range(-1, n - 1)), tree.put, tree.tree
        while (top := root[1]) != _NONE:
            i = top & 0xFFFFFFFF
            j = after[i]
            ids[i], ids[j] = top >> 32 & 0xFFFFFF, None
            after[i] = k = after[j]
            if k < n:
                before[k] = i
                put(j, None)
                put(i, pair(ids[i] << 24 | ids[k]))
            else:
                put(i, None)
            if (h := before[i]) >= 0:
                put(h, pair(ids[h] << 24 | ids[i]))
        return [x for x in ids if x is not None]

    def _plain(self, text: str) -> list[bytes]:
        # the library lower-cases letter by letter, so a final sigma is not special
        lower = unicodedata.normalize("NFC", text).replace("Σ", "σ").lower()
        words, (high, odd) = self.words, self.has_strange
        if high(lower):  # single range: cheap for most texts
            lower = lower.translate(_SMALL)
            words = self.strict_words if odd(lower) else words
        return list(map(self.memory.__getitem__, words(lower)))

    def encode(self, text: str) -> np.ndarray:
        """Ids of the text."""
        out, at = [], 0
        for m in self.cuts.finditer(text) if self.cuts else ():
            out += self._plain(text[at : m.start()])
            out.append(np.array([self.special[m[0]]], np.int32).tobytes())
            at = m.end()
        out += self._plain(text[at:] if at else text)
        return np.frombuffer(b"".join(out), np.int32)

    def decode(self, ids: np.ndarray) -> str:
        """The file has no decoder: tokens are joined by one space, special ones included; unknown ids are left out."""
        known = ids[(ids >= 0) & (ids < len(self.names))]
        return " ".join([t for t in self.names[known].tolist() if t is not None])


_loaded: dict[str, WordBpe] = {}


def load(path: str) -> WordBpe:
    if path not in _loaded:
        _loaded[path] = WordBpe(path)
    return _loaded[path]


def _lists(found: list[np.ndarray]) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, found)]), pa.int32()), pa.array(np.concatenate(found)))


def encode_documents(df: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", decoded: bool = False) -> DataFrame:
    """Rows of df as (id_col, ids array<int>): the whole text encoded; with decoded, also what the ids decode to (string)."""

    def make():
        bpe = load(tokenizer_path)

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = [bpe.encode(text.as_py()) for text in batch.column(1)]
            out = {id_col: batch.column(0), "ids": _lists(found)}
            if decoded:
                out["decoded"] = pa.array(map(bpe.decode, found), pa.string())
            return pa.RecordBatch.from_pydict(out)

        return step

    kind = df.schema[id_col].dataType.simpleString()
    return arrow_map(df.select(F.col(id_col), text_of(text_col).alias("text")), make, f"`{id_col}` {kind}, ids array<int>" + ", decoded string" * decoded)


def decode_ids(df: DataFrame, tokenizer_path: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """Rows of df as (id_col, ids array<int>, decoded string), for ids that are stored; null ids count as none."""

    def make():
        bpe = load(tokenizer_path)

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = [np.array(x.as_py(), np.int64) for x in batch.column(1)]
            return pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(map(bpe.decode, found), pa.string())], [id_col, "ids", "decoded"])

        return step

    kind = df.schema[id_col].dataType.simpleString()
    ids = F.coalesce(F.col(ids_col).cast("array<int>"), F.array().cast("array<int>")).alias("ids")
    return arrow_map(df.select(F.col(id_col), ids), make, f"`{id_col}` {kind}, ids array<int>, decoded string")
