"""Quality classifier: heuristic labellers, a weak-label model by expectation-maximisation, a hashed linear scorer.

Several labellers look at a text and each says junk (1), fine (0) or nothing (2). Their votes overlap. The
label model is a two-class mixture with one table of vote shares for each labeller; expectation-maximisation
runs over the histogram of vote patterns of all documents, which has at most 3 to the number of labellers rows. A silent labeller counts for neither class.
The posterior of its pattern labels each document, and a linear scorer over hashed word shapes learns these
soft labels from at most fit_rows documents. Documents whose score says junk are rejected.

Cases: null text counts as empty; texts without words get no junk votes and are kept; if the votes are all
alike, the prior decides and all documents are kept; repeated rows get equal scores; extra columns stay (score
replaces a column quality, keep_fine leaves it as it was); very long texts are read whole; an empty table gives an empty one.
"""

from __future__ import annotations

import re
from itertools import groupby
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearest_groups.llm import linear
from nearest_groups.llm.common import arrow_map, bounded_sample, text_of

JUNK, FINE, SILENT = 1, 0, 2
LABELLERS = ("odd_signs", "shouting", "stutter", "few_words", "doubled_signs", "bare_signs")
BUCKETS = 128  # fills seven bits of a word's facts
CACHE_WORDS = 300_000
_signs = re.compile(r"[^\w\s.,;:'\"()?-]")
_double = re.compile(r"([^\w\s.-])\1")


def shape(word: str) -> str:
    """Letters, digits and signs by kind, runs shortened: 'WORLD!!' is 'X!+'."""
    kinds = ("X" if c.isupper() else "x" if c.isalpha() else "9" if c.isdigit() else c for c in word)
    return "".join(k if len(list(run)) == 1 or k in "Xx9" else k + "+" for k, run in groupby(kinds))


#: A word's signs, capitals and letters have this many bits each in its facts.
WIDTH = 18
MASK = (1 << WIDTH) - 1


def facts_of(word: str) -> tuple[int, bool, bool, int, int, int]:
    """Shape bucket, bare signs only, doubled sign, signs, capitals, letters of the whole word."""
    bucket = crc32(shape(word)[:12].encode()) % BUCKETS
    return bucket, not any(map(str.isalnum, word)), bool(_double.search(word)), len(_signs.findall(word)), sum(map(str.isupper, word)), sum(map(str.isalpha, word))


class WordFacts(dict):
    """word -> its facts packed in one number; -1 for a word that may be too long for that."""

    def __missing__(self, word: str) -> int:
        if len(self) >= CACHE_WORDS:
            self.clear()
        if len(word) > MASK:
            return -1
        if word.isalpha() and word.islower():
            self[word] = found = _PLAIN | len(word) << 9 + 2 * WIDTH
            return found
        bucket, bare, doubled, signs, capitals, letters = facts_of(word)
        self[word] = found = bucket | bare << 7 | doubled << 8 | signs << 9 | capitals << 9 + WIDTH | letters << 9 + 2 * WIDTH
        return found


_PLAIN = crc32(b"x") % BUCKETS


def look(text: str, facts: WordFacts) -> tuple[np.ndarray, tuple[float, ...], int]:
    """Shares of shape buckets, the labellers' measures and the number of words.

    Measures: signs a word, capitals, repeats, distinct words, doubled signs, bare signs.
    """
    words = text.split()
    n = len(words)
    if not n:
        return np.zeros(BUCKETS), (0.0, 0.0, 0.0, 1.0, 0.0, 0.0), 0
    got = np.fromiter(map(facts.__getitem__, words), np.int64, n)
    long = [facts_of(w) for w, x in zip(words, got.tolist(), strict=True) if x < 0] if got.min() < 0 else []
    got = got[got >= 0] if long else got
    more = np.array(long, np.int64).reshape(-1, 6).sum(0)
    total = lambda shift, mask, i: int((got >> shift & mask).sum()) + int(more[i])
    letters, capitals = total(9 + 2 * WIDTH, MASK, 5), total(9 + WIDTH, MASK, 4)
    repeats = sum(map(str.__eq__, words, words[1:])) / n
    bars = words.count("|")
    distinct = (len(set(words)) - bool(bars)) / max(1, n - bars) ** 0.9
    measures = (total(9, MASK, 3) / n, capitals / max(1, letters), repeats, distinct, total(8, 1, 2) / n, total(7, 1, 1) / n)
    shapes = np.bincount(got & 127, minlength=BUCKETS)
    if long:
        shapes = shapes + np.bincount([x[0] for x in long], minlength=BUCKETS)
    return shapes / n, measures, n


def votes(m: tuple[float, ...], n_words: int) -> tuple[int, ...]:
    """What each labeller says of the measures; short texts leave most of them silent."""
    signs, capitals, repeats, distinct, doubled, bare = m
    few = n_words < 12
    return (
        JUNK if signs > 0.25 else FINE if signs < 0.06 else SILENT,
        SILENT if few else JUNK if capitals > 0.5 else FINE if capitals < 0.12 else SILENT,
        SILENT if few else JUNK if repeats > 0.2 else FINE if repeats < 0.04 else SILENT,
        SILENT if n_words < 60 else JUNK if distinct < 0.35 else FINE if distinct > 0.8 else SILENT,
        SILENT if few else JUNK if doubled > 0.2 else FINE if doubled < 0.03 else SILENT,
        SILENT if few else JUNK if bare > 0.15 else FINE if bare < 0.03 else SILENT,
    )


def label_model(patterns: dict[tuple[int, ...], int], rounds: int = 100) -> tuple[float, np.ndarray, dict[tuple[int, ...], float]]:
    """Prior of junk, vote shares [labeller, class, fine or junk] and the posterior of junk for each pattern, by EM.

    Starts from labellers that seldom blame a fine text and find half of the junk; each share keeps a small prior count.
    """
    if not patterns:
        return 0.0, np.zeros((0, 2, 2)), {}
    keys = list(patterns)
    n = np.array([patterns[k] for k in keys], float)
    seen = np.eye(3)[np.array(keys)][:, :, :2]  # pattern, labeller, vote
    m = seen.shape[1]
    shares = np.empty((m, 2, 2))
    shares[:, 0], shares[:, 1] = (0.98, 0.02), (0.5, 0.5)
    prior = 0.1
    for _ in range(rounds):
        log = np.einsum("plv,lcv->pc", seen, np.log(shares)) + np.log([1 - prior, prior])
        post = 1 / (1 + np.exp(np.clip(log[:, 0] - log[:, 1], -60, 60)))
        weight = np.stack([n * (1 - post), n * post])
        new = np.einsum("cp,plv->lcv", weight, seen) + 0.5
        new /= new.sum(2, keepdims=True)
        done = np.abs(new - shares).max() < 1e-9
        shares, prior = new, float(np.clip((n * post).sum() / n.sum(), 1e-4, 0.5))
        if done:
            break
    return prior, shares, dict(zip(keys, post.tolist(), strict=True))


def _looked(docs: DataFrame) -> DataFrame:
    """The vote pattern of each row, as text."""

    def make():
        facts = WordFacts()

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            out = []
            for t in batch.column(0).to_pylist():
                _, measures, n = look(t, facts)
                out.append("".join(map(str, votes(measures, n))))
            return pa.RecordBatch.from_arrays([pa.array(out, pa.string())], ["pattern"])

        return step

    return arrow_map(docs.select(text_of().alias("text")), make, "pattern string")


def train(docs: DataFrame, fit_rows: int = 20_000) -> dict:
    """The label model over all documents, then the scorer on the posterior labels of a bounded sample."""
    counted = _looked(docs).groupBy("pattern").count().collect()  # at most 3^6 rows
    patterns = {tuple(map(int, r["pattern"])): r["count"] for r in counted}
    prior, shares, post = label_model(patterns)
    sample = bounded_sample(docs, fit_rows, sum(patterns.values())).select(text_of().alias("text"))

    def make():
        facts = WordFacts()

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            xs, ps = [], []
            for t in batch.column(0).to_pylist():
                x, measures, n = look(t, facts)
                xs.append(_row(x, measures).tolist())
                ps.append(post.get(votes(measures, n), prior))
            return pa.RecordBatch.from_arrays([pa.array(xs, pa.list_(pa.float32())), pa.array(ps, pa.float64())], ["x", "p"])

        return step

    got = arrow_map(sample, make, "x array<float>, p double").toArrow()
    scorer = None
    if got.num_rows:
        x = np.stack(got.column("x").to_numpy())
        scorer = linear.fit(x, got.column("p").to_numpy(), ridge=1.0)
    return {"prior": prior, "shares": shares, "posterior": post, "scorer": scorer}


def _row(shapes: np.ndarray, measures: tuple[float, ...]) -> np.ndarray:
    """Square roots of the shares, so that a few odd words weigh less than many; measures hashed by their level."""
    x = np.zeros(2 * BUCKETS, np.float32)
    x[:BUCKETS] = np.sqrt(shapes)
    for name, m in zip(LABELLERS, measures, strict=True):
        x[BUCKETS + crc32(f"{name}{min(20, int(20 * m))}".encode()) % BUCKETS] += 1
    return x


def score(docs: DataFrame, model: dict, name: str = "quality") -> DataFrame:
    """docs with a column of that name: 1 is fine, 0 is junk."""
    shared = docs.sparkSession.sparkContext.broadcast(model["scorer"])
    names = [c for c in docs.columns if c != name]
    docs = docs.select(*names)
    at = names.index("text")

    def make():
        facts, scorer = WordFacts(), shared.value

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            if scorer is None:
                out = np.ones(batch.num_rows)
            else:
                out = 1 - linear.predict(np.stack([_row(*look(t or "", facts)[:2]) for t in batch.column(at).to_pylist()]), scorer)
            return pa.RecordBatch.from_arrays([*batch.columns, pa.array(out, pa.float64())], [*names, name])

        return step

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return arrow_map(docs, make, f"{schema}, `{name}` double")


def keep_fine(docs: DataFrame, threshold: float = 0.5, fit_rows: int = 20_000) -> DataFrame:
    """The documents whose score is at least the threshold, with all their columns."""
    name = "quality"
    while name in docs.columns:
        name += "_"
    return score(docs, train(docs, fit_rows), name).where(F.col(name) >= threshold).drop(name)
