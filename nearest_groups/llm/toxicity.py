"""Toxicity from two class-conditional Kneser-Ney models.

Each class, toxic and ordinary, has a model of two-word expressions in interpolated Kneser-Ney form. The count of
documents that hold an expression, discounted, backs off to its second word; the count of documents that hold the word,
discounted, to the continuation count of its five-letter beginning (in how many distinct words of the class the
beginning occurs), that to four and three letters, and the last to counts shared by both classes. What a class backs
off with is shared out as both classes together have it, so a rare expression leans on what its class has of its kind,
and a word that neither class knows says nothing. Texts are compared by length-normalised log-likelihood ratios of each word
after the one before it: the whole text, its worst 20, 5 and 2 words; beside them the words alone: the whole text, the most
telling ones. A logistic curve over these ratios, fitted on a fold with the counts of the others, gives the score; the counts that
score are those of all training folds.

Counts cover all labelled training rows and are keyed by words, beginnings and expressions themselves, in written tables: what is
gathered grows with the corpus. Every expression of either class is counted. Ratios are broadcast, 12 bytes for each word,
beginning and first word, and for each expression while there are at most GATHERED_PAIRS of them; more stay in a table that the
texts' expressions are joined with. Keys have 64 bits, which no two are likely to share. The curve is fitted on at most
calibration_rows rows.

Cases: null text counts as empty and gets the score of a text without evidence; null labels are ignored; of
several labels for one id the largest counts; without both classes among the training rows every score is the
base rate (0 without labels); repeated rows get equal scores; extra columns are ignored; an empty table gives an empty
one; very long texts are read whole; a null id is in no fold: it trains nothing and its held_out is null.
"""

from __future__ import annotations

import re
from array import array
from collections import Counter
from collections.abc import Callable, Iterable
from functools import reduce
from itertools import repeat
from math import log, log1p

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearest_groups.llm import linear
from nearest_groups.llm.common import arrow_map, bounded_sample, text_of, written

DISCOUNT = 0.75
#: Letters kept at each level from words (0: all) down.
LEVELS = (0, 5, 4, 3)
CACHE_WORDS = 400_000
WINDOWS = (20, 5, 2)
#: pair_counts asked for no other number gives expressions that so many toxic documents hold; training asks for all.
LEAST = 2
#: Expressions whose ratios are broadcast; ratios of more are joined with the texts.
GATHERED_PAIRS = 6_000_000
#: Occurrences of a first word that back off whatever followed it: a few sightings after a rare word tell little.
LEAVE = 20.0
#: A single word says no more than this, for or against: rare words of one class alone would say too much.
MOST = 6.0
TOPS = 5
LABELS_BROADCAST_ROWS = 2_000_000
_words = re.compile(r"\w+").findall


def fold_of(id_col: str) -> Column:
    return F.crc32(F.col(id_col).cast("string")) % 5


def _key(word: str, letters: int) -> int:
    """The bits of Spark's xxhash64, so that tables and texts have the same keys."""
    return xxhash.xxh64_intdigest(f"{letters}|" + (word[:letters] if letters else word), seed=42)


def labelled(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", label_col: str = "toxic") -> DataFrame:
    """(id, text, label, fold) of the rows with a label. Labels are broadcast only up to a counted number of rows."""
    known = labels.where(F.col(label_col).isNotNull()).groupBy(id_col).agg(F.max(F.col(label_col).cast("int")).alias("label"))
    known = F.broadcast(known) if labels.count() <= LABELS_BROADCAST_ROWS else known
    return docs.select(id_col, text_of().alias("text")).join(known, id_col).withColumn("fold", fold_of(id_col))


class Keys(dict):
    """word -> its key, as an unsigned number."""

    def __missing__(self, word: str) -> int:
        self[word] = key = _key(word, 0)
        return key

    def of(self, words: list[str]) -> np.ndarray:
        if len(self) >= CACHE_WORDS:
            self.clear()
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


def _pairs(keys: np.ndarray) -> np.ndarray:
    """A key for each word and the one before it."""
    return (keys[:-1] << np.uint64(21) | keys[:-1] >> np.uint64(43)) ^ keys[1:]


def _labels() -> list[Column]:
    return [F.when(F.col("label") > 0, 1).otherwise(0).alias("label"), (F.col("fold") == 1).cast("int").alias("held")]


def word_counts(rows: DataFrame) -> DataFrame:
    """(word, n0, n1, t0, t1, held ...): in how many ordinary and toxic documents each word occurs and how often; all rows count.

    held_n0 to held_t1: what of these counts is of fold 1.
    """
    names = ["n0", "n1", "t0", "t1"]
    names += ["held_" + n for n in names]

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            counts: dict[str, list[int]] = {}
            for text, label, held in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                for w, times in Counter(_words(text.lower())).items():
                    found = counts.setdefault(w, [0] * 8)
                    found[label] += 1
                    found[2 + label] += times
                    if held:
                        found[4 + label] += 1
                        found[6 + label] += times
            return pa.RecordBatch.from_arrays([pa.array(list(counts), pa.string()), *[pa.array([c[i] for c in counts.values()], pa.int64()) for i in range(8)]], ["word", *names])

        return step

    found = arrow_map(rows.select("text", *_labels()), make, "word string, " + ", ".join(f"{n} bigint" for n in names))
    return found.groupBy("word").agg(*[F.sum(n).alias(n) for n in names])


def pair_counts(rows: DataFrame, least: int = LEAST) -> DataFrame:
    """(pair, before, word, n0, n1, held_n0, held_n1): how many ordinary and toxic documents hold each expression that at least `least` toxic ones hold.

    before and word are the keys of its words. least 0: every expression of either class, as training takes them.
    """
    names = ["n0", "n1", "held_n0", "held_n1"]

    def make():
        keys = Keys()

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            found, firsts, seconds, kinds = [], [], [], []
            for text, label, held in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                own = keys.of(_words(text.lower()))
                if len(own) < 2:
                    continue
                pair, at = np.unique(_pairs(own), return_index=True)
                found.append(pair)
                firsts.append(own[at])
                seconds.append(own[at + 1])
                kinds.append(np.full(len(pair), label + 2 * held, np.int64))
            if not found:
                found, firsts, seconds, kinds = ([np.zeros(0, t)] for t in (np.uint64, np.uint64, np.uint64, np.int64))
            pair, at, back = np.unique(np.concatenate(found), return_index=True, return_inverse=True)
            n = np.bincount(back + len(pair) * np.concatenate(kinds), minlength=4 * len(pair)).reshape(4, -1)
            columns = [c[at].view(np.int64) for c in (np.concatenate(firsts), np.concatenate(seconds))]
            return pa.RecordBatch.from_arrays([pa.array(c) for c in (*columns, n[0] + n[2], n[1] + n[3], n[2], n[3])], ["before", "word", *names])

        return step

    found = arrow_map(rows.select("text", *_labels()), make, "before bigint, word bigint, " + ", ".join(f"{n} bigint" for n in names))
    found = found.groupBy("before", "word").agg(*[F.sum(n).alias(n) for n in names]).where(F.col("n1") >= least)
    turned = F.call_function("shiftleft", F.col("before"), F.lit(21)).bitwiseOR(F.call_function("shiftrightunsigned", F.col("before"), F.lit(43)))
    return found.select(turned.bitwiseXOR(F.col("word")).alias("pair"), "before", "word", *names)


def _find(keys: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places in sorted keys, and whether the wanted key is there."""
    if not len(keys):
        return np.zeros(len(wanted), np.int64), np.zeros(len(wanted), bool)
    at = np.minimum(keys.searchsorted(wanted), len(keys) - 1)
    return at, keys[at] == wanted


def ratios(counts: DataFrame) -> tuple[DataFrame, float, DataFrame]:
    """(key, ratio) of every word and beginning that counts hold, the ratio of a word without a known beginning, and (word, x0, x1).

    A ratio is log P(word | toxic) - log P(word | ordinary); that of a beginning is for the words that have none of
    their own; x0 and x1 are a word's probabilities in the classes. counts: (word, n0, n1), of which no word is counted for neither class.
    """
    kinds = [counts.select("word", F.col("n0").alias("c0"), F.col("n1").alias("c1"))]
    for letters in LEVELS[1:]:
        beginning = F.substring("word", 1, letters).alias("word")
        kinds.append(counts.groupBy(beginning).agg(F.count_if(F.col("n0") > 0).alias("c0"), F.count_if(F.col("n1") > 0).alias("c1")))
    sums = [F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("c0", "c1")]
    sizes = [k.agg(*sums, F.count_if(F.col("c0") > 0).alias("d0"), F.count_if(F.col("c1") > 0).alias("d1"), F.count("*").alias("kinds")).first() for k in kinds]
    back = [[DISCOUNT * z[f"d{c}"] / z[f"c{c}"] if z[f"c{c}"] else 1.0 for c in (0, 1)] for z in sizes]
    unknown = np.cumsum([0.0] + [log(b[1] / b[0]) for b in back])  # what the levels above tell by not knowing
    lower, found = None, []
    for i in range(len(LEVELS) - 1, -1, -1):
        z = sizes[i]
        share = (F.col("c0") + F.col("c1") + 0.5) / float(z["c0"] + z["c1"] + 0.5 * (z["kinds"] + 1))
        rows = kinds[i].withColumn("share", share)
        if lower is None:
            rows = rows.withColumn("x0", F.col("share")).withColumn("x1", F.col("share"))
        else:  # the beginning's mass goes to its words as both classes share them out
            rows = rows.withColumn("beginning", F.substring("word", 1, LEVELS[i + 1])).join(lower, "beginning")
            rows = rows.withColumn("x0", F.col("x0") * F.col("share") / F.col("under")).withColumn("x1", F.col("x1") * F.col("share") / F.col("under"))
        own = [F.greatest(F.col(f"c{c}") - DISCOUNT, F.lit(0.0)) / float(max(1, z[f"c{c}"])) + back[i][c] * F.col(f"x{c}") for c in (0, 1)]
        rows = rows.select("word", "share", own[0].alias("x0"), own[1].alias("x1"))
        rows = written(rows) if i else rows
        found.append(rows.select(F.xxhash64(F.concat(F.lit(f"{LEVELS[i]}|"), "word")).alias("key"), (F.log(F.col("x1") / F.col("x0")) + float(unknown[i])).cast("float").alias("ratio")))
        lower = rows.select(F.col("word").alias("beginning"), F.col("share").alias("under"), "x0", "x1")
    return reduce(DataFrame.unionAll, found), float(unknown[-1]), rows.select("word", "x0", "x1")


def pair_ratios(counts: DataFrame, pairs: DataFrame, chances: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(key, ratio) of every expression of pairs, and (key, ratio) of its first words before all other words.

    A ratio is log P(second | first, toxic) - log P(second | first, ordinary). Before a word of no counted expression, the
    first word's ratio adds to the second's own. counts: (word, t0, t1); chances: (word, x0, x1).
    """
    key = F.xxhash64(F.concat(F.lit("0|"), "word"))
    times = counts.select(key.alias("before"), "t0", "t1")
    second = chances.select(key.alias("word"), "x0", "x1")
    own = lambda c: F.greatest(F.col(f"n{c}") - DISCOUNT, F.lit(0.0))
    sums = [F.sum(x).alias(f"{name}{c}") for c in (0, 1) for name, x in (("k", own(c)), ("d", F.least(F.col(f"n{c}"), F.lit(DISCOUNT))))]
    firsts = pairs.groupBy("before").agg(*sums).join(times, "before")
    # what counted expressions were discounted by, shared out among them; what is left to all others has the uncounted ones besides
    spare = [((F.col(f"d{c}") + LEAVE) / (F.col(f"t{c}") + LEAVE)).alias(f"spare{c}") for c in (0, 1)]
    left = [(1 - F.col(f"k{c}") / (F.col(f"t{c}") + LEAVE)).alias(f"left{c}") for c in (0, 1)]
    firsts = written(firsts.select("before", "t0", "t1", *spare, *left))
    rows = pairs.join(firsts, "before").join(second, "word")
    both = (F.col("n0") + F.col("n1")) / (F.col("t0") + F.col("t1")) / ((F.col("x0") + F.col("x1")) / 2)
    chance = [own(c) / (F.col(f"t{c}") + LEAVE) + F.col(f"spare{c}") * F.col(f"x{c}") * both for c in (0, 1)]
    told = rows.select(F.col("pair").alias("key"), F.log(chance[1] / chance[0]).cast("float").alias("ratio"))
    return told, firsts.select(F.col("before").alias("key"), F.log(F.col("left1") / F.col("left0")).cast("float").alias("ratio"))


def _gathered(df: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """(key, ratio) by ascending unsigned key."""
    got = df.toArrow()
    keys, values = got.column("key").to_numpy().view(np.uint64), got.column("ratio").to_numpy()
    order = np.argsort(keys)
    return keys[order], values[order]


class Model:
    """The ratios of all counted words, beginnings and expressions by sorted 64-bit keys."""

    def __init__(self, counts: DataFrame, pairs: DataFrame | None = None):
        found, self.unknown, chances = ratios(counts)
        self.keys, self.ratios = _gathered(found)
        self.pairs, self.told = self.firsts, self.leans = np.zeros(0, np.uint64), np.zeros(0, np.float32)
        self.table: DataFrame | None = None
        if pairs is not None:
            told, firsts = pair_ratios(counts, pairs, chances)
            told = written(told)
            self.firsts, self.leans = _gathered(firsts)
            if told.count() > GATHERED_PAIRS:
                self.table = told
            else:
                self.pairs, self.told = _gathered(told)
        self.curve: tuple[np.ndarray, np.ndarray, np.ndarray] | None = None
        self.base = 0.0

    def __getstate__(self) -> dict:
        return self.__dict__ | {"table": None}  # executors get a text's expressions with its row

    def ratio(self, word: str) -> float:
        """log P(word | toxic) - log P(word | ordinary), within MOST."""
        found = self.unknown
        for letters in LEVELS:
            key = np.uint64(_key(word, letters))
            at = int(self.keys.searchsorted(key))
            if at < len(self.keys) and self.keys[at] == key:
                found = float(self.ratios[at])
                break
        return max(-MOST, min(MOST, found))

    def memory(self) -> Memory:
        return Memory(self)

    def words_of(self, words: list[str], memory: Memory, joined: tuple[np.ndarray, np.ndarray] | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Each word's ratio after the one before it, each word's own ratio, and those of the distinct words.

        joined: sorted keys and ratios of the text's counted expressions, where they are not in the model itself.
        """
        if len(memory) >= CACHE_WORDS:
            memory.forget()
        slots = np.fromiter(map(memory.get, words, repeat(-1)), np.int64, len(words))
        new = np.flatnonzero(slots < 0).tolist()
        if new:
            memory.learn(dict.fromkeys(words[i] for i in new))
            slots[new] = [memory[words[i]] for i in new]
        told = np.frombuffer(memory.ratios)
        own = told[slots]
        after = own.copy()
        known, ratios = (self.pairs, self.told) if joined is None else joined
        if len(self.firsts):
            keys = np.frombuffer(memory.keys, np.uint64)[slots]
            pairs = _pairs(keys)
            after[1:] += np.frombuffer(memory.leans)[slots[:-1]]
            likely = np.flatnonzero(memory.marks[pairs & memory.mask]) if joined is None else np.arange(len(pairs))
            at, there = _find(known, pairs[likely])
            after[1:][likely[there]] = ratios[at[there]]
            after = after.clip(-MOST, MOST)
        return after, own, told[np.unique(slots)]

    def features(self, text: str, memory: Memory, joined: tuple[np.ndarray, np.ndarray] | None = None) -> list[float]:
        words = _words(text.lower())
        if not words:
            return [0.0] * (6 + len(WINDOWS) + 1)
        after, own, distinct = self.words_of(words, memory, joined)
        total = np.concatenate([[0.0], np.cumsum(after)])
        tops = np.sort(distinct)[: -TOPS - 1 : -1].tolist()
        tops += [0.0] * (TOPS - len(tops))
        n = len(words)
        worst = [float((total[k:] - total[:-k]).max()) / k if n >= k else float(total[-1]) / k for k in WINDOWS]
        return [float(total[-1]) / n, float(own.sum()) / n, *tops[:3], sum(tops[3:]), *worst, log1p(n)]


class Memory(dict):
    """word -> its place in arrays of ratios, keys and what it tells of the word behind it; of some words, forgotten between texts."""

    def __init__(self, model: Model):
        super().__init__()
        self.model = model
        # an expression whose last bits are not marked is not counted, so most need no search
        self.mask = np.uint64((1 << min(24, 4 + len(model.pairs).bit_length())) - 1)
        self.marks = np.zeros(int(self.mask) + 1, bool)
        self.marks[model.pairs & self.mask] = True
        self.forget()

    def forget(self) -> None:
        self.clear()
        self.ratios, self.keys, self.leans = array("d"), array("Q"), array("d")

    def learn(self, words: Iterable[str]) -> None:
        """Look new words up, all at once: one by one they took most of the time of scoring."""
        new, model = list(words), self.model
        found, left = np.full(len(new), model.unknown), np.arange(len(new))
        for letters in LEVELS:
            keys = np.fromiter((_key(new[i], letters) for i in left.tolist()), np.uint64, len(left))
            own = keys if not letters else own
            at, there = _find(model.keys, keys)
            found[left[there]] = model.ratios[at[there]]
            left = left[~there]
        at, there = _find(model.firsts, own)
        leans = np.zeros(len(new))
        leans[there] = model.leans[at[there]]
        self.update(zip(new, range(len(self.ratios), len(self.ratios) + len(new)), strict=True))
        for mine, values in ((self.ratios, found.clip(-MOST, MOST)), (self.keys, own), (self.leans, leans)):
            mine.frombytes(values.tobytes())


def _with_told(rows: DataFrame, told: DataFrame) -> DataFrame:
    """rows with pairs and ratios: the counted expressions of each row's text, by joins with the table (key, ratio)."""

    def make():
        keys = Keys()

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = [np.unique(_pairs(keys.of(_words(t.lower())))).view(np.int64) for t in batch.column(1).to_pylist()]
            texts = np.repeat(batch.column(0).to_numpy(), [len(f) for f in found])
            return pa.RecordBatch.from_arrays([pa.array(texts, pa.int64()), pa.array(np.concatenate([*found, np.zeros(0, np.int64)]))], ["text_key", "key"])

        return step

    rows = rows.withColumn("text_key", F.xxhash64("text"))
    asked = arrow_map(rows.select("text_key", "text"), make, "text_key bigint, key bigint")
    own = asked.join(told, "key").groupBy("text_key").agg(F.collect_set(F.struct("key", "ratio")).alias("own"))  # equal texts once
    return rows.join(own, "text_key", "left").select(*rows.drop("text_key").columns, F.col("own.key").alias("pairs"), F.col("own.ratio").alias("ratios"))


def _mapped(rows: DataFrame, model: Model, keep: str, ends: Callable[[Model, list[list[float]]], pa.Array], name: str, kind: str) -> DataFrame:
    """(keep, name): what `ends` makes of the features of each row's text. rows: (keep, text)."""
    shared, table = rows.sparkSession.sparkContext.broadcast(model), model.table

    def make():
        model = shared.value
        memory = model.memory()

        def told(batch: pa.RecordBatch) -> Iterable[tuple[np.ndarray, np.ndarray] | None]:
            if batch.num_columns < 4:
                return repeat(None, batch.num_rows)
            pairs, ratios = batch.column(2), batch.column(3)
            own = [(np.array(p.as_py() or [], np.int64).view(np.uint64), np.array(r.as_py() or [], np.float32)) for p, r in zip(pairs, ratios, strict=True)]
            return [(p[order], r[order]) for p, r in own for order in (np.argsort(p),)]

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            got = [model.features(t, memory, j) for t, j in zip(batch.column(1).to_pylist(), told(batch), strict=True)]
            return pa.RecordBatch.from_arrays([batch.column(0), ends(model, got)], [keep, name])

        return step

    rows = rows.select(keep, "text")
    return arrow_map(rows if table is None else _with_told(rows, table), make, f"`{keep}` {rows.schema[keep].dataType.simpleString()}, {name} {kind}")


def _features(rows: DataFrame, model: Model, keep: str) -> DataFrame:
    return _mapped(rows, model, keep, lambda _, got: pa.array(got, pa.list_(pa.float64())), "features", "array<double>")


def train(rows: DataFrame, calibration_rows: int = 20_000) -> Model:
    """rows: (id, text, label, fold) with training folds 1..4.

    The curve is fitted on fold 1 by a model of folds 2..4; the model that scores has it and the counts of all four.
    """
    counts, pairs = written(word_counts(rows.where("fold > 0"))), written(pair_counts(rows.where("fold > 0"), 0))
    less = lambda names: [(F.col(n) - F.col("held_" + n)).alias(n) for n in names]
    part = counts.select("word", *less(("n0", "n1", "t0", "t1"))).where("n0 + n1 > 0")
    model = Model(part, pairs.select("pair", "before", "word", *less(("n0", "n1"))).where("n0 + n1 > 0"))
    sizes = rows.where("fold > 0").agg(F.count_if(F.col("label") <= 0).alias("n0"), F.count_if(F.col("label") > 0).alias("n1"), F.count_if(F.col("fold") == 1).alias("held")).first()
    n0, n1 = sizes["n0"], sizes["n1"]
    model.base = n1 / (n0 + n1) if n0 + n1 else 0.0
    if n0 and n1:
        held = bounded_sample(rows.where("fold = 1"), calibration_rows, sizes["held"])
        got = _features(held.select(F.col("label").cast("int").alias("label"), "text"), model, "label").collect()
        y = np.array([float(r["label"] > 0) for r in got])
        if len(y) and 0 < y.sum() < len(y):
            whole = Model(counts, pairs)
            whole.base, whole.curve = model.base, linear.fit(np.array([r["features"] for r in got]), y)
            return whole
    return model


def score(docs: DataFrame, model: Model, id_col: str = "doc_id") -> DataFrame:
    """(id, score) of every row: the whole text."""

    def ends(model: Model, got: list[list[float]]) -> pa.Array:
        return pa.array(np.full(len(got), model.base) if model.curve is None else linear.predict(np.array(got), model.curve), pa.float64())

    return _mapped(docs.select(id_col, text_of().alias("text")), model, id_col, ends, "score", "double")
