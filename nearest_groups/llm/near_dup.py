"""Near-duplicate classes by MinHash signatures in an LSH forest, exact on the links that it confirms.

1. Every text becomes its set of word shingles (64-bit hashes) and a signature of minima. Equal sets are one
   class at once, by the hash of the whole set; from here on one document stands for each class.
2. The forest has several trees. A tree orders the signatures by its own sequence of minima. Documents that
   share a prefix are a region; the depth adapts to it: a region of few rows is used at the least depth, larger
   ones are split by the next minima. In each region every document meets its neighbours of longest common
   prefix in the tree's order and the region's head, so the candidates are linear in the documents.
3. Candidates are confirmed on the full shingle sets, recomputed from the whole texts. Rows of regions that were split
   meet in further trees then; of these only the regions count whose rows are not yet one component: rows that their
   head's component lacks are confirmed against the head.
4. Confirmed links join classes into components. Small regions that still hold rows of different components then
   offer all pairs across components, so that no pair goes unseen just because others stood between its rows. In
   regions that stay large at the last depth, the rows that their hub's component lacks are compared with all rows
   of the hub's regions in blocks, by 32-bit shingle sets; what comes near is confirmed like the rest.
5. A component's id is its smallest document id.

Nothing is collected to the driver. A deep region of many rows is dealt out by chunks for its neighbours, and by
pairs of blocks for the comparison; all its chunks share the hub.

Cases: null text counts as empty; texts without words have an empty set and stand alone; with fewer words than
a shingle the whole sequence is the one shingle; rows of one id count as one document, whatever their texts; null ids stand alone with a null
component; extra columns are ignored; empty tables give empty results; very long texts are read whole, their minima
taken 2048 shingles at a time.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nearest_groups.llm.common import small_batches, text_of, written

TREES, DEPTHS = 20, (4, 5, 6)
HASHES = TREES * 4
#: A region of more rows than this is split by one more minimum, down to the last depth.
REGION_ROWS = 32
#: Trees of last depth that only rows of crowds use: each round deals all minima out to trees, disjoint within it.
ROUNDS = 5
NEIGHBOURS = 2
CHUNK_ROWS = 1024
BLOCK_ROWS = 400
CACHE_WORDS = 300_000
_M1, _M2, _STEP = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB), np.uint64(0x9E3779B97F4A7C15)


def _mix(z: np.ndarray) -> np.ndarray:
    z = (z ^ (z >> np.uint64(30))) * _M1
    z = (z ^ (z >> np.uint64(27))) * _M2
    return z ^ (z >> np.uint64(31))


_SEEDS = _mix(np.arange(1, HASHES + 1, dtype=np.uint64) * _STEP)
_ODD = _SEEDS | np.uint64(1)
_rng = np.random.default_rng(1)
_MORE = np.concatenate([_rng.permutation(HASHES)[: HASHES // DEPTHS[-1] * DEPTHS[-1]].reshape(-1, DEPTHS[-1]) for _ in range(ROUNDS)])


class WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) >= CACHE_WORDS:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word)
        return h


def shingles(text: str, words_each: int, hashes: WordHashes) -> np.ndarray:
    """Sorted distinct shingle hashes. Only A-Z is lower-cased, and only ASCII white space parts words."""
    words = text.encode("utf-8").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(hashes.__getitem__, words), np.uint64, len(words))
    k = words_each
    if len(h) < k:
        out = np.array([len(h)], np.uint64)
        for i in range(len(h)):
            out = _mix(out * _M1 + h[i : i + 1])
        return out
    out = np.full(len(h) - k + 1, np.uint64(k))
    for i in range(k):
        out = _mix(out * _M1 + h[i : len(h) - k + 1 + i])
    return np.unique(out)


def minima(sets: np.ndarray) -> np.ndarray:
    """HASHES 32-bit minima of one set."""
    out = np.full(HASHES, np.uint64(0xFFFFFFFFFFFFFFFF))
    for a in range(0, len(sets), 2048):
        part = sets[a : a + 2048]
        z = part[:, None] * _ODD[None, :]
        z ^= z >> np.uint64(32)
        z += _SEEDS
        z *= _M2
        out = np.minimum(out, z.min(0))
    return out >> np.uint64(32)


def tree_keys(m: np.ndarray) -> np.ndarray:
    """[tree, depth] prefix keys of one signature, 63 bits. The minima after a tree's four own are another tree's first."""
    own = m.reshape(TREES, 4)
    key = np.arange(TREES, dtype=np.uint64) + np.uint64(1)
    out = []
    for level in range(DEPTHS[-1]):
        more = own[:, level] if level < 4 else np.roll(own[:, level - 4], level - 3)
        key = _mix(key * _M1 + more)
        if level + 1 in DEPTHS:
            out.append(key >> np.uint64(1))
    return np.stack(out, 1)


def crowd_keys(m: np.ndarray) -> np.ndarray:
    """Keys of the trees for crowds, of last depth alone."""
    key = np.arange(len(_MORE), dtype=np.uint64) + np.uint64(TREES + 1)
    for level in range(DEPTHS[-1]):
        key = _mix(key * _M1 + m[_MORE[:, level]])
    return key >> np.uint64(1)


def _signed(words_each: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for batch in batches:
            for at in range(0, batch.num_rows, 250):
                part = batch.slice(at, 250)
                sizes, names, keys = [], [], []
                for t in part.column(1).to_pylist():
                    s = shingles(t, words_each, hashes)
                    sizes.append(len(s))
                    names.append(xxhash.xxh128_digest(s.tobytes()) if len(s) else None)
                    m = minima(s) if len(s) else None
                    keys.append(np.concatenate([tree_keys(m).ravel(), crowd_keys(m)]).astype(np.int64) if len(s) else None)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sizes, pa.int64()), pa.array(names, pa.binary()), pa.array(keys, pa.list_(pa.int64()))], ["id", "n_shingles", "set_name", "keys"])

    return run


def _confirmed(texts: DataFrame, pairs: DataFrame, words_each: int, percent: int) -> DataFrame:
    """The pairs (a, b) whose full sets have 100 * intersection >= percent * union. texts: (id, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        last, last_set = None, None
        for batch in batches:
            for at in range(0, batch.num_rows, 250):
                part = batch.slice(at, 250)
                keep = []
                for ta, tb in zip(part.column(2).to_pylist(), part.column(3).to_pylist(), strict=True):
                    if tb != last:
                        last, last_set = tb, shingles(tb, words_each, hashes)
                    x = shingles(ta, words_each, hashes)
                    both = len(np.intersect1d(x, last_set, assume_unique=True))
                    keep.append(100 * both >= percent * (len(x) + len(last_set) - both))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1)], ["a", "b"]).filter(pa.array(keep))

    small_batches(texts.sparkSession)
    with_a = pairs.hint("shuffle_hash").join(texts.select(F.col("id").alias("a"), F.col("text").alias("text_a")), "a")
    both = with_a.join(texts.select(F.col("id").alias("b"), F.col("text").alias("text_b")).hint("shuffle_hash"), "b")
    return both.select("a", "b", "text_a", "text_b").mapInArrow(run, "a bigint, b bigint")


#: So many links at most are joined up by one task, 16 bytes each; rounds of joins would keep the driver busy for nothing.
TASK_LINKS = 1_000_000


def _joined_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Union-find where the smallest id is the root."""
    up: dict[int, int] = {}

    def root(i: int) -> int:
        while (j := up.setdefault(i, i)) != i:
            up[i] = i = up[j]
        return i

    for batch in batches:
        for a, b in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            a, b = root(a), root(b)
            up[max(a, b)] = min(a, b)
    ids = list(up)
    for at in range(0, len(ids), 10_000):
        part = ids[at : at + 10_000]
        yield pa.RecordBatch.from_arrays([pa.array(part, pa.int64()), pa.array([root(i) for i in part], pa.int64())], ["id", "component"])


def components(links: DataFrame, max_rounds: int = 60, task_links: int = TASK_LINKS) -> DataFrame:
    """(id, component) of every id in links (a, b): the smallest id reachable.

    Few links are joined up in one task. With more, each round every id takes the least label among its own, its neighbours'
    and its label's label; path lengths halve, so rounds grow with the logarithm. A round's labels are a written table.
    """
    links = written(links.select("a", "b").where("a <> b").distinct())
    if links.count() <= task_links:
        return written(links.coalesce(1).mapInArrow(_joined_up, "id bigint, component bigint"))
    both = written(links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct())
    label = written(both.groupBy(F.col("a").alias("id")).agg(F.min("b").alias("m")).select("id", F.least("id", "m").alias("component")))
    for _ in range(max_rounds):
        near = both.join(label.select(F.col("id").alias("b"), F.col("component").alias("c")), "b").groupBy(F.col("a").alias("id")).agg(F.min("c").alias("c"))
        hooked = label.join(near, "id", "left").select("id", "component", F.least("component", "c").alias("low"))
        # the label's own id is told too, so that whole trees move at once
        told = hooked.groupBy(F.col("component").alias("id")).agg(F.min("low").alias("t"))
        moved = hooked.join(told, "id", "left").select("id", "component", F.least("low", "t").alias("low"))
        jump = moved.select(F.col("id").alias("low"), F.col("low").alias("up"))
        new = moved.join(jump, "low", "left").select("id", F.col("component").alias("was"), F.least("low", "up").alias("component"))
        new = written(new)
        changed = new.where("was <> component").limit(1).count()
        label = new.drop("was")
        if not changed:
            return label
    raise RuntimeError(f"labels still move after {max_rounds} rounds")


def near_classes(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words_each: int = 5, percent: int = 80) -> DataFrame:
    """(id, n_shingles, component_id) of each row."""
    small_batches(df.sparkSession)
    docs = df.select(F.col(id_col).cast("bigint").alias("id"), text_of(text_col).alias("text"))
    signed = written(docs.mapInArrow(_signed(words_each), "id bigint, n_shingles bigint, set_name binary, keys array<bigint>"))
    heads = written(signed.where("set_name is not null and id is not null").groupBy("set_name").agg(F.min("id").alias("head"), F.min_by("keys", "id").alias("keys")))
    links = _links(docs, heads.select(F.col("head").alias("id"), "keys"), words_each, percent)
    label = components(links)
    named = heads.select("set_name", "head").join(label.withColumnRenamed("id", "head"), "head", "left").select("set_name", F.coalesce("component", "head").alias("component"))
    return signed.select("id", "n_shingles", "set_name").join(named, "set_name", "left").select(F.col("id").alias(id_col), "n_shingles", F.coalesce("component", "id").alias("component_id"))


def _regions(signatures: DataFrame) -> DataFrame:
    """(region, n, deeper keys, id, extra, chunk): each row once a tree, in its region of adaptive depth, if that has other rows.

    A region of more than REGION_ROWS rows at the least depth is split, and a pair can be parted there; so its rows meet in
    more trees of last depth (extra), which miss a pair as seldom as all trees do at the least depth.
    """
    rows, crowd = _own_regions(signatures)
    more = _more_regions(signatures.join(crowd, "id", "left_semi").select("id", "keys", F.col("id").alias("component"), F.lit(0).alias("weight")))
    same = [F.col("region").alias(f"k{i}") for i in range(1, len(DEPTHS))]
    return rows.withColumn("extra", F.lit(False)).unionByName(more.select("region", "n", *same, "id", F.lit(0).cast("bigint").alias("chunk"), F.lit(True).alias("extra")))


def _own_regions(signatures: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(region, n, deeper keys, id, chunk) by the adaptive trees, and the ids of rows whose regions were split."""
    n = len(DEPTHS)
    rows = signatures.select("id", F.posexplode(F.transform(F.sequence(F.lit(0), F.lit(TREES - 1)), lambda t: F.slice("keys", t * n + 1, n))).alias("tree", "k"))
    rows = rows.select("id", *[F.col("k")[i].alias(f"k{i}") for i in range(n)])
    rows = written(rows.join(rows.groupBy("k0").agg(F.count("*").alias("n0")).where("n0 > 1"), "k0"))
    crowd = rows.where(f"n0 > {REGION_ROWS}").select("id").distinct()
    for i in range(1, n):
        deep = rows.where(f"n0 > {REGION_ROWS}").groupBy(f"k{i}").agg(F.count("*").alias(f"n{i}"))
        rows = rows.join(deep, f"k{i}", "left")
    region, size = F.when(F.col("n0") <= REGION_ROWS, F.col("k0")), F.when(F.col("n0") <= REGION_ROWS, F.col("n0"))
    for i in range(1, n):
        use = F.lit(True) if i == n - 1 else F.col(f"n{i}") <= REGION_ROWS
        region, size = region.when(use, F.col(f"k{i}")), size.when(use, F.col(f"n{i}"))
    rows = rows.select(region.alias("region"), size.alias("n"), *[f"k{i}" for i in range(1, n)], "id").where("n > 1")
    chunk = F.when(F.col("n") > 2 * CHUNK_ROWS, F.pmod(F.xxhash64("id"), F.floor(F.col("n") / CHUNK_ROWS))).otherwise(F.lit(0))
    return rows.withColumn("chunk", chunk.cast("bigint")), crowd


def _more_regions(crowd: DataFrame) -> DataFrame:
    """(region, n, id, component, hub, first, large) by the trees for crowds, of regions that hold rows of different components.

    crowd: (id, keys, component, weight); first: the hub's component.
    """
    rows = crowd.select("id", "component", "weight", F.explode(F.slice("keys", TREES * len(DEPTHS) + 1, len(_MORE))).alias("region"))
    top = F.max(F.struct("weight", (-F.col("id")).alias("minus"), "component")).alias("top")
    mixed = rows.groupBy("region").agg(F.count("*").alias("n"), F.min("component").alias("low"), F.max("component").alias("high"), top).where("low <> high")
    mixed = mixed.select("region", "n", (-F.col("top.minus")).alias("hub"), F.col("top.component").alias("first"), (F.col("n") > REGION_ROWS).alias("large"))
    return rows.select("region", "id", "component").join(mixed, "region")


def _across_blocks(texts: DataFrame, rows: DataFrame, words_each: int, percent: int) -> DataFrame:
    """Pairs (a, b) of different components that come near in their 32-bit sets. rows: (hub, id, component, own).

    own: the row's component is the hub's. Rows that are not meet all rows of the hub, block by block.
    """

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for batch in batches:
            for at in range(0, batch.num_rows, 250):
                part = batch.slice(at, 250)
                got = [np.unique((shingles(t, words_each, hashes) >> np.uint64(32)).astype(np.uint32)).view(np.int32) for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(got, pa.list_(pa.int32()))], ["id", "s"])

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                left, right = (batch.column(c)[i].as_py() for c in (0, 1))
                out = _near_pairs(left, right, percent)
                yield pa.RecordBatch.from_arrays([pa.array([max(p) for p in out], pa.int64()), pa.array([min(p) for p in out], pa.int64())], ["a", "b"])

    ids = rows.select("id").distinct()
    found = texts.join(ids.hint("shuffle_hash"), "id", "left_semi").select("id", "text").mapInArrow(sets, "id bigint, s array<int>")
    sizes = rows.groupBy("hub").agg(F.count("*").alias("n"))
    full = written(rows.join(found, "id").join(sizes, "hub").withColumn("block", F.pmod(F.xxhash64("id"), F.ceil(F.col("n") / BLOCK_ROWS))))
    packed = written(full.groupBy("hub", "block").agg(F.collect_list(F.struct("id", "component", "s")).alias("of")))  # BLOCK_ROWS rows or so
    asked = full.where("not own").groupBy("hub", F.col("block").alias("other"), F.ceil(F.col("n") / BLOCK_ROWS).alias("blocks")).agg(F.collect_list(F.struct("id", "component", "s")).alias("asked"))
    # every pair of blocks is a row of its own, dealt by the hub and one of its blocks, so a hub's work is spread over tasks
    pairs = written(asked).withColumn("block", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1)))
    met = pairs.hint("shuffle_hash").join(packed, ["hub", "block"])
    return met.select("asked", "of").mapInArrow(compare, "a bigint, b bigint")


def _near_pairs(left: list[dict], right: list[dict], percent: int) -> list[tuple[int, int]]:
    """Pairs of rows of different components whose sets have a similarity of nearly the percentage, by matrix product."""
    sizes = [np.array([len(r["s"]) for r in rows], np.int64) for rows in (left, right)]
    tokens = [np.concatenate([np.asarray(r["s"], np.int32) for r in rows]) for rows in (left, right)]
    shared = np.intersect1d(tokens[0], tokens[1])
    both = np.zeros((len(left), len(right)), np.float32)
    for at in range(0, len(shared), 4096):
        part = shared[at : at + 4096]
        marks = []
        for t, n in zip(tokens, sizes, strict=True):
            m = np.zeros((len(n), len(part)), np.float32)
            where = np.minimum(np.searchsorted(part, t), len(part) - 1)
            hit = part[where] == t
            m[np.repeat(np.arange(len(n)), n)[hit], where[hit]] = 1
            marks.append(m)
        both += marks[0] @ marks[1].T
    near = 100 * both >= (percent - 1) * (sizes[0][:, None] + sizes[1][None, :] - both)
    kinds = [np.array([r["component"] for r in rows]) for rows in (left, right)]
    near &= kinds[0][:, None] != kinds[1][None, :]
    return [(left[i]["id"], right[j]["id"]) for i, j in zip(*np.nonzero(near), strict=True)]


def _links(docs: DataFrame, signatures: DataFrame, words_each: int, percent: int) -> DataFrame:
    """Confirmed links, enough to connect all rows that linked pairs of one region connect. signatures: (id, keys)."""
    own, crowded = _own_regions(signatures)
    own, crowded = written(own), written(crowded)
    texts = written(docs.join(own.select("id").union(crowded).distinct().hint("shuffle_hash"), "id", "left_semi"))
    order = Window.partitionBy("region", "chunk").orderBy(*[f"k{i}" for i in range(1, len(DEPTHS))], "id")
    near = own.select("id", *[F.lag("id", i).over(order).alias(f"b{i}") for i in range(1, NEIGHBOURS + 1)])
    near = near.select("id", F.explode(F.array(*[f"b{i}" for i in range(1, NEIGHBOURS + 1)])).alias("b"))
    weights = own.groupBy("id").agg(F.sum("n").alias("weight"))
    top = F.max(F.struct("weight", (-F.col("id")).alias("minus"))).alias("top")
    hubs = own.join(weights, "id").groupBy("region").agg(top, F.max("n").alias("n")).select("region", (-F.col("top.minus")).alias("hub"), (F.col("n") > REGION_ROWS).alias("large"))
    own = written(own.select("region", "id").join(hubs, "region"))
    pairs = near.unionByName(own.select("id", F.col("hub").alias("b"))).where("b is not null and id <> b")
    tried = written(pairs.select(F.greatest("id", "b").alias("a"), F.least("id", "b").alias("b")).distinct())
    links = written(_confirmed(texts, tried, words_each, percent))
    label = components(links)
    extra = signatures.join(crowded, "id", "left_semi").join(label, "id", "left").join(weights, "id", "left")
    extra = written(_more_regions(extra.select("id", "keys", F.coalesce("component", "id").alias("component"), F.coalesce("weight", F.lit(0)).alias("weight"))))
    lacked = extra.where("component <> first")  # the others are linked with the hub by now
    second = written(lacked.select(F.greatest("id", "hub").alias("a"), F.least("id", "hub").alias("b")).distinct().join(tried, ["a", "b"], "left_anti"))
    asked = written(texts.join(second.select("a").union(second.select("b")).toDF("id").distinct().hint("shuffle_hash"), "id", "left_semi"))
    links = written(links.union(_confirmed(asked, second, words_each, percent)))
    label, tried = components(links), tried.union(second)
    # of the large regions of further trees only the hub and its rows are asked for, which are far fewer than the regions' rows
    rows = own.union(extra.where("not large").select("region", "id", "hub", "large")).join(label, "id", "left").withColumn("component", F.coalesce("component", "id"))
    mixed = rows.groupBy("region").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high").select("region")
    rows = written(rows.join(mixed, "region", "left_semi"))
    further = extra.where("large").select("hub", "id").distinct().join(label, "id", "left").select("hub", "id", F.coalesce("component", "id").alias("component"))
    crowd = rows.where("large").select("hub", "id", "component").union(further).distinct()
    lead = crowd.where("id = hub").select("hub", F.col("component").alias("first"))
    crowd = written(crowd.join(lead, "hub").select("hub", "id", "component", (F.col("component") == F.col("first")).alias("own")))
    crowd = crowd.join(crowd.where("not own").select("hub").distinct(), "hub", "left_semi")
    blocks = _across_blocks(texts, crowd, words_each, percent)
    family = crowd.groupBy("id").agg(F.min("hub").alias("family"))
    small = written(rows.where("not large").select("region", "id", "component").join(family, "id", "left"))
    left, right = (small.select("region", F.col("id").alias(f"id_{x}"), F.col("component").alias(f"c_{x}"), F.col("family").alias(f"f_{x}")) for x in "xy")
    # two rows of one crowd have met in blocks
    apart = left.join(right, "region").where("c_x < c_y and not coalesce(f_x = f_y, false)")
    more = apart.select(F.greatest("id_x", "id_y").alias("a"), F.least("id_x", "id_y").alias("b")).unionByName(blocks).distinct()
    more = written(more.join(tried, ["a", "b"], "left_anti"))
    return links.union(written(_confirmed(texts, more, words_each, percent)))
