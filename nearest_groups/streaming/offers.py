"""Publish and subscribe: a stream of offers, static subscribers, the k groups of each subscriber kept up to date.

Offers are points with a source, an event time and a time they are valid until. Each micro-batch keeps the valid
offers by the watermark and recomputes the subscribers that new or expired offers can concern.
"""

from __future__ import annotations

import math
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor

from nearest_groups.functions.measures import DEFAULT, Measure
from nearest_groups.operators import join
from nearest_groups.operators.common import checked
from nearest_groups.operators.search import result_schema
from nearest_groups.plans import kernels
from nearest_groups.session import kept_table, released, shared_folder

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def offers_of(events: DataFrame, valid_for: str = "7 days") -> DataFrame:
    """event_id, source, ts, valid_until, x, y from the events table or a stream of it."""
    micros = F.timestamp_diff("MICROSECOND", F.expr("TIMESTAMP_NTZ'2024-01-01 00:00:00'"), F.col("ts"))
    return events.select(
        F.col("event_id").cast("bigint").alias("event_id"), F.col("event_type").alias("source"), F.col("ts").cast("timestamp").alias("ts"),
        (F.col("ts") + F.expr(f"INTERVAL {valid_for}")).cast("timestamp").alias("valid_until"),
        (micros / F.lit(2592000000000.0)).alias("x"), (F.col("value") / F.lit(600.0)).alias("y"),
    )


def event_stream(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def tumbling(offers: DataFrame, width: str = "1 day", late: str | None = None) -> DataFrame:
    """Offers a source in windows of the width; late: how late rows may come in a stream."""
    rows = offers.withWatermark("ts", late) if late else offers
    return rows.groupBy(F.window("ts", width), "source").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "source", "n")


def sliding(offers: DataFrame, width: str = "2 days", slide: str = "1 day", late: str | None = None) -> DataFrame:
    rows = offers.withWatermark("ts", late) if late else offers
    return rows.groupBy(F.window("ts", width, slide), "source").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "source", "n")


def sessions(offers: DataFrame, gap: str = "5 minutes", late: str | None = None) -> DataFrame:
    rows = offers.withWatermark("ts", late) if late else offers
    return rows.groupBy(F.session_window("ts", gap), "source").agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "source", "n")


def close_pairs(left: DataFrame, right: DataFrame, minutes: int = 10, late: str = "1 hour") -> DataFrame:
    """Stream-stream join: offers of two sources close in time. Time slices give the equality that such joins need,
    and both watermarks bound the state."""
    piece = lambda ts: F.floor(F.unix_seconds(ts) / (60 * minutes))
    a = left.withWatermark("ts", late).select(F.col("event_id").alias("id_1"), F.col("ts").alias("ts_1"), F.col("x").alias("x_1"), F.col("y").alias("y_1"), F.explode(F.sequence(piece(F.col("ts")) - 1, piece(F.col("ts")) + 1)).alias("piece"))
    b = right.withWatermark("ts", late).select(F.col("event_id").alias("id_2"), F.col("ts").alias("ts_2"), F.col("x").alias("x_2"), F.col("y").alias("y_2"), piece(F.col("ts")).alias("piece_2"))
    return a.join(b, F.expr(f"piece = piece_2 AND ts_2 >= ts_1 - INTERVAL {minutes} MINUTES AND ts_2 <= ts_1 + INTERVAL {minutes} MINUTES")).drop("piece", "piece_2")


class Board:
    """Micro-batch upkeep of all subscribers' groups, for foreachBatch.

    State is two tables in a folder, named by the batch that made them: valid offers, and the groups. A third, written last,
    says that a batch is done and which event time it has seen; a new Board on the same folder goes on from the last batch
    done, and a batch that comes again changes nothing. So state and stream checkpoint survive a lost driver together.
    A batch can better a subscriber's groups only with a new offer within the present cutoff, and worsen them only by an
    expired member; only such subscribers are joined again. Without expiry of offers nothing is recomputed in vain.
    """

    def __init__(self, subscribers: DataFrame, sources: list[str], k: int, measure: Measure = DEFAULT, folder: str | None = None):
        self.subscribers, self.sources, self.k, self.measure = kept_table(subscribers), sources, k, measure
        self.m = checked(sources, k)
        self.spark = subscribers.sparkSession
        self.folder = folder or f"{shared_folder(self.spark)}/board-{uuid.uuid4().hex}"
        self.offers: DataFrame | None = None
        self.groups: DataFrame | None = None
        self.now, self.version = None, -1
        self.recomputed: list[int] = []
        self._resume()

    def _files(self):
        where = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.folder)
        return where, where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())

    def _resume(self) -> None:
        where, files = self._files()
        done = [int(f.getPath().getName().removeprefix("done-")) for f in files.listStatus(where) if f.getPath().getName().startswith("done-")] if files.exists(where) else []
        if done:
            self._read(max(done))
            self.now = self.spark.read.parquet(f"{self.folder}/done-{self.version}").first()["now"]

    def _read(self, number: int) -> None:
        self.version = number
        self.offers, self.groups = (self.spark.read.parquet(f"{self.folder}/{kind}-{number}") for kind in ("offers", "groups"))

    def _commit(self, number: int, offers: DataFrame, groups: DataFrame) -> None:
        """Both tables, then the mark; what the batch before left goes when the mark stands."""
        before = self.version
        for kind, df in (("offers", offers), ("groups", groups), ("done", self.spark.createDataFrame([(self.now,)], "now timestamp"))):
            df.write.mode("overwrite").parquet(f"{self.folder}/{kind}-{number}")
        self._read(number)
        where, files = self._files()
        for kind in ("done", "offers", "groups") if before >= 0 else ():
            files.delete(self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.folder}/{kind}-{before}"), True)

    def __call__(self, batch: DataFrame, number: int) -> None:
        if number > self.version:
            with released():  # the board's own tables are written by then
                self._take(batch, number)

    def _reached(self, bounded: DataFrame, rows: DataFrame) -> DataFrame:
        """query_id of the subscribers that some of the offers is within the radius of: whether, not which, as a wide cutoff can hold most offers.

        Boxes bound how far the nearest offer is at most; only where that does not tell are offers looked at, and there few are near enough.
        """
        factor = self.measure.radius_factor(self.m)
        if rows.isEmpty() or bounded.isEmpty():
            return bounded.select("query_id").limit(0)
        if factor == math.inf:
            return bounded.select("query_id")
        nearest = join.narrowed(join.cutoffs(bounded.select("query_id", "x", "y"), rows, 1, 1), rows, 1, 1).select("query_id", F.col("cutoff").alias("nearest"))
        both = kept_table(bounded.join(nearest, "query_id").withColumn("sure", F.col("nearest") <= F.col("cutoff") * factor))
        doubted = both.where("not sure").select("query_id", "x", "y", "cutoff")
        found = join.candidates(doubted, rows, self.m, self.measure).select("query_id").distinct()
        return both.where("sure").select("query_id").union(found)

    def _take(self, batch: DataFrame, number: int) -> None:
        new = kept_table(batch.where(F.col("source").isin(self.sources)).dropDuplicates(["event_id"]))
        now = new.agg(F.max("ts")).first()[0]
        if now is None:
            return
        self.now = now = now if self.now is None else max(now, self.now)  # the latest event time seen, so files may come in any order
        before = self.offers
        every = new if before is None else before.unionByName(new.join(before.select("event_id"), "event_id", "left_anti"))
        gone = every.where(F.col("valid_until") <= F.lit(now)).select("event_id")
        kept = kept_table(every.where(F.col("valid_until") > F.lit(now)))
        touched = self.subscribers
        if self.groups is not None:
            full = self.groups.where(F.col("rank") == self.k).select("query_id", F.col("dist").alias("cutoff"))
            bounded = self.subscribers.join(full, "query_id", "left").withColumn("cutoff", F.coalesce("cutoff", F.lit(join.TOP)))
            members = self.groups.select("query_id", F.explode(F.array(*[f"id_{i}" for i in range(1, self.m + 1)])).alias("event_id"))
            lost = kept_table(members.join(gone, "event_id", "left_semi").select("query_id").distinct())
            fresh = kept.join(new.select("event_id"), "event_id", "left_semi").select(F.lit(1).alias("pos"), F.col("event_id").alias("object_id"), "x", "y")
            near = self._reached(kept_table(bounded.join(lost, "query_id", "left_anti")), kept_table(fresh))
            touched = self.subscribers.join(near.union(lost), "query_id", "left_semi")
        touched = kept_table(touched)
        self.recomputed.append(touched.count())
        points = kept.select("source", F.col("event_id").alias("object_id"), "x", "y")
        fresh = join.relational(touched, points, self.sources, self.k, self.measure)
        old = None if self.groups is None else self.groups.join(touched.select("query_id"), "query_id", "left_anti")
        self._commit(number, kept, fresh if old is None else old.select(*fresh.columns).unionByName(fresh))


class CellBoard(StatefulProcessor):
    """transformWithStateInPandas: the offers of a subscriber cell live in state; each call tells the cell's groups anew.

    Offers come replicated to the cells that they can concern; state drops them when event time passes valid_until.
    """

    def __init__(self, subscribers: dict[int, list[tuple[int, float, float]]], sources: list[str], k: int):
        self.subscribers, self.sources, self.k = subscribers, sources, k

    def init(self, handle) -> None:
        self.handle = handle
        self.offers = handle.getMapState("offers", "event_id bigint", "source string, x double, y double, until bigint")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        for pdf in rows:
            for r in pdf.itertuples():
                self.offers.updateValue((int(r.event_id),), (r.source, float(r.x), float(r.y), int(r.until)))
        yield self._tell(int(key[0]), timers)

    def _tell(self, cell: int, timers) -> pd.DataFrame:
        now = timers.getCurrentWatermarkInMs()
        live: dict[str, list[tuple[int, float, float]]] = {s: [] for s in self.sources}
        for (event_id,), (source, x, y, until) in list(self.offers.iterator()):
            if 0 <= until <= now:
                self.offers.removeKey((event_id,))
            elif source in live:
                live[source].append((event_id, x, y))
        m, out = len(self.sources), []
        trees = [kernels.curve_tree([o[0] for o in live[s]], [o[1] for o in live[s]], [o[2] for o in live[s]]) for s in self.sources]
        mine = self.subscribers.get(cell, [])
        if mine and all(t.height for t in trees):
            found, _ = kernels.curve_expand(trees, [q[1:] for q in mine], self.k)
            out = [(q[0], n + 1, *r[1], r[2], r[3], r[4]) for q, rs in zip(mine, found, strict=True) for n, r in enumerate(rs)]
        return pd.DataFrame(out, columns=["query_id", "rank", *[f"id_{i}" for i in range(1, m + 1)], "spread", "reach", "dist"])

    def close(self) -> None:
        pass


def cell_board(offers: DataFrame, subscribers: dict[int, list[tuple[int, float, float]]], sources: list[str], k: int, late: str = "1 hour") -> DataFrame:
    """offers: cell_id, event_id, source, ts, x, y, until (ms). Emits the groups of a cell whenever its offers change."""
    rows = offers.withWatermark("ts", late)
    return rows.groupBy("cell_id").transformWithStateInPandas(CellBoard(subscribers, sources, k), outputStructType=result_schema(len(sources), "query_id bigint, "), outputMode="Append", timeMode="EventTime")


def run_board(spark: SparkSession, path: str, subscribers: DataFrame, sources: list[str], k: int, checkpoint: str, valid_for: str = "3650 days") -> Board:
    """Drive a Board with all files under the path, a batch for each; returns it at the end. Its state lies beside the checkpoint."""
    board = Board(subscribers, sources, k, folder=f"{checkpoint}-state")
    query = offers_of(event_stream(spark, path), valid_for).writeStream.foreachBatch(board).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return board
