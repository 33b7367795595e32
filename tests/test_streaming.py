import os

from pyspark.sql import functions as F

from nearest_groups.api import nearest_group_join
from nearest_groups.sources import views as V
from nearest_groups.streaming import offers as S

SF = "/root/testdata/sf0.001"


def groups(df):
    return sorted((r["query_id"], r["rank"], r["id_1"], r["id_2"]) for r in df.collect())


def split(spark, folder, n=2):
    V.read(spark, SF, "events").repartitionByRange(n, "ts").sortWithinPartitions("ts").write.parquet(folder)


def test_board_equals_batch_join(spark, tmp_path):
    split(spark, str(tmp_path / "in"))
    queries = V.supplier_queries(spark, SF).limit(5)
    board = S.run_board(spark, str(tmp_path / "in"), queries, ["view", "purchase"], 2, str(tmp_path / "check"))
    assert groups(board.groups) == groups(nearest_group_join(queries, V.event_points(spark, SF), ["view", "purchase"], 2))


def test_board_drops_expired_offers(spark, tmp_path):
    split(spark, str(tmp_path / "in"))
    queries = V.supplier_queries(spark, SF).limit(4)
    board = S.run_board(spark, str(tmp_path / "in"), queries, ["view", "purchase"], 2, str(tmp_path / "check"), "5 days")
    offers = S.offers_of(V.read(spark, SF, "events"), "5 days")
    now = offers.where(F.col("source").isin("view", "purchase")).agg(F.max("ts")).first()[0]
    live = offers.where(F.col("valid_until") > F.lit(now)).select("source", F.col("event_id").alias("object_id"), "x", "y")
    assert groups(board.groups) == groups(nearest_group_join(queries, live, ["view", "purchase"], 2))


def test_board_goes_on_after_a_lost_driver(spark, tmp_path):
    """A new Board on the old folder and checkpoint takes up the last batch done; a batch that comes again changes nothing."""
    events = V.read(spark, SF, "events")
    queries = V.supplier_queries(spark, SF).limit(4)
    cut = "TIMESTAMP_NTZ'2024-01-16 00:00:00'"
    where = str(tmp_path / "in")
    events.where(f"ts < {cut}").coalesce(1).write.parquet(where)
    first = S.run_board(spark, where, queries, ["view", "purchase"], 2, str(tmp_path / "check"))
    kept = groups(first.groups)
    assert first.version >= 0
    again = S.Board(queries, ["view", "purchase"], 2, folder=first.folder)
    assert groups(again.groups) == kept and again.now == first.now
    again(S.offers_of(events), first.version)
    assert groups(again.groups) == kept
    events.where(f"ts >= {cut}").coalesce(1).write.mode("append").parquet(where)
    last = S.run_board(spark, where, queries, ["view", "purchase"], 2, str(tmp_path / "check"))
    assert groups(last.groups) == groups(nearest_group_join(queries, V.event_points(spark, SF), ["view", "purchase"], 2))


def test_windows_in_a_stream(spark, tmp_path):
    split(spark, str(tmp_path / "in"), 3)
    stream = S.offers_of(S.event_stream(spark, str(tmp_path / "in")))
    query = S.tumbling(stream, "1 day", "30 days").writeStream.outputMode("complete").format("memory").queryName("told").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    query.awaitTermination()
    batch = S.tumbling(S.offers_of(V.read(spark, SF, "events")), "1 day")
    key = lambda df: sorted((r["start"], r["source"], r["n"]) for r in df.collect())
    assert key(spark.table("told")) == key(batch)


def test_late_rows_are_dropped(spark, tmp_path):
    rows = [(1, "2024-01-01 00:00:00"), (2, "2024-01-03 00:00:00"), (3, "2024-01-03 00:00:02"), (4, "2024-01-01 00:00:01")]  # the last is late by the watermark of the batch before
    for n, (i, ts) in enumerate(rows):
        spark.createDataFrame([(i, ts)], "event_id bigint, t string").select("event_id", F.to_timestamp_ntz("t").alias("ts"), F.lit(0).cast("bigint").alias("user_id"), F.lit("view").alias("event_type"), F.lit(1.0).alias("value"), F.lit("{}").alias("props")).coalesce(1).write.mode("append").parquet(str(tmp_path / f"in/{n}"))
    for n in range(len(rows)):  # files are taken by age
        for f in (tmp_path / f"in/{n}").glob("*.parquet"):
            os.utime(f, (1_700_000_000 + 60 * n,) * 2)
    stream = S.offers_of(spark.readStream.schema(S.EVENTS).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in")))
    query = S.tumbling(stream, "1 hour", "1 hour").writeStream.outputMode("update").format("memory").queryName("late").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    query.awaitTermination()
    told = {r["start"].day: r["n"] for r in spark.table("late").orderBy("n").collect()}
    assert told == {1: 1, 3: 2}


def test_stream_stream_join(spark, tmp_path):
    split(spark, str(tmp_path / "in"))
    stream = S.offers_of(S.event_stream(spark, str(tmp_path / "in")))
    pairs = S.close_pairs(stream.where("source = 'view'"), stream.where("source = 'purchase'"), 10, "40 days")
    query = pairs.writeStream.format("memory").queryName("pairs").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    query.awaitTermination()
    offers = S.offers_of(V.read(spark, SF, "events"))
    a, b = offers.where("source = 'view'").select(F.col("event_id").alias("a"), F.col("ts").alias("ta")), offers.where("source = 'purchase'").select(F.col("event_id").alias("b"), F.col("ts").alias("tb"))
    want = a.join(b, F.expr("tb between ta - interval 10 minutes and ta + interval 10 minutes")).count()
    assert spark.table("pairs").count() == want


def test_cell_state(spark, tmp_path):
    """Offers of a cell in state: the last word of each subscriber is the batch answer."""
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    split(spark, str(tmp_path / "in"))
    offers = S.offers_of(S.event_stream(spark, str(tmp_path / "in"))).select(F.lit(1).cast("bigint").alias("cell_id"), "event_id", "source", "ts", "x", "y", F.lit(-1).cast("bigint").alias("until"))
    queries = V.supplier_queries(spark, SF).limit(3)
    subscribers = {1: [(r["query_id"], r["x"], r["y"]) for r in queries.collect()]}
    told: list = []
    out = S.cell_board(offers, subscribers, ["view", "purchase"], 2)
    query = out.writeStream.foreachBatch(lambda df, n: told.append(groups(df))).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    query.awaitTermination()
    assert [t for t in told if t][-1] == groups(nearest_group_join(queries, V.event_points(spark, SF), ["view", "purchase"], 2))
