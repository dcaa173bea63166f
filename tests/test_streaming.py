from pyspark.sql import functions as F

from sparkmatch.operators import dominant as D
from sparkmatch.streaming import edges as ST
from tests.test_matching import frame, pairs


def events(spark, sf):
    return spark.read.parquet(f"{sf}/events.parquet")


def test_stream_equals_batch(spark, sf, tmp_path):
    src = tmp_path / "in"
    e = events(spark, sf)
    e.orderBy("ts").coalesce(1).write.parquet(str(src))
    stream = ST.stream_edges(spark, str(src), "0 seconds")
    q = ST.stream_matching(stream, str(tmp_path / "out"), str(tmp_path / "ck"))
    q.awaitTermination(120)
    got = spark.read.parquet(str(tmp_path / "out"))
    table = e.select(F.col("ts").cast("timestamp").alias("ts"), "user_id", F.round(F.col("value") * 100).cast("long").alias("c"))
    want = ST.window_matching(table)
    last = want.agg(F.max("start")).first()[0]  # the last window is still open in the stream
    key = lambda df: sorted((str(r["start"]), r["u"], r["v"], r["w"]) for r in df.filter(F.col("start") < F.lit(last)).collect())
    assert key(got) == key(want) and key(want)
    assert ST.late_rows(q) == 0


def test_windows(spark, sf):
    table = events(spark, sf).select(F.col("ts").cast("timestamp").alias("ts"), "user_id", F.round(F.col("value") * 100).cast("long").alias("c"))
    n = table.count()
    assert ST.window_activity(table).agg(F.sum("n")).first()[0] == n
    assert ST.window_activity(table, "sliding").agg(F.sum("n")).first()[0] == 2 * n
    assert ST.window_activity(table, "session").agg(F.sum("n")).first()[0] == n


def test_late_and_repeated_rows(spark, tmp_path):
    src = tmp_path / "in"
    for k, rows in enumerate(([(1, "2024-01-01 00:00:00", 1), (2, "2024-01-01 00:01:00", 2), (2, "2024-01-01 00:01:00", 2)], [(3, "2024-01-10 00:00:00", 1)], [(6, "2024-01-11 00:00:00", 1)], [(4, "2024-01-01 00:02:00", 3)], [(5, "2024-01-20 00:00:00", 1)])):
        df = spark.createDataFrame([(i, t, u, "x", 1.0, "{}") for i, t, u in rows], "event_id bigint, ts string, user_id bigint, event_type string, value double, props string")
        df.select("event_id", F.col("ts").cast("timestamp_ntz").alias("ts"), "user_id", "event_type", "value", "props").coalesce(1).write.mode("append").parquet(str(src / f"part{k}"))
    stream = ST.stream_edges(spark, str(src) + "/*", "1 hour", files_per_trigger=1)
    q = ST.window_activity(stream).writeStream.format("memory").queryName("activity").outputMode("append").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    n = spark.table("activity").agg(F.sum("n")).first()[0]
    assert n == 4 and ST.late_rows(q) == 1  # the late row and the repeated one are gone; chained operators lag one batch


def test_incremental_equals_batch(spark):
    rows = [(0, 1, 1), (1, 2, 2), (2, 3, 3), (10, 11, 5), (11, 12, 6), (3, 10, 4)]
    inc = ST.IncrementalMatching(spark)
    seen = []
    for batch in (rows[:3], rows[3:5], rows[5:]):
        seen += batch
        assert pairs(inc.apply(frame(spark, batch))) == pairs(D.dominant_matching(frame(spark, seen), "id"))


def test_heaviest_neighbour_plan(spark, tmp_path):
    frame(spark, [(1, 2, 5), (1, 3, 9), (2, 1, 4)]).selectExpr("u as user_id", "v as other", "w").write.parquet(str(tmp_path / "p"))
    s = spark.readStream.schema("user_id bigint, other bigint, w bigint").parquet(str(tmp_path / "p"))
    q = ST.heaviest_neighbour(s).writeStream.format("memory").queryName("heaviest").outputMode("update").option("checkpointLocation", str(tmp_path / "ck")).trigger(once=True).start()  # one batch: timers would keep others coming
    q.awaitTermination(60)
    q.stop()
    assert {(r["user_id"], r["mate"], r["w"]) for r in spark.table("heaviest").collect()} == {(1, 3, 9), (2, 1, 4)}


def test_incremental_touches_only_what_changes(spark):
    import random

    rng = random.Random(7)
    rows = [(a, b, rng.randint(1, 9)) for a in range(20) for b in range(a + 1, 20) if rng.random() < 0.2]
    rng.shuffle(rows)
    for tie, step in (("id", 20), ("edge_hash", 30)):
        inc, seen = ST.IncrementalMatching(spark, tie), []
        for k in range(0, len(rows), step):
            seen += rows[k : k + step]
            assert pairs(inc.apply(frame(spark, rows[k : k + step]))) == pairs(D.dominant_matching(frame(spark, seen), tie))
    heavier = [(rows[0][0], rows[0][1], 50)]
    assert pairs(inc.apply(frame(spark, heavier))) == pairs(D.dominant_matching(frame(spark, rows[1:] + heavier), "edge_hash"))
