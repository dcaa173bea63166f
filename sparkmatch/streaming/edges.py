"""Matching over a stream of events: windows close by watermark, each closed window is matched on its own.

Users active in the same five-minute bucket of a window are linked by the value of their events.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkmatch.operators.dominant import dominant_matching_by

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def stream_edges(spark: SparkSession, path: str, watermark: str = "1 hour", files_per_trigger: int = 1, distinct: bool = True) -> DataFrame:
    """Events as a stream (ts as timestamp, c in cents); repeated event ids within the watermark leave."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    out = raw.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", F.round(F.col("value") * 100).cast("long").alias("c"), F.get_json_object("props", "$.k").alias("k"))
    out = out.withWatermark("ts", watermark)
    return out.dropDuplicatesWithinWatermark(["event_id"]) if distinct else out


def window_activity(events: DataFrame, kind: str = "tumbling", size: str = "1 day", slide: str = "12 hours", gap: str = "30 minutes") -> DataFrame:
    """(start, stop, user_id, n, c): activity per user and window; works on streams and tables."""
    if kind == "session":
        w = F.session_window("ts", gap)
    elif kind in ("tumbling", "sliding"):
        w = F.window("ts", size, *([slide] if kind == "sliding" else []))
    else:
        raise ValueError("kind is tumbling, sliding or session")
    return events.groupBy(w.alias("win"), "user_id").agg(F.count(F.lit(1)).alias("n"), F.sum("c").alias("c")).select("win.start", F.col("win.end").alias("stop"), "user_id", "n", "c")


def window_edges(events: DataFrame, size: str = "1 day", bucket_seconds: int = 300) -> DataFrame:
    """(start, u, v, w) on a table: users who meet in a bucket of a window, weighted by the cents of both."""
    e = events.select(F.window("ts", size)["start"].alias("start"), F.floor(F.unix_seconds("ts") / bucket_seconds).alias("b"), "user_id", "c")
    per = e.groupBy("start", "b", "user_id").agg(F.sum("c").alias("c"), F.count(F.lit(1)).alias("n"))
    x, y = per.select("start", "b", F.col("user_id").alias("u"), F.col("c").alias("cu"), F.col("n").alias("nu")), per.select("start", "b", F.col("user_id").alias("v"), F.col("c").alias("cv"), F.col("n").alias("nv"))
    met = x.join(y, ["start", "b"]).filter("u < v").select("start", "u", "v", (F.col("cu") * F.col("nv") + F.col("cv") * F.col("nu")).alias("w"))
    return met.groupBy("start", "u", "v").agg(F.sum("w").alias("w")).filter("w > 0")


def window_matching(events: DataFrame, size: str = "1 day", tie: str = "id") -> DataFrame:
    """(start, u, v, w, round): an independent matching per window, all windows in the same rounds."""
    return dominant_matching_by(window_edges(events, size), ["start"], tie)


def stream_matching(stream: DataFrame, sink: str, checkpoint: str, size: str = "1 day", bucket_seconds: int = 300, tie: str = "id"):
    """Start a query that matches each closed window once and writes it under ``sink``.

    State: per (window, bucket, user) sums, dropped when the watermark passes the window. A batch
    writes to its own folder and overwrites it when retried.
    """
    per = stream.groupBy(F.window("ts", size).alias("win"), F.floor(F.unix_seconds("ts") / bucket_seconds).alias("b"), "user_id").agg(F.sum("c").alias("c"), F.count(F.lit(1)).alias("n"))

    def batch(df: DataFrame, number: int) -> None:
        rows = df.select(F.col("win.start").alias("start"), "b", "user_id", "c", "n")
        x, y = rows.select("start", "b", F.col("user_id").alias("u"), F.col("c").alias("cu"), F.col("n").alias("nu")), rows.select("start", "b", F.col("user_id").alias("v"), F.col("c").alias("cv"), F.col("n").alias("nv"))
        edges = x.join(y, ["start", "b"]).filter("u < v").groupBy("start", "u", "v").agg(F.sum(F.col("cu") * F.col("nv") + F.col("cv") * F.col("nu")).alias("w")).filter("w > 0")
        dominant_matching_by(edges, ["start"], tie).write.mode("overwrite").parquet(f"{sink}/batch={number}")

    return per.writeStream.outputMode("append").foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def late_rows(query) -> int:
    """Rows that the stateful operators dropped for lateness so far."""
    return sum(int(s.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for s in (p["stateOperators"] if isinstance(p, dict) else p.stateOperators))


def with_users(stream: DataFrame, users: DataFrame) -> DataFrame:
    """Stream-static join with attributes of users."""
    return stream.join(users, "user_id", "left")


def heaviest_neighbour(pairs: DataFrame, ttl_ms: int = 86_400_000):
    """(user_id, mate, w): the heaviest partner seen per user, as keyed state with a time to live. pairs (user_id, other, w, ts)."""
    from pyspark.sql.streaming.state import GroupStateTimeout

    def update(key, frames, state):
        import pandas as pd

        if state.hasTimedOut:
            state.remove()
            return
        mate, w = state.get if state.exists else (-1, -1)
        for f in frames:
            for other, weight in zip(f["other"], f["w"]):
                if (weight, other) > (w, mate):
                    mate, w = int(other), int(weight)
        state.update((mate, w))
        state.setTimeoutDuration(ttl_ms)
        yield pd.DataFrame({"user_id": [key[0]], "mate": [mate], "w": [w]})

    return pairs.groupBy("user_id").applyInPandasWithState(update, "user_id bigint, mate bigint, w bigint", "mate bigint, w bigint", "update", GroupStateTimeout.ProcessingTimeTimeout)


class IncrementalMatching:
    """A matching kept up to date under edge insertions.

    The dominant matching is the only one without a blocking edge, that is an edge that precedes
    the matched edges at both its ends in the order. Only inserted edges can block at first. Each
    round takes the blocking edges that no other blocking edge at their ends precedes, drops the
    matched edges that they meet, and then looks at the edges of the vertices that lost their
    partner. Rounds read the graph through these vertices alone, and end when nothing blocks.
    """

    def __init__(self, spark: SparkSession, tie: str = "id", max_rounds: int = 10_000):
        self.spark, self.tie, self.max_rounds = spark, tie, max_rounds
        self.edges = spark.createDataFrame([], "u bigint, v bigint, w bigint")
        self.matching = self.edges

    def _keyed(self, edges: DataFrame) -> DataFrame:
        from sparkmatch.functions.ties import tie_value

        x, y = tie_value(F.col("u"), F.col("v"), self.tie), tie_value(F.col("v"), F.col("u"), self.tie)
        key = F.struct("w", F.greatest(x, y).alias("hi"), F.least(x, y).alias("lo"), F.col("v").alias("a"), F.col("u").alias("b"))
        return edges.select("u", "v", "w", key.alias("key"))

    def apply(self, batch: DataFrame) -> DataFrame:
        from sparkmatch.operators.canonical import canonical_edges
        from sparkmatch.storage import durable, release

        pair, ends = ["u", "v"], F.explode(F.array("u", "v"))
        new = durable(canonical_edges(batch.select("u", "v", "w")))
        changed = durable(canonical_edges(self.edges.join(new.select(pair), pair, "left_semi").unionByName(new)))
        everything = durable(self.edges.join(changed.select(pair), pair, "left_anti").unionByName(changed))
        matched = self.matching.join(changed.select(pair), pair, "left_anti").unionByName(changed.join(self.matching.select(pair), pair, "left_semi"))
        matched = durable(matched.select("u", "v", "w"))
        candidates = durable(changed)
        for _ in range(self.max_rounds):
            near = candidates.select(ends.alias("x")).distinct()
            touching = matched.select("u", "v", "w", ends.alias("x")).join(near, "x", "left_semi")
            at = durable(self._keyed(touching).join(touching.select("u", "v", "x"), pair).select("x", F.col("key").alias("own"), F.col("u").alias("mu"), F.col("v").alias("mv")).distinct())
            with_u = self._keyed(candidates).join(at.select(F.col("x").alias("u"), F.col("own").alias("at_u")), "u", "left")
            with_v = with_u.join(at.select(F.col("x").alias("v"), F.col("own").alias("at_v")), "v", "left")
            ahead = lambda c: F.col(c).isNull() | (F.col("key") > F.col(c))
            blocking = durable(with_v.filter(ahead("at_u") & ahead("at_v")).select("u", "v", "w", "key").distinct())
            if blocking.isEmpty():
                break
            best = blocking.select(ends.alias("x"), "key").groupBy("x").agg(F.max("key").alias("top"))
            won = blocking.join(best.withColumnsRenamed({"x": "u", "top": "top_u"}), "u").join(best.withColumnsRenamed({"x": "v", "top": "top_v"}), "v")
            won = durable(won.filter((F.col("key") == F.col("top_u")) & (F.col("key") == F.col("top_v"))).select("u", "v", "w"))
            taken = won.select(ends.alias("x"))
            lost = durable(at.join(taken, "x", "left_semi").select(F.col("mu").alias("u"), F.col("mv").alias("v")).distinct())
            free = durable(lost.select(ends.alias("x")).distinct().join(taken, "x", "left_anti"))
            again = [everything.join(free.withColumnRenamed("x", c), c, "left_semi").select("u", "v", "w") for c in pair]
            rest = blocking.select("u", "v", "w").join(won.select(pair), pair, "left_anti")
            following = durable(rest.unionByName(again[0]).unionByName(again[1]).distinct())
            updated = durable(matched.join(lost, pair, "left_anti").unionByName(won))
            for df in (candidates, at, blocking, won, lost, free, matched):
                release(df)
            candidates, matched = following, updated
        else:
            raise RuntimeError(f"the matching did not settle in {self.max_rounds} rounds")
        for df in (new, changed, candidates, at, blocking, self.edges):
            release(df)
        self.edges, self.matching = everything, matched
        return self.matching
