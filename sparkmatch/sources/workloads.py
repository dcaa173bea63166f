"""Graphs built from the given tables: (u, v, w) canonical edges, with the same in SQL.

Money is turned into whole cents per row before it is summed. Sides of bipartite graphs get even
and odd ids.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from sparkmatch.operators import cooccurrence, wordgrams
from sparkmatch.operators.canonical import canonical_edges
from sparkmatch.operators.partitioning import dense_index
from sparkmatch.sources.tables import load_table


def cents(name: str):
    return F.round(F.col(name) * 100).cast("long")


def epoch_seconds(name: str):
    """Whole seconds since 1970 of a timestamp without time zone, whatever the session's zone."""
    t = F.col(name)
    return F.datediff(F.to_date(t), F.lit("1970-01-01").cast("date")).cast("long") * 86400 + F.hour(t) * 3600 + F.minute(t) * 60 + F.second(t)


def trade(spark: SparkSession, sf: str) -> DataFrame:
    line = load_table(spark, sf, "lineitem").select("l_orderkey", "l_suppkey", cents("l_extendedprice").alias("w"))
    orders = load_table(spark, sf, "orders").select("o_orderkey", "o_custkey")
    pairs = line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select((2 * F.col("o_custkey")).alias("u"), (2 * F.col("l_suppkey") + 1).alias("v"), "w")
    return canonical_edges(pairs, "sum")


def supply(spark: SparkSession, sf: str) -> DataFrame:
    line = load_table(spark, sf, "lineitem")
    return canonical_edges(line.select((2 * F.col("l_partkey")).alias("u"), (2 * F.col("l_suppkey") + 1).alias("v"), F.col("l_quantity").cast("long").alias("w")), "sum")


def _together(line: DataFrame, key: str, item: str, w: str) -> DataFrame:
    """Pairs of different items under one key; both sides shuffle on the key, the sum combines map-side."""
    a = line.select(F.col(key).alias("k"), F.col(item).alias("u"), F.col(w).alias("wa"))
    b = line.select(F.col(key).alias("k"), F.col(item).alias("v"), F.col(w).alias("wb"))
    return a.join(b, "k").filter("u < v").select("u", "v", (F.col("wa") + F.col("wb")).alias("w"))


def basket(spark: SparkSession, sf: str) -> DataFrame:
    line = load_table(spark, sf, "lineitem").select("l_orderkey", "l_partkey", F.col("l_quantity").cast("long").alias("q"))
    return canonical_edges(_together(line, "l_orderkey", "l_partkey", "q"), "sum")


def copurchase_unit(spark: SparkSession, sf: str) -> DataFrame:
    return basket(spark, sf).select("u", "v", F.lit(1).cast("long").alias("w"))


def cosupply(spark: SparkSession, sf: str) -> DataFrame:
    line = load_table(spark, sf, "lineitem").select("l_orderkey", "l_suppkey", cents("l_extendedprice").alias("c"))
    return canonical_edges(_together(line, "l_orderkey", "l_suppkey", "c"), "sum")


def nation_trade(spark: SparkSession, sf: str) -> DataFrame:
    line = load_table(spark, sf, "lineitem").select("l_orderkey", "l_suppkey", cents("l_extendedprice").alias("w"))
    orders = load_table(spark, sf, "orders").select("o_orderkey", "o_custkey")
    customer = load_table(spark, sf, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("u"))
    supplier = load_table(spark, sf, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("v"))
    joined = line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    return canonical_edges(joined.select("u", "v", "w"), "sum")


def handoff(spark: SparkSession, sf: str) -> DataFrame:
    """Consecutive events hand the earlier one's value over from user to user. The order is cut into hours; each hour's first event looks back to the last event of the latest hour before it."""
    e = load_table(spark, sf, "events").select("ts", "event_id", "user_id", cents("value").alias("c")).withColumn("hour", F.date_trunc("hour", "ts"))
    seen = e.withColumn("prior", F.lag(F.struct("user_id", "c")).over(W.partitionBy("hour").orderBy("ts", "event_id")))
    ends = e.groupBy("hour").agg(F.max("ts").alias("ts"))  # hash aggregate; structs only where several events end an hour
    last = e.join(F.broadcast(ends), ["hour", "ts"]).groupBy("hour").agg(F.max(F.struct("event_id", "user_id", "c")).alias("last"))
    carried = last.select("hour", F.lag(F.struct("last.user_id", "last.c")).over(W.orderBy("hour")).alias("carried"))  # one row per hour
    both = seen.join(F.broadcast(carried), "hour").select("user_id", F.coalesce("prior", "carried").alias("prior")).filter(F.col("prior").isNotNull())
    return canonical_edges(both.select(F.col("prior.user_id").alias("u"), F.col("user_id").alias("v"), F.col("prior.c").alias("w")), "sum")


def activity(spark: SparkSession, sf: str, group=None) -> DataFrame:
    """Points (g, b, x, c) of users in buckets of five minutes, in one group or one for each value of ``group``."""
    return load_table(spark, sf, "events").select((F.lit(0) if group is None else group).alias("g"), F.floor(epoch_seconds("ts") / 300).alias("b"), F.col("user_id").alias("x"), cents("value").alias("c"))


def coactive(spark: SparkSession, sf: str) -> DataFrame:
    return cooccurrence.edges(activity(spark, sf)).select("u", "v", "w")


def vector_ball(spark: SparkSession, sf: str, least: int = 200_000, block: int = 256) -> DataFrame:
    """Pairs of vectors with a large whole-number inner product. Blocks of vectors meet pairwise, dealt by block pair."""
    import numpy as np
    import pyarrow as pa

    whole = F.transform("embedding", lambda x: F.coalesce(F.round((x * 1000).cast("float")).cast("long"), F.lit(0)))  # the product as a float: a double falls on the other side of some halves
    v = load_table(spark, sf, "embeddings").filter(F.col("embedding").isNotNull()).select("vec_id", whole.alias("q"))
    blocks = v.agg(F.ceil(F.count(F.lit(1)) / block)).first()[0] or 1
    dealt = v.withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(int(blocks))).cast("int")).withColumn("o", F.explode(F.sequence(F.lit(0), F.lit(int(blocks) - 1))))
    dealt = dealt.select("vec_id", "q", "b", F.least("b", "o").alias("i"), F.greatest("b", "o").alias("j"))

    def pairs(table: pa.Table) -> pa.Table:
        ids, b = table.column("vec_id").to_numpy(), table.column("b").to_numpy()
        q = np.array(table.column("q").to_pylist(), np.int64)
        i, j = table.column("i")[0].as_py(), table.column("j")[0].as_py()
        left, right = np.flatnonzero(b == i), np.flatnonzero(b == j)
        dot = q[left] @ q[right].T
        x, y = np.nonzero(dot > least)
        a, c, w = ids[left[x]], ids[right[y]], dot[x, y]
        keep = a < c if i == j else a != c
        return pa.table({"u": np.minimum(a, c)[keep], "v": np.maximum(a, c)[keep], "w": w[keep]})

    return dealt.groupBy("i", "j").applyInArrow(pairs, "u bigint, v bigint, w bigint")


def order_chain(spark: SparkSession, sf: str) -> DataFrame:
    """Each order key and the next one: dense indexes meet by equality, no global window."""
    keys = dense_index(load_table(spark, sf, "orders").select("o_orderkey").distinct(), "o_orderkey")
    nxt = keys.select(F.col("o_orderkey").alias("v"), (F.col("idx") - 1).alias("idx"))
    return keys.join(nxt, "idx").select(F.col("o_orderkey").alias("u"), "v", F.lit(1).cast("long").alias("w"))


def turn_path(spark: SparkSession, sf: str) -> DataFrame:
    c = load_table(spark, sf, "conversations").select("conv_id", "turn").distinct()
    a = c.select("conv_id", "turn", (F.col("turn") + 1).alias("nxt"))
    b = c.select("conv_id", F.col("turn").alias("nxt"))
    return a.join(b, ["conv_id", "nxt"]).select((1000 * F.col("conv_id") + F.col("turn")).alias("u"), (1000 * F.col("conv_id") + F.col("nxt")).alias("v"), F.lit(1).cast("long").alias("w"))


def _word_grams(text: str, size: int = 3):
    """Grams of neighbouring words, by zipping shifted copies of the word list (one pass, no lookups by position)."""
    words = F.split(text, " ", -1)
    n = F.greatest(F.size(words) - (size - 1), F.lit(0))
    shifted = F.arrays_zip(*(F.slice(words, i + 1, n).alias(f"w{i}") for i in range(size)))
    return F.when(F.size(words) >= size, F.transform(shifted, lambda z: F.concat_ws(" ", *(z[f"w{i}"] for i in range(size))))).otherwise(F.array().cast("array<string>"))


def kmer_text(spark: SparkSession, sf: str) -> DataFrame:
    """Successive word 3-grams of the documents; vertices are the dense ranks of the grams."""
    return wordgrams.gram_edges(load_table(spark, sf, "documents").select("text"))


def _doc_grams(spark: SparkSession, sf: str, table: str, key: str) -> DataFrame:
    return load_table(spark, sf, table).select(F.col(key).alias("id"), F.explode(F.array_distinct(_word_grams("text"))).alias("gram"))


def near_copy(spark: SparkSession, sf: str, shared: int = 10, spread: int = 50, good_only: bool = False) -> DataFrame:
    """Documents that share many 3-grams; only grams of at most ``spread`` documents count (part of the definition, and the bound of the self-join)."""
    grams = _doc_grams(spark, sf, "documents", "doc_id")
    if good_only:
        grams = grams.join(load_table(spark, sf, "labels").filter("quality = 1").select(F.col("doc_id").alias("id")), "id", "left_semi")
    rare = grams.groupBy("gram").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n").between(2, spread)).select("gram")
    kept = grams.join(rare, "gram")
    a, b = kept.select("gram", F.col("id").alias("u")), kept.select("gram", F.col("id").alias("v"))
    return a.join(b, "gram").filter("u < v").groupBy("u", "v").agg(F.count(F.lit(1)).alias("w")).filter(F.col("w") >= shared)


def contamination(spark: SparkSession, sf: str, shared: int = 3) -> DataFrame:
    d = _doc_grams(spark, sf, "documents", "doc_id").select("gram", (2 * F.col("id")).alias("u"))
    b = _doc_grams(spark, sf, "benchmark", "item_id").select("gram", (2 * F.col("id") + 1).alias("v"))
    return canonical_edges(d.join(b, "gram").groupBy("u", "v").agg(F.count(F.lit(1)).alias("w")).filter(F.col("w") >= shared))


def weblink(spark: SparkSession, sf: str) -> DataFrame:
    links = load_table(spark, sf, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    index = dense_index(links.select("href").distinct(), "href")
    counted = links.groupBy("page_id", "href").agg(F.count(F.lit(1)).alias("w")).join(index, "href")
    return canonical_edges(counted.select((2 * F.col("page_id")).alias("u"), (2 * F.col("idx") + 1).alias("v"), "w"))


WORKLOADS = {f.__name__: f for f in (
    trade, supply, basket, copurchase_unit, cosupply, nation_trade, handoff, coactive, vector_ball, order_chain, turn_path, kmer_text, near_copy, contamination, weblink,
)}

_CENTS = "CAST(round({}*100) AS BIGINT)"
_CANON = "SELECT least(u,v) AS u, greatest(u,v) AS v, CAST(sum(w) AS BIGINT) AS w FROM ({}) WHERE u<>v GROUP BY 1,2 HAVING sum(w)>0"
_PAIRS = "SELECT a.{i} AS u, b.{i} AS v, a.c+b.c AS w FROM ({t}) a JOIN ({t}) b ON a.k=b.k AND a.{i}<b.{i}"
_GRAMS = "SELECT {key} AS id, array_to_string(list_slice(ws, i, i+2), ' ') AS gram, i FROM (SELECT {key}, ws, unnest(range(1, len(ws)-1)) AS i FROM (SELECT {key}, string_split(text,' ') AS ws FROM {table}))"
_LINE_ORDER = "lineitem JOIN orders ON l_orderkey=o_orderkey"
WORKLOAD_SQL = {
    "trade": _CANON.format(f"SELECT 2*o_custkey AS u, 2*l_suppkey+1 AS v, {_CENTS.format('l_extendedprice')} AS w FROM {_LINE_ORDER}"),
    "supply": _CANON.format("SELECT 2*l_partkey AS u, 2*l_suppkey+1 AS v, CAST(l_quantity AS BIGINT) AS w FROM lineitem"),
    "basket": _CANON.format(_PAIRS.format(i="l_partkey", t="SELECT l_orderkey AS k, l_partkey, CAST(l_quantity AS BIGINT) AS c FROM lineitem")),
    "cosupply": _CANON.format(_PAIRS.format(i="l_suppkey", t=f"SELECT l_orderkey AS k, l_suppkey, {_CENTS.format('l_extendedprice')} AS c FROM lineitem")),
    "nation_trade": _CANON.format(f"SELECT CAST(c_nationkey AS BIGINT) AS u, CAST(s_nationkey AS BIGINT) AS v, {_CENTS.format('l_extendedprice')} AS w FROM {_LINE_ORDER} JOIN customer ON o_custkey=c_custkey JOIN supplier ON l_suppkey=s_suppkey"),
    "handoff": _CANON.format(f"SELECT lag(user_id) OVER (ORDER BY ts, event_id) AS u, user_id AS v, lag({_CENTS.format('value')}) OVER (ORDER BY ts, event_id) AS w FROM events"),
    "coactive": _CANON.format(_PAIRS.format(i="user_id", t=f"SELECT CAST(floor(epoch(ts)/300) AS BIGINT) AS k, user_id, {_CENTS.format('value')} AS c FROM events")),
    "vector_ball": "WITH q AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(round(CAST(x*1000 AS FLOAT)) AS BIGINT)) AS q FROM embeddings), p AS (SELECT a.vec_id AS u, b.vec_id AS v, CAST(list_sum(list_transform(list_zip(a.q, b.q), lambda z: z[1]*z[2])) AS BIGINT) AS w FROM q a JOIN q b ON a.vec_id<b.vec_id) SELECT u,v,w FROM p WHERE w>200000",
    "order_chain": "SELECT * FROM (SELECT o_orderkey AS u, lead(o_orderkey) OVER (ORDER BY o_orderkey) AS v, CAST(1 AS BIGINT) AS w FROM (SELECT DISTINCT o_orderkey FROM orders)) WHERE v IS NOT NULL",
    "turn_path": "SELECT 1000*a.conv_id+a.turn AS u, 1000*a.conv_id+b.turn AS v, CAST(1 AS BIGINT) AS w FROM (SELECT DISTINCT conv_id, turn FROM conversations) a JOIN (SELECT DISTINCT conv_id, turn FROM conversations) b ON a.conv_id=b.conv_id AND b.turn=a.turn+1",
    "kmer_text": f"WITH g AS ({_GRAMS.format(key='doc_id', table='documents')}), ix AS (SELECT gram, row_number() OVER (ORDER BY gram)-1 AS idx FROM (SELECT DISTINCT gram FROM g)), s AS (SELECT x.idx AS u, y.idx AS v, 1 AS w FROM g a JOIN g b ON a.id=b.id AND b.i=a.i+1 JOIN ix x ON x.gram=a.gram JOIN ix y ON y.gram=b.gram) " + _CANON.format("SELECT * FROM s"),
    "near_copy": f"WITH g AS (SELECT DISTINCT id, gram FROM ({_GRAMS.format(key='doc_id', table='documents')})), r AS (SELECT gram FROM g GROUP BY gram HAVING count(*) BETWEEN 2 AND 50), k AS (SELECT g.* FROM g JOIN r ON g.gram=r.gram) SELECT a.id AS u, b.id AS v, count(*) AS w FROM k a JOIN k b ON a.gram=b.gram AND a.id<b.id GROUP BY 1,2 HAVING count(*)>=10",
    "contamination": f"WITH d AS (SELECT DISTINCT id, gram FROM ({_GRAMS.format(key='doc_id', table='documents')})), b AS (SELECT DISTINCT id, gram FROM ({_GRAMS.format(key='item_id', table='benchmark')})) SELECT least(u,v) AS u, greatest(u,v) AS v, w FROM (SELECT 2*d.id AS u, 2*b.id+1 AS v, count(*) AS w FROM d JOIN b ON d.gram=b.gram GROUP BY 1,2 HAVING count(*)>=3)",
    "weblink": "WITH l AS (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages), ix AS (SELECT href, row_number() OVER (ORDER BY href)-1 AS idx FROM (SELECT DISTINCT href FROM l)) SELECT least(2*page_id, 2*idx+1) AS u, greatest(2*page_id, 2*idx+1) AS v, count(*) AS w FROM l JOIN ix ON l.href=ix.href GROUP BY 1,2",
}
WORKLOAD_SQL["copurchase_unit"] = f"SELECT u, v, CAST(1 AS BIGINT) AS w FROM ({WORKLOAD_SQL['basket']})"
