"""URL filters by a sort-merge range join (DataFrame functions only).

A host is written with its labels reversed and each label closed by a dot, so "this host and all
its subdomains" is one interval of keys: from the key itself up to the key with its last dot
replaced by a slash, the next character. Intervals of nested hosts nest. A fold over the sorted
interval ends keeps the stack of hosts whose interval is open and gives one breakpoint per
interval end. Urls and breakpoints are then sorted together by key and swept once: each url sees
the stack of the last breakpoint before it, and the longest rule of that stack whose path is a
prefix of the url's path wins.

The sweep is dealt by a hash of the row, so a hot host spreads over all tasks; every shard gets
the breakpoints, whose number is bounded by ``MAX_HOSTS`` (checked; more raises).

Cases: a null url or one without "://" has empty host and path and matches nothing; repeated rows
each get their verdict; no rules, or no pages, give the default or nothing. Equal-length rules
that fit tie by rule text, the greater wins. Two verdicts for one rule: "block" wins.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

#: (host, path, verdict) of the production rules
RULES = (("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow"))
MAX_HOSTS = 20_000


def rules_frame(spark: SparkSession, rules=RULES) -> DataFrame:
    if not rules:
        return spark.range(0).select(*(F.lit("").alias(c) for c in ("host", "path", "verdict")))
    rows = F.array(*(F.struct(*(F.lit(v).alias(c) for c, v in zip(("host", "path", "verdict"), r, strict=True))) for r in rules))
    return spark.range(1).select(F.inline(rows))


def lower_ascii(c: Column) -> Column:
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def split_url(url: Column) -> tuple[Column, Column]:
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    path = F.regexp_extract(F.substring(rest, F.length(host) + 1, F.length(rest)), r"^[^?#]*", 0)
    return F.coalesce(lower_ascii(host), F.lit("")), F.coalesce(path, F.lit(""))


def host_key(host: Column) -> Column:
    return F.concat(F.array_join(F.reverse(F.split(host, r"\.", -1)), "."), F.lit("."))


def breakpoints(rules: DataFrame) -> DataFrame:
    """(key, seq, active): from ``key`` on, ``active`` holds the rules of every open host interval."""
    hosts = (
        rules.select(lower_ascii(F.col("host")).alias("host"), "path", "verdict")
        .groupBy("host", "path").agg(F.max("verdict").alias("verdict"))
        .groupBy("host").agg(F.collect_list(F.struct(F.concat("host", "path").alias("rule"), "path", "verdict")).alias("own"))
        .withColumn("lo", host_key(F.col("host")))
        .withColumn("hi", F.concat(F.expr("substring(lo, 1, length(lo) - 1)"), F.lit("/")))
    )
    n = hosts.limit(MAX_HOSTS + 1).count()
    if n > MAX_HOSTS:
        raise ValueError(f"more than {MAX_HOSTS} rule hosts: split the rules and run them one part after another")
    table = hosts.agg(F.sort_array(F.collect_list(F.struct("lo", "hi", "own"))).alias("hosts"))
    events = F.sort_array(F.concat(
        F.transform("hosts", lambda x, i: F.struct(x["lo"].alias("key"), F.lit(1).alias("opens"), i.alias("i"))),
        F.transform("hosts", lambda x, i: F.struct(x["hi"].alias("key"), F.lit(0).alias("opens"), i.alias("i"))),
    ))
    start = F.expr("named_struct('stack', cast(array() as array<int>), 'out', cast(array() as array<struct<key:string,stack:array<int>>>))")

    def step(acc: Column, e: Column) -> Column:
        stack = F.when(e["opens"] == 1, F.concat(acc["stack"], F.array(e["i"]))).otherwise(
            F.slice(acc["stack"], F.lit(1), F.size(acc["stack"]) - 1))
        return F.struct(stack.alias("stack"), F.concat(acc["out"], F.array(F.struct(e["key"].alias("key"), stack.alias("stack")))).alias("out"))

    folded = table.select("hosts", F.aggregate(events, start, step)["out"].alias("out"))
    return folded.select("hosts", F.posexplode("out").alias("seq", "b")).select(
        F.col("b.key").alias("key"), (F.col("seq") + 1).alias("seq"),
        F.flatten(F.transform("b.stack", lambda i: F.get(F.col("hosts"), i)["own"])).alias("active"),
    )


def match_urls(pages: DataFrame, rules: DataFrame, url_col: str = "url", default: str = "allow", shards: int | None = None) -> DataFrame:
    """(row struct, host, path, rule, verdict) for each row of ``pages``."""
    spark = pages.sparkSession
    n = shards or 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    host, path = split_url(F.col(url_col))
    urls = pages.select(F.struct("*").alias("row"), host.alias("host"), path.alias("path"))
    urls = urls.select(
        F.pmod(F.xxhash64(F.to_json("row")), F.lit(n)).cast("int").alias("shard"), host_key(F.col("host")).alias("key"),
        "row", "host", "path",
    )
    marks = breakpoints(rules).select(F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("shard"), "key", "seq", "active")
    both = urls.unionByName(marks, allowMissingColumns=True)
    sweep = W.partitionBy("shard").orderBy("key", F.coalesce("seq", F.lit(2**31 - 1)))
    seen = both.withColumn("open", F.last("active", ignorenulls=True).over(sweep)).filter("seq is null")
    fits = F.filter("open", lambda r: F.startswith(F.col("path"), r["path"]))
    best = F.array_max(F.transform(fits, lambda r: F.struct(F.length(r["rule"]).alias("n"), r["rule"].alias("rule"), r["verdict"].alias("verdict"))))
    return seen.withColumn("best", best).select(
        "row", "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", F.lit(default)).alias("verdict"),
    )


ORACLE_SQL = """
WITH u AS (SELECT page_id, CASE WHEN url IS NULL OR strpos(url, '://') = 0 THEN '' ELSE substr(url, strpos(url, '://') + 3) END AS rest FROM pages),
h AS (SELECT page_id, regexp_extract(rest, '^[^/?#]*') AS raw, rest FROM u),
p AS (SELECT page_id, translate(raw, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
             regexp_extract(substr(rest, length(raw) + 1), '^[^?#]*') AS path FROM h),
r(rhost, rpath, rverdict) AS (VALUES ('net', '/', 'block'), ('example.net', '/en/', 'allow'), ('example.com', '/de/', 'block'), ('org', '/fr/', 'allow')),
m AS (SELECT page_id, host, path, rhost || rpath AS rule, rverdict FROM p JOIN r
      ON (host = rhost OR ends_with(host, '.' || rhost)) AND starts_with(path, rpath)),
b AS (SELECT page_id, arg_max(rule, length(rule)) AS rule, arg_max(rverdict, length(rule)) AS verdict FROM m GROUP BY page_id)
SELECT p.page_id, p.host, p.path, b.rule, coalesce(b.verdict, 'allow') AS verdict FROM p LEFT JOIN b ON p.page_id = b.page_id
"""
