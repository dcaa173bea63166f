"""Line dedup by winnowing over line hashes (DataFrame functions only).

A document is its lines (split at newline). Every ``run`` consecutive lines form a window; the
``gram``-line shingle with the smallest hash inside a window (the rightmost of equal ones) is its
fingerprint, so two equal windows always select equal fingerprints. Windows whose fingerprint
occurs at one position only have no partner and leave. Of the positions of equal fingerprints,
each is joined to the earliest (in (id, text hash, line) order) around which the same window lies,
by a 128-bit content hash, and the match is extended both ways: joined windows that follow each
other in both documents make one maximal run. Later runs are deleted. Positions are never paired
with all others: every step is a ``min``/``max`` aggregate with map-side combine or an equi-join
with a unique side that is a table of its own, so adaptive execution can split a hot fingerprint.

With ``long_words`` a run of fewer than ``run`` lines is judged by its size: it is a window as well
if it holds so many words, or ``LONG_BYTES`` bytes for scripts without spaces. Documents of fewer
than ``run`` lines then take part too, and later copies of such runs are deleted in the same way.

Cases: a null text stays null (0 lines); an empty text is one empty line; a document with fewer
than ``run`` lines is kept (without ``long_words``); rows with equal id and text count as one document and get one
decision; a null id is an id of its own that sorts first; an empty table gives an empty one.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from sparkmatch.storage import durable, release

RUN, GRAM = 3, 2
LONG_WORDS, LONG_BYTES = 50, 400


def _lines(text: Column) -> Column:
    return F.split(text, "\n", -1)


def repeated_runs(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", run: int = RUN, gram: int = GRAM) -> DataFrame:
    """(id, text_hash, start, len, source_id, source_hash, source_start): maximal runs of at least ``run`` lines that lie earlier as well, and where."""
    if not 1 <= gram <= run:
        raise ValueError("gram must be from 1 to run")
    base = docs.select(F.col(id_col).alias("id"), F.xxhash64(text_col).alias("th"), _lines(F.col(text_col)).alias("ls"))
    base = base.filter(F.size("ls") >= run)
    hashed = base.select(
        "id", "th", F.size("ls").alias("n"),
        F.transform("ls", lambda x: F.xxhash64(x)).alias("h"),
        F.transform("ls", lambda x: F.xxhash64(F.lit(7), x)).alias("g"),
    )
    shingled = hashed.withColumn(
        "s", F.transform(F.sequence(F.lit(1), F.col("n") - gram + 1), lambda i: F.xxhash64(F.slice("h", i, F.lit(gram))))
    )
    width = run - gram + 1
    windows = shingled.select(
        "id", "th", "s", "h", "g", F.explode(F.sequence(F.lit(0), F.col("n") - run)).alias("start")
    ).select(
        "id", "th", "start",
        F.reverse(F.slice("s", F.col("start") + 1, F.lit(width))).alias("near"),
        F.xxhash64(F.slice("h", F.col("start") + 1, F.lit(run))).alias("c1"),
        F.xxhash64(F.lit(3), F.slice("g", F.col("start") + 1, F.lit(run))).alias("c2"),
    ).select(
        "id", "th", "start", "c1", "c2", F.array_min("near").alias("mark"),
        (F.col("start") + width - F.array_position("near", F.array_min("near"))).cast("int").alias("at"),
    )
    windows = durable(windows)
    place = F.xxhash64("id", "th", "at")
    shared = durable(windows.groupBy("mark").agg(F.min(place).alias("lo"), F.max(place).alias("hi")).filter("lo < hi").select("mark"))
    matched = durable(windows.join(shared, "mark", "left_semi").select("id", "th", "start", "c1", "c2"))
    release(windows)
    release(shared)
    begin = F.struct("id", "th", "start")
    first = durable(matched.groupBy("c1", "c2").agg(F.min(begin).alias("lo"), F.max(begin).alias("hi")).filter("lo < hi").select("c1", "c2", "lo"))
    diagonal = ["id", "th", "source_id", "source_hash", "shift"]
    joined = matched.join(first, ["c1", "c2"]).filter(begin > F.col("lo")).select(
        "id", "th", "start", F.col("lo.id").alias("source_id"), F.col("lo.th").alias("source_hash"), (F.col("start") - F.col("lo.start")).alias("shift")).distinct()
    turn = F.col("start") - F.row_number().over(Window.partitionBy(*diagonal).orderBy("start"))
    runs = durable(joined.withColumn("turn", turn).groupBy(*diagonal, "turn").agg(F.min("start").alias("start"), F.count(F.lit(1)).alias("n")).select(
        "id", "th", "start", (F.col("n") + run - 1).cast("int").alias("len"), "source_id", "source_hash", (F.col("start") - F.col("shift")).alias("source_start")))
    release(matched)
    release(first)
    return runs


def repeated_long_runs(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", run: int = RUN, words: int = LONG_WORDS, size: int = LONG_BYTES) -> DataFrame:
    """(id, text_hash, start, len) of each run of fewer than ``run`` lines with ``words`` words or ``size`` bytes that occurs earlier as well."""
    base = docs.select(F.col(id_col).alias("id"), F.xxhash64(text_col).alias("th"), _lines(F.col(text_col)).alias("ls")).filter("ls IS NOT NULL")
    measured = base.select(
        "id", "th", F.size("ls").alias("n"),
        F.transform("ls", lambda x: F.regexp_count(x, F.lit("[^ \\t\\r]+"))).alias("w"),
        F.transform("ls", lambda x: F.octet_length(x)).alias("b"),
        F.transform("ls", lambda x: F.xxhash64(x)).alias("h"),
        F.transform("ls", lambda x: F.xxhash64(F.lit(7), x)).alias("g"),
    )

    def runs(k: int) -> Column:
        def total(column: str, i: Column) -> Column:
            return sum((F.get(F.col(column), i + j) for j in range(1, k)), F.get(F.col(column), i))

        starts = F.filter(F.sequence(F.lit(0), F.col("n") - k), lambda i: (total("w", i) >= words) | (total("b", i) + (k - 1) >= size))
        return F.when(F.col("n") >= k, F.transform(starts, lambda i: F.struct(i.alias("start"), F.lit(k).alias("len")))).otherwise(F.array().cast("array<struct<start:int,len:int>>"))

    windows = durable(measured.select("id", "th", "h", "g", F.explode(F.concat(*(runs(k) for k in range(1, run)))).alias("r")).select(
        "id", "th", "r.start", "r.len",
        F.xxhash64(F.col("r.len"), F.slice("h", F.col("r.start") + 1, F.col("r.len"))).alias("c1"),
        F.xxhash64(F.lit(3), F.slice("g", F.col("r.start") + 1, F.col("r.len"))).alias("c2"),
    ))
    begin = F.struct("id", "th", "start")
    first = windows.groupBy("c1", "c2").agg(F.min(begin).alias("lo"), F.max(begin).alias("hi")).filter("lo < hi").select("c1", "c2", "lo")
    return windows.join(first, ["c1", "c2"]).filter(begin > F.col("lo")).select("id", "th", "start", "len")


def line_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", run: int = RUN, gram: int = GRAM, long_words: int | None = None) -> DataFrame:
    """The rows of ``docs`` as (row struct, text without later repeated runs, n_lines, n_removed)."""
    found = repeated_runs(docs, id_col, text_col, run, gram).select("id", "th", "start", "len")
    if long_words is not None and run > 1:
        found = found.unionByName(repeated_long_runs(docs, id_col, text_col, run, long_words))
    gone = found.groupBy(F.col("id").alias("gid"), F.col("th").alias("gth")).agg(F.collect_list(F.struct("start", "len")).alias("starts"))
    # one plan at every size: no switch to a broadcast while the runs are few
    here = docs.select(F.struct("*").alias("row"), F.col(id_col).alias("id"), F.col(text_col).alias("body"), F.xxhash64(text_col).alias("th"))
    joined = here.join(gone.hint("merge"), F.col("id").eqNullSafe(F.col("gid")) & (F.col("th") == F.col("gth")), "left")
    covered = F.array_distinct(F.flatten(F.transform("starts", lambda s: F.sequence(s["start"], s["start"] + s["len"] - 1))))
    n = F.when(F.col("body").isNull(), 0).otherwise(F.size(_lines(F.col("body"))))
    kept = F.array_except(F.sequence(F.lit(0), n - 1), F.col("covered"))
    lines = _lines(F.col("body"))
    rebuilt = F.array_join(F.transform(kept, lambda i: F.get(F.col("lines"), i)), "\n")
    return joined.withColumn("covered", covered).withColumn("lines", lines).select(
        "row", F.when(F.col("covered").isNull(), F.col("body")).otherwise(rebuilt).alias("text"),
        n.alias("n_lines"), F.coalesce(F.when(F.col("covered").isNotNull(), F.size("covered")), F.lit(0)).alias("n_removed"),
    )


ORACLE_SQL = f"""
WITH d AS (SELECT doc_id, text, string_split(text, chr(10)) AS ls FROM documents),
w AS (SELECT doc_id, s, array_to_string(list_slice(ls, s + 1, s + {RUN}), chr(10)) AS body
      FROM (SELECT doc_id, ls, unnest(range(0, len(ls) - {RUN - 1})) AS s FROM d WHERE len(ls) >= {RUN})),
r AS (SELECT doc_id, s, row_number() OVER (PARTITION BY body ORDER BY doc_id, s) AS k FROM w),
g AS (SELECT DISTINCT doc_id, s + unnest(range(0, {RUN})) AS i FROM r WHERE k > 1),
l AS (SELECT doc_id, unnest(ls) AS line, unnest(range(0, len(ls))) AS i FROM d),
k AS (SELECT l.doc_id, string_agg(l.line, chr(10) ORDER BY l.i) AS kept, count(*) AS n
      FROM l LEFT JOIN g ON l.doc_id = g.doc_id AND l.i = g.i WHERE g.i IS NULL GROUP BY l.doc_id)
SELECT d.doc_id, CAST(coalesce(len(d.ls), 0) AS INTEGER) AS n_lines,
       CAST(coalesce(len(d.ls), 0) - coalesce(k.n, 0) AS INTEGER) AS n_removed,
       CASE WHEN d.text IS NULL THEN NULL ELSE md5(coalesce(k.kept, '')) END AS kept_md5
FROM d LEFT JOIN k ON d.doc_id = k.doc_id
"""

LONG_ORACLE_SQL = ORACLE_SQL.replace("w AS (SELECT doc_id, s,", "w3 AS (SELECT doc_id, s,", 1).replace(
    "r AS (SELECT doc_id, s, row_number() OVER (PARTITION BY body ORDER BY doc_id, s) AS k FROM w),",
    f"""ww AS (SELECT doc_id, s, k, array_to_string(list_slice(ls, s + 1, s + k), chr(10)) AS body
      FROM (SELECT doc_id, ls, k, unnest(range(0, len(ls) - k + 1)) AS s FROM d, (SELECT unnest(range(1, {RUN})) AS k) WHERE len(ls) >= k)),
w AS (SELECT doc_id, s, CAST({RUN} AS BIGINT) AS n, body FROM w3
      UNION ALL SELECT doc_id, s, k, body FROM ww WHERE len(regexp_extract_all(body, '[^ \\t\\r\\n]+')) >= {LONG_WORDS} OR strlen(body) >= {LONG_BYTES}),
r AS (SELECT doc_id, s, n, row_number() OVER (PARTITION BY n, body ORDER BY doc_id, s) AS k FROM w),""", 1).replace(
    f"s + unnest(range(0, {RUN})) AS i FROM r", "s + unnest(range(0, n)) AS i FROM r", 1)
