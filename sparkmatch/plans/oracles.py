"""SQL that recomputes the engine's answers on the same tables, for any engine with recursive CTEs."""

from __future__ import annotations

from sparkmatch.functions.ties import MODULUS, MULTIPLIER, order_sql
from sparkmatch.sources.workloads import WORKLOAD_SQL

P = 16


def edges(name: str) -> str:
    return f"({WORKLOAD_SQL[name]})"


def rounds(source: str, tie: str = "id") -> str:
    """CTE list ending in rc(round, u, v, w, r, m): each step keeps live edges and emits those that precede all their neighbours."""
    return f"""RECURSIVE k AS MATERIALIZED (SELECT u, v, w, row_number() OVER (ORDER BY {order_sql(tie)}) AS r FROM {source}),
rc(round, u, v, w, r, m) AS (SELECT 0, u, v, w, r, false FROM k UNION ALL (
 WITH live AS (SELECT * FROM rc WHERE NOT m),
 best AS (SELECT x, min(r) AS b FROM (SELECT u AS x, r FROM live UNION ALL SELECT v, r FROM live) GROUP BY x),
 marked AS (SELECT l.round, l.u, l.v, l.w, l.r, (p.b = l.r AND q.b = l.r) AS hit FROM live l JOIN best p ON p.x = l.u JOIN best q ON q.x = l.v),
 ends AS (SELECT u AS x FROM marked WHERE hit UNION ALL SELECT v FROM marked WHERE hit)
 SELECT round + 1, u, v, w, r, true FROM marked WHERE hit
 UNION ALL SELECT round + 1, u, v, w, r, false FROM marked WHERE NOT hit AND u NOT IN (SELECT x FROM ends) AND v NOT IN (SELECT x FROM ends)))"""


def matching(name: str, tie: str = "id", with_round: bool = True) -> str:
    cols = "u, v, w, CAST(round AS INTEGER) AS round" if with_round else "u, v, w"
    return f"WITH {rounds(edges(name), tie)} SELECT {cols} FROM rc WHERE m"


def arcs(name: str) -> str:
    return f"(SELECT u AS src, v AS dst, w FROM {edges(name)} UNION ALL SELECT v, u, w FROM {edges(name)})"


def block(name: str, p: int = P) -> str:
    """(vid, idx, part)."""
    return f"(SELECT vid, idx, CAST((idx * {p}) // (count(*) OVER ()) AS INTEGER) AS part FROM (SELECT vid, row_number() OVER (ORDER BY vid) - 1 AS idx FROM (SELECT u AS vid FROM {edges(name)} UNION SELECT v FROM {edges(name)})))"


def owned(name: str, p: int = P, owners: str | None = None) -> str:
    """(src, dst, w, src_part, dst_part)."""
    o = owners or block(name, p)
    return f"(SELECT a.src, a.dst, a.w, x.part AS src_part, y.part AS dst_part FROM {arcs(name)} a JOIN {o} x ON a.src = x.vid JOIN {o} y ON a.dst = y.vid)"


def ghosts(name: str) -> str:
    return f"(SELECT src_part AS part, dst AS ghost_vid, dst_part AS ghost_part, count(*) AS incidences FROM {owned(name)} WHERE src_part <> dst_part GROUP BY 1, 2, 3)"


def process_graph(name: str) -> str:
    return f"(SELECT least(part, ghost_part) AS a, greatest(part, ghost_part) AS b, CAST(sum(incidences) // 2 AS BIGINT) AS n_cross, count(*) AS n_ghost FROM {ghosts(name)} GROUP BY 1, 2)"


def degrees(name: str, p: int = P) -> str:
    return f"(SELECT CAST(r.range AS INTEGER) AS part, count(e.x) AS deg FROM range({p}) r LEFT JOIN (SELECT a AS x FROM {process_graph(name)} UNION ALL SELECT b FROM {process_graph(name)}) e ON e.x = r.range GROUP BY 1)"


def layout(name: str) -> str:
    pairs = f"(SELECT part AS src_part, ghost_part AS dst_part, count(*) AS n_ghost, CAST(2 * sum(incidences) AS BIGINT) AS capacity FROM {ghosts(name)} GROUP BY 1, 2)"
    return f"(SELECT *, CAST(coalesce(sum(capacity) OVER (PARTITION BY src_part ORDER BY dst_part ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS send_base FROM {pairs})"


def remote(name: str) -> str:
    return f"(SELECT x.*, y.send_base AS remote_base FROM {layout(name)} x JOIN {layout(name)} y ON x.src_part = y.dst_part AND x.dst_part = y.src_part)"


def rcm(name: str) -> str:
    """CTE list ending in pos(vid, pos) for a connected graph."""
    return f"""RECURSIVE a AS MATERIALIZED (SELECT src, dst FROM {arcs(name)}), d AS MATERIALIZED (SELECT src AS vid, count(*) AS deg FROM a GROUP BY 1),
lv(vid, pl, fresh) AS (SELECT * FROM (SELECT vid, CAST(0 AS BIGINT), true FROM d ORDER BY deg, vid LIMIT 1) UNION ALL (
 WITH cur AS (SELECT * FROM lv), nxt AS (SELECT a.dst AS vid, min(c.pl) AS parent FROM cur c JOIN a ON a.src = c.vid WHERE c.fresh AND a.dst NOT IN (SELECT vid FROM cur) GROUP BY 1)
 SELECT n.vid, (SELECT max(pl) FROM cur) + row_number() OVER (ORDER BY n.parent, d.deg, n.vid), true FROM nxt n JOIN d ON d.vid = n.vid
 UNION ALL SELECT vid, pl, false FROM cur WHERE fresh AND EXISTS (SELECT 1 FROM nxt))),
pos AS MATERIALIZED (SELECT vid, (count(*) OVER ()) - 1 - pl AS pos FROM lv WHERE fresh)"""


def vertex_hash(x: str) -> str:
    return f"(({x} * {MULTIPLIER}) % {MODULUS})"
