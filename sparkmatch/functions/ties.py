"""Total orders over edges: weight first, then a tie value, then the ids.

Among the arcs of one vertex the order of its edges equals the order of (w, t, dst): the other end
for ``id``, its hash for ``vertex_hash``, the edge's symmetric hash for ``edge_hash``. The
portable forms use whole-number arithmetic that any SQL engine repeats exactly (ids below 2^31).
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Multipliers and moduli of the portable hashes.
MULTIPLIER, MODULUS, SECOND, PRIME = 2654435761, 4294967296, 40503, 2147483647
TIES = ("id", "vertex_hash", "edge_hash", "vertex_hash_portable", "edge_hash_portable")
_POSITIVE = (1 << 63) - 1


def portable_hash(x: Column) -> Column:
    return (x * F.lit(MULTIPLIER)) % F.lit(MODULUS)


def portable_edge_hash(a: Column, b: Column) -> Column:
    lo, hi = F.least(a, b), F.greatest(a, b)
    return (((portable_hash(lo) + hi * F.lit(SECOND)) % F.lit(PRIME)) * F.lit(MULTIPLIER)) % F.lit(MODULUS)


def tie_value(src: Column, dst: Column, tie: str) -> Column:
    if tie == "id":
        return dst
    if tie == "vertex_hash":
        return F.xxhash64(dst).bitwiseAND(F.lit(_POSITIVE))
    if tie == "edge_hash":
        return F.xxhash64(F.least(src, dst), F.greatest(src, dst)).bitwiseAND(F.lit(_POSITIVE))
    if tie == "vertex_hash_portable":
        return portable_hash(dst)
    if tie == "edge_hash_portable":
        return portable_edge_hash(src, dst)
    raise ValueError(f"tie is one of {TIES}")


def priority(kind: str) -> Column:
    """One value whose maximum over a vertex's arcs is its best candidate (see plans.planner.choose_priority)."""
    w, t, dst = F.col("w"), F.col("t"), F.col("dst")
    if kind == "long_id":
        return F.shiftleft(w, 31) + t
    if kind == "long_hash":
        return F.shiftleft(w, 32) + t
    wide = w.cast("decimal(19,0)") * F.lit(str(1 << 63)).cast("decimal(19,0)")
    if kind == "decimal_id":
        return wide + t.cast("decimal(19,0)")
    if kind == "decimal":
        return wide + F.shiftleft(t, 31).cast("decimal(19,0)") + dst.cast("decimal(10,0)")
    return F.struct("w", "t", "dst")


def order_sql(tie: str) -> str:
    """ORDER BY list for edges (u < v), best first, in portable SQL."""
    h = lambda x: f"(({x} * {MULTIPLIER}) % {MODULUS})"
    if tie == "id":
        return "w DESC, v DESC, u DESC"
    if tie == "vertex_hash_portable":
        return f"w DESC, greatest({h('u')}, {h('v')}) DESC, least({h('u')}, {h('v')}) DESC"
    if tie == "edge_hash_portable":
        return f"w DESC, ((({h('u')} + v * {SECOND}) % {PRIME}) * {MULTIPLIER}) % {MODULUS} DESC, u DESC, v DESC"
    raise ValueError("only portable ties have SQL")
