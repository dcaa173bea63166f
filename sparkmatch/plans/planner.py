"""Choices of physical strategy from observed sizes; each has a reason in words."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Choice:
    name: str
    why: str


def choose_priority(max_w: int | None, max_id: int | None, tie: str, whole: bool = True) -> Choice:
    """How to pack (weight, tie, id) so that one hash aggregate finds the best candidate."""
    if not whole or max_w is None or max_id is None:
        return Choice("struct", "weights are not whole numbers: compare field by field")
    small_id = max_id < 1 << 31
    if tie == "id":
        if small_id and max_w < 1 << 31:
            return Choice("long_id", "weight and id fit in one long")
        return Choice("decimal_id", "weight and id fit in one decimal")
    if tie == "vertex_hash_portable" and small_id and max_w < 1 << 30:
        return Choice("long_hash", "weight and 32-bit hash fit in one long; the hash is one-to-one on small ids")
    if tie.endswith("_portable") and small_id:
        return Choice("decimal", "weight, 32-bit hash and id fit in one decimal")
    return Choice("decimal_id", "weight and 63-bit hash fit in one decimal; equal hashes fall back to field order")


def choose_prune(matched: int, row_bytes: int = 24, limit: int = 8 << 20) -> Choice:
    """Broadcast the matched ends only while their counted size is below the limit."""
    if matched * row_bytes <= limit:
        return Choice("broadcast", f"{matched} matched ends are below {limit} bytes")
    return Choice("shuffle", f"{matched} matched ends exceed {limit} bytes")


def choose_finish(live: int, tail_edges: int) -> Choice:
    if live <= tail_edges:
        return Choice("tail", f"{live} live edges fit the single-task finisher of {tail_edges}")
    return Choice("round", f"{live} live edges need another distributed round")


def explain(*choices: Choice) -> str:
    return "\n".join(f"{c.name}: {c.why}" for c in choices)
