"""The message protocol: owners match their vertices and tell other owners about shared edges.

A superstep reads each owner's arcs and vertices together with its inbox, works inside the owner
until nothing local is left to do, and emits the new state and an outbox. Only messages cross
owners. Contexts: 1 request, 2 reject, 3 invalid.

``reject_policy='park'`` keeps a request that does not fit yet until its target has decided, and
gives the unique locally-dominant matching. ``'eager'`` refuses it at once and closes the edge,
which may lose weight and even maximality; ``'literal'`` refuses at once as well, and a vertex that
is told that its choice is invalid gives the edge up without choosing again. Both are kept as
variants to measure.

The state is packed: rows of many arcs or vertices each, an owner's arcs in the order in which its
vertices prefer them. Closed arcs and matched vertices leave it, as no message can change them; an
arc takes about 17 bytes of a task. An owner's arcs must fit one task: choose ``p`` accordingly. A
vertex with more neighbours than that belongs to the bulk method (dominant_matching), which
aggregates hubs before any shuffle.
"""

from __future__ import annotations

from array import array
from contextlib import contextmanager
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkmatch.operators.exchange import make_exchange
from sparkmatch.plans.iterate import checkpoint_counted
from sparkmatch.plans.planner import choose_prune
from sparkmatch.storage import durable, release, trimmed

REQUEST, REJECT, INVALID = 1, 2, 3
CONTEXTS = {REQUEST: "request", REJECT: "reject", INVALID: "invalid"}
CANDIDATE, OPEN, PARKED, POINTER = 1, 2, 4, 8
VERTICES, ARCS, MESSAGE, PAIR, COUNTS = 0, 1, 2, 3, 4
#: A row of VERTICES or ARCS holds ``a`` of them in its payload and ``seq`` orders an owner's rows; a MESSAGE has its context in
#: ``seq``, target ``a``, sender ``b`` and the other owner; a PAIR is a matched vertex and its mate; COUNTS has an owner's active ghosts in
#: ``a``, the vertices matched in ``b``, the open arcs in ``seq`` (from ``_finish``: all owners' ghosts, matched vertices, messages and early exits).
STATE = "kind int, part int, seq bigint, a bigint, b bigint, other int, step int, payload binary"
CHUNK = 1 << 16
BATCH_BYTES = 8 << 20
TAIL_ARCS = 1_000_000


class Owner:
    """One owner's open arcs and unmatched vertices."""

    def __init__(self, part: int, verts: list[bytes], arcs: list[bytes], policy: str, invalidate: bool):
        self.part, self.policy, self.invalidate = part, policy, invalidate
        count = [np.frombuffer(x, np.int32, len(x) // 12, len(x) // 12 * 8) for x in verts]
        self.id_array = np.concatenate([np.frombuffer(x, np.int64, len(x) // 12) for x in verts]) if verts else np.array([], np.int64)
        self.starts = np.zeros(len(self.id_array) + 1, np.int64)
        if verts:
            np.cumsum(np.concatenate(count), out=self.starts[1:])
        n = int(self.starts[-1])
        self.dst_array, self.other_array, flags = np.empty(n, np.int64), np.empty(n, np.int32), np.empty(n, np.uint8)
        at = 0
        for k, x in enumerate(arcs):  # each row is given back once it is copied
            m = len(x) // 13
            self.dst_array[at:at + m], self.other_array[at:at + m], flags[at:at + m] = np.frombuffer(x, np.int64, m), np.frombuffer(x, np.int32, m, 8 * m), np.frombuffer(x, np.uint8, m, 12 * m)
            at, arcs[k] = at + m, None
        self.rev_array = self._reverse()
        pointed = np.flatnonzero(flags & POINTER)
        pointer = np.full(len(self.id_array), -1, np.int64)
        pointer[np.searchsorted(self.starts, pointed, side="right") - 1] = pointed
        flags &= ~np.uint8(POINTER)
        self.flags = bytearray(flags.tobytes())
        self.view = np.frombuffer(self.flags, np.uint8)
        self.ids, self.start = self.id_array.tolist(), self.starts.tolist()
        self.index = {x: k for k, x in enumerate(self.ids)}
        self.cursor = self.start[:-1]
        self.pointer = pointer.tolist()  # the arc of the vertex's choice, -1 without one
        self.mate = [None] * len(self.ids)
        self.dst, self.rev = memoryview(self.dst_array), memoryview(self.rev_array)
        self.matched: list[int] = []
        self.todo: list[tuple[bool, int]] = []
        self.sent, self.contexts = array("q"), bytearray()

    def _reverse(self) -> np.ndarray:
        """For each arc inside the owner the arc back, -1 for arcs to other owners."""
        rev = np.full(len(self.dst_array), -1, np.int32 if len(self.dst_array) < 1 << 31 else np.int64)
        inside = np.flatnonzero(self.other_array == self.part)
        if len(inside):
            src = self.id_array[np.searchsorted(self.starts, inside, side="right") - 1]
            dst = self.dst_array[inside]
            rev[inside[np.lexsort((src, dst))]] = inside[np.lexsort((dst, src))]
        return rev

    def send(self, ctx: int, i: int) -> None:
        self.sent.append(i)
        self.contexts.append(ctx)

    def choose_partner(self, k: int) -> None:
        i, hi, flags = self.cursor[k], self.start[k + 1], self.flags
        while i < hi and not flags[i] & CANDIDATE:  # an arc that is no candidate never becomes one again
            i += 1
        self.cursor[k] = i
        if i == hi:
            self.pointer[k] = -1
            if self.invalidate:
                for i in range(self.start[k], hi):
                    if flags[i] & OPEN:
                        flags[i] = 0
                        if self.rev[i] >= 0:
                            self.drop(self.rev[i], self.index[self.dst[i]])
                        else:
                            self.send(INVALID, i)
            return
        self.pointer[k] = i
        back = self.rev[i]
        if back >= 0:
            other = self.index[self.dst[i]]
            if self.pointer[other] == back and self.mate[other] is None:
                self.pair(k)
                self.pair(other)
            return
        flags[i] &= ~CANDIDATE
        self.send(REQUEST, i)
        if flags[i] & PARKED:
            self.pair(k)

    def pair(self, k: int) -> None:
        """Match a vertex with its choice."""
        if self.mate[k] is None:
            self.mate[k] = self.dst[self.pointer[k]]
            self.matched.append(k)
            self.todo.append((True, k))

    def drop(self, i: int, k: int) -> None:
        """Close an arc of an own vertex; if it was the vertex's choice, it chooses again."""
        self.flags[i] = 0
        if self.pointer[k] == i and self.mate[k] is None:
            self.todo.append((False, k))

    def release_neighbors(self, k: int) -> None:
        flags, rev, mine = self.flags, self.rev, self.pointer[k]
        for i in range(self.start[k], self.start[k + 1]):
            if flags[i]:
                flags[i] = 0
                if i != mine:
                    back = rev[i]
                    if back >= 0:
                        self.drop(back, self.index[self.dst[i]])
                    else:
                        self.send(REJECT, i)

    def take(self, ctx: int, k: int, i: int) -> None:
        if not self.flags[i]:
            return  # closed: the reject is already on its way
        if ctx == REQUEST:
            if self.pointer[k] == i:
                self.pair(k)
            elif self.policy == "park":
                self.flags[i] |= PARKED
            else:
                self.flags[i] = 0
                self.send(REJECT, i)
        elif ctx == INVALID and self.policy == "literal":
            self.flags[i] = 0
        else:
            self.drop(i, k)

    def ghosts(self, flag: int) -> int:
        """Arcs to other owners with ``flag``: without candidates the local rule lets the owner leave, without open ones no message can change anything here."""
        return int(np.count_nonzero((self.view & flag != 0) & (self.other_array != self.part)))

    def run(self, ctx: np.ndarray, target: np.ndarray, sender: np.ndarray, first: bool) -> None:
        """Work through the vertices (``first``) and an inbox in the order of context, target and sender."""
        if first:
            for k in range(len(self.ids)):
                if self.mate[k] is None and self.pointer[k] < 0:
                    self.choose_partner(k)
                    self.settle()
        if not len(self.ids):
            return
        place = np.minimum(np.searchsorted(self.id_array, target), len(self.ids) - 1)
        known = np.flatnonzero(self.id_array[place] == target)  # the others are matched or have no open arc
        for lo in range(0, len(known), CHUNK):
            part = known[lo:lo + CHUNK]
            now, at = (-1, -1), {}
            for c, k, y in zip(ctx[part].tolist(), place[part].tolist(), sender[part].tolist()):
                if self.mate[k] is not None:
                    continue
                if now != (c, k):
                    now, a, b = (c, k), self.start[k], self.start[k + 1]
                    at = dict(zip(self.dst[a:b].tolist(), range(a, b)))
                if y in at:
                    self.take(c, k, at[y])
                    self.settle()

    def settle(self) -> None:
        while self.todo:
            leaving, k = self.todo.pop()
            if leaving:
                self.release_neighbors(k)
            elif self.mate[k] is None and not (self.pointer[k] >= 0 and self.flags[self.pointer[k]]):
                self.choose_partner(k)

    def outbox(self):
        """Chunks (ctx, target, sender, owner of the target) of what was sent since the last call."""
        sent, ctx = np.frombuffer(self.sent, np.int64), np.frombuffer(self.contexts, np.uint8)
        self.sent, self.contexts = array("q"), bytearray()
        for lo in range(0, len(sent), CHUNK):
            i = sent[lo:lo + CHUNK]
            yield ctx[lo:lo + CHUNK], self.dst_array[i], self.id_array[np.searchsorted(self.starts, i, side="right") - 1], self.other_array[i]

    def pairs(self) -> tuple[list[int], list[int]]:
        """The vertices matched since the last call, and their mates."""
        new, self.matched = self.matched, []
        return [self.ids[k] for k in new], [self.mate[k] for k in new]

    def packed(self):
        """Rows (kind, seq, n, payload) of the open arcs and of the vertices that have some."""
        for k, i in enumerate(self.pointer):
            if i >= 0 and self.flags[i]:
                self.flags[i] |= POINTER
        per = np.zeros(len(self.ids), np.int64)
        live = np.flatnonzero(self.view)
        for lo in range(0, len(live), CHUNK):
            i = live[lo:lo + CHUNK]
            np.add.at(per, np.searchsorted(self.starts, i, side="right") - 1, 1)
            yield ARCS, lo // CHUNK, len(i), self.dst_array[i].tobytes() + self.other_array[i].tobytes() + self.view[i].tobytes()
        left = np.flatnonzero(per)
        for lo in range(0, len(left), CHUNK):
            k = left[lo:lo + CHUNK]
            yield VERTICES, lo // CHUNK, len(k), self.id_array[k].tobytes() + per[k].astype(np.int32).tobytes()


def _batch(kind: int, n: int, part, seq, a, b, other, step: int, payload: bytes | None = None):
    import pyarrow as pa

    full = lambda x, t: pa.array(x if np.ndim(x) else np.full(n, x), t)
    columns = [full(kind, pa.int32()), full(part, pa.int32()), full(seq, pa.int64()), full(a, pa.int64()), full(b, pa.int64()), full(other, pa.int32()), full(step, pa.int32()),
               pa.nulls(n, pa.binary()) if payload is None else pa.array([payload], pa.binary())]
    return pa.RecordBatch.from_arrays(columns, names=[c.split()[0] for c in STATE.split(", ")])


def _messages(owner: Owner, step: int, boxes: dict | None = None):
    """What the owner sent, as rows and, by receiver, in ``boxes``."""
    for ctx, target, sender, to in owner.outbox():
        yield _batch(MESSAGE, len(ctx), owner.part, ctx.astype(np.int64), target, sender, to, step)
        if boxes is not None:
            for q in np.unique(to).tolist():
                boxes.setdefault(q, []).append((ctx[to == q], target[to == q], sender[to == q]))


def _pairs(owner: Owner, step: int):
    x, y = owner.pairs()
    for lo in range(0, len(x), CHUNK):
        yield _batch(PAIR, len(x[lo:lo + CHUNK]), owner.part, 0, np.array(x[lo:lo + CHUNK], np.int64), np.array(y[lo:lo + CHUNK], np.int64), owner.part, step)


def _leaves(owner: Owner, termination: str, step: int) -> bool:
    return step > 0 and (termination == "local" and not owner.ghosts(CANDIDATE) or termination == "local_drained" and not owner.ghosts(0xFF))


def _joined(boxes: list) -> list[np.ndarray]:
    return [np.concatenate([b[i] for b in boxes]) if boxes else np.array([], np.int64) for i in range(3)]


def _read(batches):
    """(part, vertex rows, arc rows, inbox) of each owner in a task's sorted rows."""
    now, verts, arcs, boxes = None, [], [], []
    for batch in batches:
        part, kind = (batch.column(i).to_numpy(zero_copy_only=False) for i in (1, 0))
        cuts = (np.flatnonzero((np.diff(part) != 0) | (np.diff(kind) != 0)) + 1).tolist()
        for lo, hi in zip([0, *cuts], [*cuts, batch.num_rows]):
            if hi == lo:
                continue
            if now is not None and part[lo] != now:
                yield now, verts, arcs, boxes
                verts, arcs, boxes = [], [], []
            now, rows = int(part[lo]), batch.slice(lo, hi - lo)
            if kind[lo] == MESSAGE:
                boxes.append([rows.column(i).to_numpy(zero_copy_only=False).copy() for i in (2, 3, 4)])
            else:
                (verts if kind[lo] == VERTICES else arcs).extend(rows.column(7).to_pylist())
    if now is not None:
        yield now, verts, arcs, boxes


def _superstep(step: int, policy: str, invalidate: bool, termination: str):
    """One superstep of the owners of a task, one after the other."""
    def work(batches):
        for part, verts, arcs, boxes in _read(batches):
            owner = Owner(part, verts, arcs, policy, invalidate)
            if not _leaves(owner, termination, step):
                owner.run(*_joined(boxes), step == 0)
            boxes.clear()
            yield from _messages(owner, step)
            new = len(owner.matched)
            yield from _pairs(owner, step)
            yield _batch(COUNTS, 1, part, int(np.count_nonzero(owner.view)), owner.ghosts(CANDIDATE), new, part, step)
            for kind, seq, n, payload in owner.packed():
                yield _batch(kind, 1, part, seq, n, 0, part, step, payload)

    return trimmed(work)


def _finish(step: int, policy: str, invalidate: bool, termination: str, max_steps: int):
    """All supersteps left, with all owners in one task: the same inboxes in the same order, without a job for each."""
    def work(batches):
        owners, boxes = [], {}
        for part, verts, arcs, got in _read(batches):
            owners.append(Owner(part, verts, arcs, policy, invalidate))
            boxes[part] = got
        for now in range(step, max_steps):
            sent, new, active, out = 0, 0, set(), {}
            for owner in owners:
                if not _leaves(owner, termination, now):
                    ctx, target, sender = _joined(boxes.get(owner.part, []))
                    order = np.lexsort((sender, target, ctx))
                    owner.run(ctx[order], target[order], sender[order], now == 0)
                new += len(owner.matched)
                for batch in _messages(owner, now, out):
                    sent += batch.num_rows
                    yield batch
                yield from _pairs(owner, now)
            ghosts = {owner.part: owner.ghosts(CANDIDATE) for owner in owners}
            active = {q for q, n in ghosts.items() if n}
            yield _batch(COUNTS, 1, 0, sent, sum(ghosts.values()), new, len(out.keys() - active), now)
            boxes = out
            if not sent:
                return
        raise RuntimeError(f"protocol not finished after {max_steps} supersteps")

    return trimmed(work)


def _pack(batches):
    """State rows of a task's arcs (part, src, dst, other), which come in the order of owner, vertex and preference."""
    from pyspark import TaskContext

    base = TaskContext.get().partitionId() << 32
    now, seq, ids, count, rest = None, base, [], [], []

    def arcs(least: int):
        nonlocal seq, rest
        while rest and sum(len(d) for d, _ in rest) >= least:
            dst, other = (np.concatenate([r[i] for r in rest]) for i in (0, 1))
            rest = [(dst[CHUNK:], other[CHUNK:])] if len(dst) > CHUNK else []
            dst, other = dst[:CHUNK].astype(np.int64), other[:CHUNK].astype(np.int32)
            yield _batch(ARCS, 1, now, seq, len(dst), 0, now, -1, dst.tobytes() + other.tobytes() + bytes([CANDIDATE | OPEN]) * len(dst))
            seq += 1

    def vertices():
        nonlocal seq
        x, n = np.concatenate(ids), np.concatenate(count)
        first = np.flatnonzero(np.diff(x, prepend=x[0] - 1))  # a vertex may go on in the next batch
        x, n = x[first], np.add.reduceat(n, first)
        for lo in range(0, len(x), CHUNK):
            yield _batch(VERTICES, 1, now, seq, len(x[lo:lo + CHUNK]), 0, now, -1, x[lo:lo + CHUNK].astype(np.int64).tobytes() + n[lo:lo + CHUNK].astype(np.int32).tobytes())
            seq += 1

    for batch in batches:
        part, src, dst, other = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(4))
        cuts = (np.flatnonzero(np.diff(part)) + 1).tolist()
        for lo, hi in zip([0, *cuts], [*cuts, len(part)]):
            if hi == lo:
                continue
            if now is not None and part[lo] != now:
                yield from arcs(1)
                yield from vertices()
                ids, count = [], []
            now = int(part[lo])
            x, n = np.unique(src[lo:hi], return_counts=True)
            ids.append(x)
            count.append(n)
            rest.append((dst[lo:hi].copy(), other[lo:hi].copy()))
            yield from arcs(CHUNK)
    if now is not None:
        yield from arcs(1)
        yield from vertices()


@dataclass
class Run:
    """What a protocol run leaves: the matching, all messages with their superstep, and a row per superstep."""

    matching: DataFrame | None
    messages: DataFrame
    steps: list[dict] = field(default_factory=list)


def start_state(arcs: DataFrame, rows: int) -> DataFrame:
    """Packed state of ``rows`` arcs (src, dst, w, t, src_part, dst_part): all edges open, no vertex matched."""
    a = arcs.select(F.col("src_part").cast("int").alias("part"), "src", "dst", F.col("dst_part").cast("int").alias("other"), "w", "t")
    n = max(1, min(int(arcs.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-rows // (4 * CHUNK))))
    dealt = a.repartitionByRange(n, "part", "src") if n > 1 else a.repartition(1)
    ranked = dealt.sortWithinPartitions("part", "src", F.desc("w"), F.desc("t"), F.desc("dst"))
    return ranked.select("part", "src", "dst", "other").mapInArrow(trimmed(_pack), STATE)


def run_supersteps(arcs: DataFrame, p: int, exchange: str = "nbr_coll", reject_policy: str = "park", invalidate: bool = True, termination: str = "global", max_steps: int = 10_000, tail_arcs: int = 0, keep_matching: bool = True) -> Run:
    """Supersteps until no owner has anything to say.

    ``termination='global'`` sums over owners whether messages are left. ``'local_sum'`` also
    notes, per superstep, how many owners have no active ghost edge yet still receive messages:
    owners that would have left too early under the local rule. ``'local'`` lets them leave: what
    reaches an owner after it left is lost, so vertices that wait for it may stay unmatched.
    ``'local_drained'`` lets an owner leave once it awaits no message either (no edge to another
    owner is open): still its own decision, and nothing is lost.

    Once ``tail_arcs`` arcs or fewer are open, the supersteps left run in one task, with the same
    messages in the same supersteps; the exchange is then not asked. Only the last superstep's
    state is kept, beside the log of messages. Without ``keep_matching`` the run has its messages only.
    """
    if reject_policy not in ("park", "eager", "literal") or termination not in ("global", "local_sum", "local", "local_drained"):
        raise ValueError("reject_policy is park, eager or literal; termination is global, local_sum, local or local_drained")
    spark = arcs.sparkSession
    left = arcs.count()
    with batch_bytes(spark):
        state = durable(start_state(arcs, left))
        inbox, mover, logs, steps = None, None, [], []
        for step in range(max_steps):
            rows = state.filter(F.col("kind") <= ARCS).select("kind", "part", "seq", "a", "b", "other", "step", "payload")
            if inbox is not None:
                rows = rows.unionByName(inbox.select(
                    F.lit(MESSAGE).alias("kind"), F.col("dst_part").alias("part"), F.col("ctx").cast("long").alias("seq"), F.col("target").alias("a"), F.col("sender").alias("b"),
                    F.col("src_part").alias("other"), F.lit(step - 1).alias("step"), F.lit(None).cast("binary").alias("payload")))
            order = ["part", "kind", "seq", "a", "b"]
            if left <= tail_arcs:
                new = durable(rows.repartition(1).sortWithinPartitions(*order).mapInArrow(_finish(step, reject_policy, invalidate, termination, max_steps), STATE))
                for r in new.filter(F.col("kind") == COUNTS).orderBy("step").collect():  # a row for each superstep
                    steps.append({"step": r["step"], "messages": r["seq"], "active_ghosts": r["a"], "matched": r["b"]} | ({"early_exits": r["other"]} if termination == "local_sum" else {}))
                logs.append(new)
                release(state)
                break
            mover = mover or make_exchange(exchange, arcs, p)
            counts = F.col("kind") == COUNTS
            new, seen = checkpoint_counted(
                rows.repartitionById(p, F.col("part")).sortWithinPartitions(*order).mapInArrow(_superstep(step, reject_policy, invalidate, termination), STATE),
                sent=F.count_if(F.col("kind") == MESSAGE), ghosts=F.sum(F.when(counts, F.col("a"))), matched=F.sum(F.when(counts, F.col("b"))), left=F.sum(F.when(counts, F.col("seq"))))
            log = durable(new.filter(F.col("kind").isin(MESSAGE, PAIR)))
            outbox = _outbox(log)
            row = {"step": step, "messages": seen["sent"], "active_ghosts": seen["ghosts"] or 0, "matched": seen["matched"] or 0}
            if termination == "local_sum":
                active = new.filter(counts & (F.col("a") > 0)).select("part")
                row["early_exits"] = outbox.select(F.col("dst_part").alias("part")).distinct().join(active, "part", "left_anti").count()
            steps.append(row)
            logs.append(log)
            release(state)
            state, left = new, seen["left"] or 0
            if not seen["sent"]:
                release(new)
                break
            inbox = mover.run(outbox)
        else:
            raise RuntimeError(f"protocol not finished after {max_steps} supersteps")
    log = logs[0]
    for more in logs[1:]:
        log = log.unionByName(more)
    messages = durable(_outbox(log, "step"))
    matching = _matching(arcs, log, sum(s["matched"] for s in steps)) if keep_matching else None
    for log in logs:
        release(log)
    return Run(matching, messages, steps)


def _matching(arcs: DataFrame, log: DataFrame, matched: int) -> DataFrame:
    done = log.filter((F.col("kind") == PAIR) & (F.col("a") < F.col("b"))).select(F.col("a").alias("u"), F.col("b").alias("v"))
    weights = arcs.filter("src < dst").select(F.col("src").alias("u"), F.col("dst").alias("v"), "w")
    if choose_prune(matched).name == "broadcast":
        done = F.broadcast(done)
    return durable(weights.join(done, ["u", "v"]).select("u", "v", "w"))


@contextmanager
def batch_bytes(spark):
    """Bound the bytes of a batch that goes to a Python worker: a row of the state has up to 0.9 MB."""
    key, value = "spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES
    try:
        before = spark.conf.get(key)  # raises where Spark lacks the setting, unlike with a default
    except Exception:  # noqa: BLE001
        key, value = "spark.sql.execution.arrow.maxRecordsPerBatch", 16
        before = spark.conf.get(key)
    spark.conf.set(key, str(value))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def _outbox(log: DataFrame, *more: str) -> DataFrame:
    return log.filter(F.col("kind") == MESSAGE).select(F.col("seq").cast("int").alias("ctx"), F.col("a").alias("target"), F.col("b").alias("sender"), F.col("part").alias("src_part"), F.col("other").alias("dst_part"), *more)


def protocol_matching(edges: DataFrame, owners: DataFrame, p: int, tie: str = "id", **options) -> Run:
    """Run the protocol on edges (u, v, w) with owners (vid, part); options as in run_supersteps."""
    from sparkmatch.operators.canonical import arcs, with_parts

    return run_supersteps(durable(with_parts(arcs(edges, tie), owners)), p, **options)


def message_bound(arcs: DataFrame) -> DataFrame:
    """(src_part, dst_part, capacity): records that fit a pair's buffer, two per cross incidence."""
    from sparkmatch.operators.partitioning import pair_counts

    return pair_counts(arcs).select("src_part", "dst_part", "capacity")


def classify_cases(messages: DataFrame) -> DataFrame:
    """(u, v, case_no): what happened on each cross edge.

    1 both ends asked each other; 2 a request met a target that pointed elsewhere and was refused
    or left waiting; 3 a request met a matched target; 4 a matched end sent a reject; 5 an end
    without candidates sent an invalid. Cases 1 to 3 are our reading.
    """
    edge = messages.select(F.least("target", "sender").alias("u"), F.greatest("target", "sender").alias("v"), "ctx", "sender", "step")
    per = edge.groupBy("u", "v").agg(
        F.count_if(F.col("ctx") == REQUEST).alias("asked"), F.count_if(F.col("ctx") == REJECT).alias("refused"), F.count_if(F.col("ctx") == INVALID).alias("gone"),
        F.min(F.when(F.col("ctx") == REQUEST, F.col("step"))).alias("first_ask"), F.min(F.when(F.col("ctx") == REJECT, F.col("step"))).alias("first_refusal"))
    case = (
        F.when(F.col("gone") > 0, 5).when((F.col("asked") >= 2) & (F.col("refused") == 0), 1)
        .when((F.col("asked") >= 1) & (F.col("refused") >= 1) & (F.col("first_refusal") <= F.col("first_ask")), 3)
        .when(F.col("asked") >= 1, 2).otherwise(4))
    return per.select("u", "v", case.cast("int").alias("case_no"))
