"""Byte-level BPE with a segment tree over adjacent pair ranks.

The leaves of a word's tree are its adjacent symbol pairs; a node holds the smallest
(rank, position) below it, so the root names the leftmost pair of lowest rank. A merge writes three
leaves (the pair itself, the pair before and the pair swallowed on the right) and renews their
ancestors, logarithmic in the word's length; a word is done when its root holds no rank.

Words up to ``LOCKSTEP`` bytes are merged many at a time: their trees are rows of one numpy array
and each pass does the root merge of every word that has one left. Longer words use the same tree
in plain Python. Results of words are kept in a table of bounded size for the next documents.

Cases: a null text is the empty text (no ids); the special token's string in a text is its id;
repeated rows give repeated results; very long texts are read whole; extra columns are not read; an
empty table gives an empty one.
"""

from __future__ import annotations

import hashlib
import json
from itertools import chain

import numpy as np
import regex

from sparkmatch.llm.workers import small_batches, trimmed

LOCKSTEP = 64
CACHE_WORDS = 250_000
CHUNK_CHARS = 1_500_000
#: fixed values: the pre-tokeniser's pattern that the library's byte-level kind uses
WORD_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def byte_alphabet() -> dict[str, int]:
    """The printable stand-in of each byte, as byte-level vocabularies write it."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    moved = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(moved)}


class ByteBPE:
    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab, merges = spec["model"]["vocab"], spec["model"]["merges"]
        alphabet = byte_alphabet()
        self.specials = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        size = max([*vocab.values(), *self.specials.values()]) + 1
        self.token_bytes: list[bytes] = [b""] * size
        for token, i in vocab.items():
            self.token_bytes[i] = bytes(alphabet[c] for c in token)
        for token, i in self.specials.items():
            self.token_bytes[i] = token.encode()
        self.byte_id = np.zeros(256, np.int32)
        for c, b in alphabet.items():
            self.byte_id[b] = vocab[c]
        pairs = [m if isinstance(m, list) else m.split(" ") for m in merges]
        self.size = size
        key = np.array([vocab[a] * size + vocab[b] for a, b in pairs], np.int64)
        order = np.argsort(key, kind="stable")
        self.keys, self.ranks = key[order], order.astype(np.int32)
        self.merged = np.array([vocab[a + b] for a, b in pairs], np.int32)
        self.rank_of = dict(zip(key.tolist(), range(len(pairs)), strict=True))
        self.numbers, self.texts = list(range(size)), [str(i) for i in range(size)]
        self.split = regex.compile(WORD_PATTERN).findall
        self.around = regex.compile("(" + "|".join(regex.escape(s) for s in self.specials) + ")").split if self.specials else None
        self.cache: dict[str, tuple[int, ...]] = {}

    # -- one long word ------------------------------------------------------------------------
    def _merge_long(self, word: bytes) -> tuple[int, ...]:
        sym = self.byte_id[np.frombuffer(word, np.uint8)].tolist()
        n, size, rank_of, none = len(sym), self.size, self.rank_of, 1 << 60
        width = 1 << max(1, (n - 1).bit_length())
        tree = [none] * (2 * width)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))

        def leaf(i: int) -> int:
            j = after[i]
            r = rank_of.get(sym[i] * size + sym[j]) if j < n else None
            return none if r is None else r * width + i

        for i in range(n - 1):
            tree[width + i] = leaf(i)
        for k in range(width - 1, 0, -1):
            tree[k] = min(tree[2 * k], tree[2 * k + 1])
        while tree[1] < none:
            rank, i = divmod(tree[1], width)
            j = after[i]
            sym[i], after[i], sym[j] = int(self.merged[rank]), after[j], -1
            if after[i] < n:
                before[after[i]] = i
            changed = [(j, none), (i, leaf(i))]
            if before[i] >= 0:
                changed.append((before[i], leaf(before[i])))
            for at, value in changed:
                k = width + at
                tree[k] = value
                while k > 1:
                    k >>= 1
                    value = min(tree[2 * k], tree[2 * k + 1])
                    if tree[k] == value:
                        break
                    tree[k] = value
        return tuple(self.numbers[s] for s in sym if s >= 0)

    # -- many short words ---------------------------------------------------------------------
    def _leaves(self, left: np.ndarray, right: np.ndarray, at: np.ndarray, width: int, none: int) -> np.ndarray:
        key = left.astype(np.int64) * self.size + right
        i = np.searchsorted(self.keys, key)
        np.minimum(i, len(self.keys) - 1, out=i)
        return np.where((self.keys[i] == key) & (left >= 0) & (right >= 0), self.ranks[i] * width + at, none).astype(np.int32)

    def _merge_many(self, words: list[bytes], width: int) -> list[tuple[int, ...]]:
        m, none = len(words), np.iinfo(np.int32).max
        length = np.fromiter(map(len, words), np.int64, m)
        flat = np.frombuffer(b"".join(words), np.uint8)
        col = np.arange(width + 1)
        sym = np.full((m, width + 1), -1, np.int32)
        sym[col[None, :] < length[:, None]] = self.byte_id[flat]
        after = np.minimum(np.tile(col + 1, (m, 1)), length[:, None]).astype(np.int32)
        before = np.tile(col - 1, (m, 1)).astype(np.int32)
        tree = np.full((m, 2 * width), none, np.int32)
        tree[:, width:] = self._leaves(sym[:, :-1], sym[:, 1:], col[None, :-1], width, none)
        for k in range(width - 1, 0, -1):
            np.minimum(tree[:, 2 * k], tree[:, 2 * k + 1], out=tree[:, k])
        live = np.flatnonzero(tree[:, 1] < none)
        while live.size:
            rank, i = np.divmod(tree[live, 1], width)
            j = after[live, i]
            sym[live, i] = self.merged[rank]
            sym[live, j] = -1
            end = after[live, j]
            after[live, i] = end
            before[live, end] = i
            prev = before[live, i]
            here = self._leaves(sym[live, i], sym[live, end], i, width, none)
            prior = self._leaves(np.where(prev >= 0, sym[live, prev], -1), sym[live, i], prev, width, none)
            tree[live, width + j] = none
            tree[live, width + i] = here
            has = prev >= 0
            tree[live[has], width + prev[has]] = prior[has]
            for at in (j, i, np.where(has, prev, i)):
                k = (width + at) >> 1
                while k[0]:
                    tree[live, k] = np.minimum(tree[live, 2 * k], tree[live, 2 * k + 1])
                    k = k >> 1
            live = live[tree[live, 1] < none]
        kept = sym[:, :-1] >= 0
        ids = list(map(self.numbers.__getitem__, sym[:, :-1][kept].tolist()))
        ends = np.cumsum(kept.sum(axis=1)).tolist()
        out, a = [], 0
        for b in ends:
            out.append(tuple(ids[a:b]))
            a = b
        return out

    def learn(self, words: set[str]) -> None:
        """Put the merges of words that are not known yet into the table."""
        by_width: dict[int, list[tuple[str, bytes]]] = {}
        for w in words:
            raw = w.encode("utf-8")
            if len(raw) > LOCKSTEP:
                self.cache[w] = self._merge_long(raw)
            else:
                by_width.setdefault(max(2, 1 << (len(raw) - 1).bit_length()), []).append((w, raw))
        for width, group in by_width.items():
            for a in range(0, len(group), 20_000):
                part = group[a : a + 20_000]
                self.cache.update(zip((w for w, _ in part), self._merge_many([b for _, b in part], width), strict=True))

    def encode_batch(self, texts: list[str | None]) -> list[list[int]]:
        pieces: list[list] = []
        for t in texts:
            t = t or ""
            parts = self.around(t) if self.around and any(s in t for s in self.specials) else [t]
            pieces.append([p if p in self.specials else self.split(p) for p in parts])
        wanted = set().union(*(p for doc in pieces for p in doc if not isinstance(p, str)))
        if len(self.cache) > CACHE_WORDS:
            self.cache.clear()
        self.learn(wanted.difference(self.cache))
        known, out = self.cache.__getitem__, []
        for doc in pieces:
            ids: list[int] = []
            for p in doc:
                ids.extend([self.specials[p]] if isinstance(p, str) else chain.from_iterable(map(known, p)))
            out.append(ids)
        return out

    def decode_bytes(self, ids: list[int]) -> bytes:
        return b"".join(map(self.token_bytes.__getitem__, ids))

    def decode(self, ids: list[int]) -> str:
        return self.decode_bytes(ids).decode("utf-8", errors="replace")


def chunks(texts: list, limit: int = CHUNK_CHARS):
    """Index ranges of consecutive texts with at most ``limit`` characters, or one longer text."""
    a, n = 0, 0
    for i, t in enumerate(texts):
        size = len(t or "")
        if n and n + size > limit:
            yield a, i
            a, n = i, 0
        n += size
    if a < len(texts):
        yield a, len(texts)


_LOADED: dict[str, ByteBPE] = {}


def loaded(path: str) -> ByteBPE:
    if path not in _LOADED:
        _LOADED[path] = ByteBPE(path)
    return _LOADED[path]


def encode(docs, path: str, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = True):
    """(doc_id, ids, n_tokens, ids_sha256, decoded_sha256) of every row; ``ids`` only with ``keep_ids``.

    ``path`` is a vocabulary file that every executor can open (it ships with the Python environment).
    """
    import pyarrow as pa

    from pyspark.sql import functions as F

    id_type = docs.schema[id_col].dataType.simpleString()
    columns = [("doc_id", None)] + ([("ids", pa.list_(pa.int32()))] if keep_ids else []) + [
        ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())]
    schema = f"doc_id {id_type}, " + ("ids array<int>, " if keep_ids else "") + "n_tokens bigint, ids_sha256 string, decoded_sha256 string"

    def run(batches):
        bpe = loaded(path)
        for batch in batches:
            texts = batch.column(1).to_pylist()
            for a, b in chunks(texts):
                encoded = bpe.encode_batch(texts[a:b])
                n, sha, back = [], [], []
                for ids in encoded:
                    n.append(len(ids))
                    sha.append(hashlib.sha256(",".join(map(bpe.texts.__getitem__, ids)).encode()).hexdigest())
                    back.append(hashlib.sha256(bpe.decode(ids).encode("utf-8")).hexdigest())
                values = [batch.column(0).slice(a, b - a)] + ([pa.array(encoded, columns[1][1])] if keep_ids else []) + [pa.array(n, pa.int64()), pa.array(sha), pa.array(back)]
                yield pa.RecordBatch.from_arrays(values, [c for c, _ in columns])

    small_batches(docs.sparkSession)
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(trimmed(run), schema)
