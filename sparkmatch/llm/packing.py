"""Packing by power-of-two decomposition.

A document's ids (with the end id) are cut into as many pieces of the full length as fit and then
into the binary digits of what is left, longest first. Each piece is a sequence of its own, so no
sequence crosses documents and none needs padding; sequences of equal length share a bucket and
are batched together (``batches``). Cutting needs only the document itself: no shuffle.

Cases: a null text is empty and gives the single end id; rows with equal ids are cut each on
their own; very long texts are encoded whole; extra columns are not read; an empty table gives an
empty one; a vocabulary whose ids do not follow its merges raises; sequence ids are unique and
stable for a given split of the input.
"""

from __future__ import annotations

import json
import zlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkmatch.llm.bpe import WORD_PATTERN, byte_alphabet, chunks
from sparkmatch.llm.workers import small_batches, trimmed

LENGTH, END_ID = 2048, 1


def cuts(n: int, length: int = LENGTH) -> list[tuple[int, int]]:
    """(start, length) of the pieces of ``n`` ids; ``length`` is a power of two."""
    if length < 1 or length & (length - 1):
        raise ValueError("the sequence length must be a power of two")
    out = [(i * length, length) for i in range(n // length)]
    at = n - n % length
    for bit in range(length.bit_length() - 2, -1, -1):
        if n % length >> bit & 1:
            out.append((at, 1 << bit))
            at += 1 << bit
    return out


class _Ids:
    """Ids of a tokenizers vocabulary file through tiktoken, whose ranks are the same ids."""

    def __init__(self, path: str):
        import regex
        import tiktoken

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        alphabet, vocab = byte_alphabet(), spec["model"]["vocab"]
        made = [vocab["".join(m) if isinstance(m, list) else m.replace(" ", "", 1)] for m in spec["model"]["merges"]]
        if any(a >= b for a, b in zip(made, made[1:])):
            raise ValueError(f"{path}: ids do not rise with the order of the merges; encode with ByteBPE instead")
        ranks = {bytes(alphabet[c] for c in token): i for token, i in spec["model"]["vocab"].items()}
        self.plain = tiktoken.Encoding("packing", pat_str=WORD_PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary
        self.specials = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.around = regex.compile("(" + "|".join(map(regex.escape, self.specials)) + ")").split if self.specials else None

    def __call__(self, text: str | None) -> list[int]:
        text = text or ""
        if not any(s in text for s in self.specials):
            return self.plain(text)
        ids: list[int] = []
        for p in self.around(text):
            ids.extend([self.specials[p]] if p in self.specials else self.plain(p))
        return ids


_LOADED: dict[str, _Ids] = {}


def pack(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, end_id: int = END_ID, keep_ids: bool = True) -> DataFrame:
    """(doc_id, start, length, ids_crc32, doc_tokens, bucket[, ids], sequence_id, offset), a row per piece."""
    import pyarrow as pa

    cuts(0, length)
    id_type = docs.schema[id_col].dataType.simpleString()
    schema = f"doc_id {id_type}, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, bucket int" + (", ids array<int>" if keep_ids else "")

    def run(batches):
        if path not in _LOADED:
            _LOADED[path] = _Ids(path)
        encode = _LOADED[path]
        for batch in batches:
            texts = batch.column(1).to_pylist()
            for a, b in chunks(texts):
                row, start, size, crc, total, kept = [], [], [], [], [], []
                for i in range(a, b):
                    ids = np.array([*encode(texts[i]), end_id], "<u4")
                    raw = memoryview(ids).cast("B")
                    for s, n in cuts(len(ids), length):
                        row.append(i)
                        start.append(s)
                        size.append(n)
                        crc.append(zlib.crc32(raw[4 * s : 4 * (s + n)]))
                        total.append(len(ids))
                        if keep_ids:
                            kept.append(ids[s : s + n].astype(np.int32))
                names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "bucket"]
                cols = [batch.column(0).take(pa.array(row, pa.int64())), *(pa.array(c, pa.int64()) for c in (start, size, crc, total)), pa.array([n.bit_length() - 1 for n in size], pa.int32())]
                if keep_ids:
                    names, cols = [*names, "ids"], [*cols, pa.array(kept, pa.list_(pa.int32()))]
                yield pa.RecordBatch.from_arrays(cols, names)

    small_batches(docs.sparkSession)
    pieces = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(trimmed(run), schema)
    return pieces.withColumn("sequence_id", F.monotonically_increasing_id()).withColumn("offset", F.lit(0).cast("long"))


def batches(pieces: DataFrame, tokens: int = 1 << 19) -> DataFrame:
    """Group sequences of equal length: adds ``batch``, each with ``tokens`` ids at most and one bucket.

    Batches are formed inside hash groups of bounded size, so a bucket with any share of the rows
    is spread over many tasks; only the last batch of each group is short.
    """
    from pyspark.sql import Window as W

    group = F.pmod(F.xxhash64("sequence_id"), F.lit(4 * int(pieces.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    w = W.partitionBy("bucket", "_group").orderBy("sequence_id")
    rank = F.row_number().over(w) - 1
    per = F.greatest(F.lit(1), F.lit(tokens) / F.col("length")).cast("long")
    return pieces.withColumn("_group", group).withColumn("_rank", rank).withColumn(
        "batch", F.struct("bucket", F.col("_group").alias("part"), F.floor(F.col("_rank") / per).alias("n"))).drop("_group", "_rank")
