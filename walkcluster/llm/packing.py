"""Packing token pieces into sequences under several capacities at once.

Three capacities bound each sequence: tokens, documents (pieces) and attention cost (the sum
of squared piece lengths). Pieces are placed longest first; among the open sequences with
room in every capacity, the one with the smallest weighted norm of what would remain
(score='norm') or the largest weighted dot product of the piece's needs and the sequence's
residuals (score='dot'), all as shares of the limits, takes the piece. Pieces of one length are alike and sequences with the
same residuals are alike, so the search runs over distinct residuals, not over sequences.

Rows are dealt to shards by a hash of all that describes a piece; a shard is packed alone and
loses less than one sequence against packing all at once. Shards hold about rows_per_shard
documents each, so their number grows with the input and none grows.

Defined cases: a null text counts as empty (it still holds the end id); an empty table gives
an empty result; repeated rows are packed each; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walkcluster.llm._base import ship
from walkcluster.llm.tokenizers_ import json_encoder

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


@dataclass(frozen=True)
class Capacity:
    """Limits of a sequence; None leaves a dimension unbounded. weights: tokens, documents, cost."""

    tokens: int = 2048
    documents: int | None = None
    attention_cost: int | None = None
    weights: tuple[float, float, float] = (1.0, 0.25, 0.25)
    score: str = "norm"

    @classmethod
    def implied(cls, tokens: int = 2048) -> Capacity:
        """All three dimensions live, with limits on documents and cost that the one on tokens implies: they choose but never refuse."""
        return cls(tokens, tokens, tokens * tokens)


def best_fit(lengths: np.ndarray, cap: Capacity) -> tuple[np.ndarray, np.ndarray]:
    """For each length (at most cap.tokens): its sequence number and its offset there."""
    if len(lengths) and (lengths.max() > cap.tokens or lengths.min() < 1):
        raise ValueError("a piece is empty or longer than a sequence")
    if cap.score not in ("norm", "dot"):
        raise ValueError(f"unknown score {cap.score}")
    limits = [cap.tokens, cap.documents, cap.attention_cost]
    live = [k for k in range(3) if limits[k] is not None]
    full = np.array([limits[k] for k in live], np.int64)
    weight = np.array([cap.weights[k] for k in live]) / full.astype(float) ** 2
    order = np.argsort(-lengths, kind="stable")
    seq, off = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    bins: dict[tuple, list[tuple[int, int]]] = defaultdict(list)  # residual -> (sequence, tokens used)
    opened = at = 0
    values, counts = np.unique(lengths, return_counts=True)
    for size, count in zip(values[::-1].tolist(), counts[::-1].tolist()):
        item = np.array([(size, 1, size * size)[k] for k in live], np.int64)
        if (item > full).any():
            raise ValueError("a single piece exceeds a capacity")
        rows, done = order[at : at + count], 0
        at += count
        states = np.array(list(bins), np.int64).reshape(-1, len(live))
        fits = states[(states >= item).all(1)] if len(states) else states
        if len(fits):
            rest = fits - item
            worth = (weight * rest.astype(float) ** 2).sum(1) if cap.score == "norm" else -(weight * item * fits).sum(1)
            fits = fits[np.lexsort((*fits.T[::-1], worth))]
        for state in fits:
            if done == count:
                break
            each = int((state // item).min())
            own = bins[tuple(state.tolist())]
            while own and done < count:
                number, used = own.pop()
                k = min(each, count - done)
                seq[rows[done : done + k]] = number
                off[rows[done : done + k]] = used + size * np.arange(k)
                bins[tuple((state - k * item).tolist())].append((number, used + k * size))
                done += k
            if not own:
                del bins[tuple(state.tolist())]
        each = int((full // item).min())
        left = count - done
        if left:
            i = np.arange(left)
            seq[rows[done:]] = opened + i // each
            off[rows[done:]] = size * (i % each)
            for b in range(-(-left // each)):
                k = min(each, left - b * each)
                bins[tuple((full - k * item).tolist())].append((opened + b, k * size))
            opened += -(-left // each)
    return seq, off


def pieces(docs: DataFrame, vocabulary: str, end_id: int, max_tokens: int, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = False) -> DataFrame:
    """One row per piece of a document's ids; keep_ids adds them as little-endian unsigned 32-bit integers."""
    ship(docs.sparkSession)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = json_encoder(vocabulary, "words")
        end = np.array([end_id], np.uint32)
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                part = batch.slice(lo, 512)
                out: dict[str, list] = defaultdict(list)
                texts = [x or "" for x in part.column(1).to_pylist()]
                for doc, ids in zip(part.column(0).to_pylist(), enc.texts(texts)):
                    raw = np.concatenate([ids, end]).astype("<u4").tobytes()
                    for n, i in enumerate(range(0, len(raw), 4 * max_tokens)):
                        own = raw[i : i + 4 * max_tokens]
                        for k, v in (("doc_id", doc), ("piece", n), ("start", i // 4), ("length", len(own) // 4), ("ids_crc32", zlib.crc32(own))):
                            out[k].append(v)
                        if keep_ids:
                            out["ids"].append(own)
                yield pa.RecordBatch.from_pydict(out, schema)

    kinds = {"doc_id": pa.int64(), "piece": pa.int32(), "start": pa.int64(), "length": pa.int64(), "ids_crc32": pa.int64()} | ({"ids": pa.binary()} if keep_ids else {})
    schema = pa.schema(list(kinds.items()))
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return source.mapInArrow(cut, PIECES + (", ids binary" if keep_ids else ""))


def pack(pieces: DataFrame, cap: Capacity, shards: int = 1) -> DataFrame:
    """Adds sequence_id and offset to pieces(); any other columns stay."""
    ship(pieces.sparkSession)

    def place(table: pa.Table) -> pa.Table:
        table = table.sort_by([("length", "descending"), ("doc_id", "ascending"), ("piece", "ascending")])
        seq, off = best_fit(table.column("length").to_numpy(), cap)
        shard = table.column("shard")[0].as_py()
        return table.drop_columns(["shard"]).append_column("sequence_id", pa.array(seq + (shard << 40))).append_column("offset", pa.array(off))

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pieces.schema)
    dealt = pieces.withColumn("shard", F.pmod(F.xxhash64("doc_id", "piece", "start", "length", "ids_crc32"), F.lit(shards)))
    return dealt.groupBy("shard").applyInArrow(place, f"{fields}, sequence_id long, offset long")


def pack_documents(docs: DataFrame, vocabulary: str = "word_bpe_49k.json", end_id: int = 0, cap: Capacity = Capacity(), rows_per_shard: int = 100_000) -> DataFrame:
    """Tokenise documents, cut only those longer than a sequence, and pack all pieces."""
    shards = max(1, -(-docs.count() // rows_per_shard))
    return pack(pieces(docs, vocabulary, end_id, cap.tokens), cap, shards)


def sequences(packed: DataFrame) -> DataFrame:
    """Whole sequences of packed pieces that carry ids: sequence_id, n_tokens, ids."""
    rows = packed.groupBy("sequence_id").agg(F.array_sort(F.collect_list(F.struct("offset", "ids"))).alias("p"), F.sum("length").alias("n_tokens"))
    return rows.select("sequence_id", "n_tokens", F.aggregate("p", F.lit(b""), lambda a, x: F.concat(a, x["ids"])).alias("ids"))
