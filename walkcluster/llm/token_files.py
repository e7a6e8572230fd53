"""Token ids in compressed files: interleaved range coding with one frequency table for all blocks.

A file set is a Parquet table of independent blocks beside a table of symbol frequencies that
all blocks share. Documents lie in ascending order of their ids; a block holds whole
documents of at least BLOCK tokens in all (one more document than fits below that).

Bytes of a block: header (magic, version, precision, lanes, tokens, words, checkpoints, CRC-32
of the tokens), CRC-32 of the first part's tokens, final states of the lanes, checkpoints (step,
word position, CRC-32 of the tokens from there to the next one, states), words.
Token i belongs to lane i mod lanes; lanes are independent coders with 64-bit states that
share one stream of 32-bit words. A checkpoint lets a reader start in the middle, so parts of
one block can be decoded in parallel; the checksum of each part must hold, and that of the block.

Defined cases: a null text counts as empty; null ids come first; rows with equal ids are in
the order of a hash of their texts and then of the texts, so they need not share a part; an empty table gives an empty file set; other columns are ignored.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from walkcluster.llm._base import drop_written, fresh_path, ship
from walkcluster.llm.tokenizers_ import json_encoder

BITS, LANES, BLOCK, EVERY = 20, 2048, 1 << 18, 64
_LOW = np.uint64(1 << 31)
_HEAD = struct.Struct("<4sHHIQQII")
_POINT = struct.Struct("<QQI")
_MAGIC, _VERSION = b"IRCB", 2


def normalised(counts: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Frequencies that add up to 2^bits, at least 1 for every symbol that occurs."""
    total, size = int(counts.sum()), 1 << bits
    if not total:
        return np.zeros(len(counts), np.uint32)
    if np.count_nonzero(counts) > size:
        raise ValueError("more symbols than slots")
    f = np.where(counts > 0, np.maximum(1, counts.astype(np.float64) * size // total), 0).astype(np.int64)
    spare = size - int(f.sum())
    order = np.argsort(-f, kind="stable")
    if spare > 0:
        f[order[0]] += spare
    for k in order:
        if spare >= 0:
            break
        take = min(int(f[k]) - 1, -spare)
        f[k] -= take
        spare += take
    return f.astype(np.uint32)


class Coder:
    """Encodes and decodes blocks by one frequency table."""

    def __init__(self, freq: np.ndarray, bits: int = BITS) -> None:
        self.bits, self.freq = bits, freq.astype(np.uint64)
        self.cum = np.concatenate([[0], np.cumsum(self.freq)]).astype(np.uint64)
        self._slots: np.ndarray | None = None

    @property
    def slots(self) -> np.ndarray:
        if self._slots is None:
            kind = np.uint16 if len(self.freq) <= 1 << 16 else np.uint32
            self._slots = np.repeat(np.arange(len(self.freq), dtype=kind), self.freq.astype(np.int64))
        return self._slots

    def encode(self, ids: np.ndarray, lanes: int = LANES, every: int = EVERY) -> bytes:
        n = len(ids)
        if n and (ids.max() >= len(self.freq) or not self.freq[ids].all()):
            raise ValueError("a token is missing from the frequency table")
        steps = -(-n // lanes)
        x = np.full(lanes, _LOW, np.uint64)
        f_all, c_all = self.freq[ids], self.cum[ids]
        limit = np.uint64(((1 << 31) >> self.bits) << 32)
        bits, chunks, marks, count = np.uint64(self.bits), [], [], 0
        for s in range(steps - 1, -1, -1):
            f, c = f_all[s * lanes : (s + 1) * lanes], c_all[s * lanes : (s + 1) * lanes]
            y = x[: len(f)]
            over = y >= limit * f
            if over.any():
                words = (y[over] & np.uint64(0xFFFFFFFF)).astype("<u4")
                chunks.append(words)
                count += len(words)
                y[over] >>= np.uint64(32)
            q = y // f
            y[:] = (q << bits) + (y - q * f) + c
            if s and s % every == 0:
                marks.append((s, count, x.copy()))
        body = b"".join(w.tobytes() for w in chunks[::-1])
        head = _HEAD.pack(_MAGIC, _VERSION, self.bits, lanes, n, count, len(marks), zlib.crc32(ids.astype("<u4").tobytes()))
        cuts = [0, *(s * lanes for s, _, _ in marks[::-1]), n]
        crcs = [zlib.crc32(ids[lo:hi].astype("<u4").tobytes()) for lo, hi in zip(cuts, cuts[1:])]
        points = b"".join(_POINT.pack(s, count - k, crc) + st.astype("<u8").tobytes() for (s, k, st), crc in zip(marks[::-1], crcs[1:]))
        return head + struct.pack("<I", crcs[0]) + x.astype("<u8").tobytes() + points + body

    def _run(self, x: np.ndarray, words: np.ndarray, at: int, n: int, lanes: int) -> np.ndarray:
        out = np.zeros(n, np.uint32)
        mask, bits = np.uint64((1 << self.bits) - 1), np.uint64(self.bits)
        slots, freq, cum = self.slots, self.freq, self.cum
        for lo in range(0, n, lanes):
            k = min(lanes, n - lo)
            y = x[:k]
            slot = y & mask
            sym = slots[slot]
            out[lo : lo + k] = sym
            y = freq[sym] * (y >> bits) + slot - cum[sym]
            low = y < _LOW
            m = int(np.count_nonzero(low))
            if m:
                y[low] = (y[low] << np.uint64(32)) | words[at : at + m]
                at += m
            x[:k] = y
        return out

    @staticmethod
    def open(block: bytes) -> dict:
        magic, version, bits, lanes, n, count, marks, crc = _HEAD.unpack_from(block)
        if magic != _MAGIC or version != _VERSION:
            raise ValueError("not a block of this format")
        at = _HEAD.size
        entries = [(0, 0, struct.unpack_from("<I", block, at)[0], np.frombuffer(block, "<u8", lanes, at + 4))]
        at += 4 + 8 * lanes
        for _ in range(marks):
            s, k, part = _POINT.unpack_from(block, at)
            entries.append((s, k, part, np.frombuffer(block, "<u8", lanes, at + _POINT.size)))
            at += _POINT.size + 8 * lanes
        return {"bits": bits, "lanes": lanes, "n": n, "crc": crc, "entries": entries, "words": np.frombuffer(block, "<u4", count, at).astype(np.uint64)}

    def decode_part(self, b: dict, k: int) -> np.ndarray:
        """Tokens from checkpoint k to the next one, held against their checksum."""
        s, at, crc, states = b["entries"][k]
        end = b["entries"][k + 1][0] * b["lanes"] if k + 1 < len(b["entries"]) else b["n"]
        ids = self._run(states.astype(np.uint64).copy(), b["words"], at, end - s * b["lanes"], b["lanes"])
        if zlib.crc32(ids.astype("<u4").tobytes()) != crc:
            raise ValueError("checksum of a part does not hold")
        return ids

    def decode(self, block: bytes) -> np.ndarray:
        b = self.open(block)
        parts = [self.decode_part(b, k) for k in range(len(b["entries"]))]
        ids = np.concatenate(parts) if len(parts) > 1 else parts[0]
        if zlib.crc32(ids.astype("<u4").tobytes()) != b["crc"]:
            raise ValueError("checksum of a block does not hold")
        return ids


#: The texts in shuffle files go when the plain ids are written.
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_ROWS = "part int, block int, part_start long, n_tokens long, doc_ids array<long>, lengths array<long>, "


def token_blocks(docs: DataFrame, path: str, vocabulary: str, end_id: int) -> DataFrame:
    """Encode documents (doc_id, text) in ascending order of their ids, once, into a table of blocks of plain ids at path."""
    ship(docs.sparkSession)

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = json_encoder(vocabulary, "spaces")
        part, block, before = TaskContext.get().partitionId(), 0, 0
        held: list[np.ndarray] = []
        docs_, sizes, total = [], [], 0
        end = np.array([end_id], np.uint32)

        def flush() -> pa.RecordBatch:
            ids = np.concatenate(held)
            ids = ids.astype("<u2" if ids.max() < 1 << 16 else "<u4")
            row = {"part": [part], "block": [block], "part_start": [before], "n_tokens": [len(ids)], "doc_ids": [docs_], "lengths": [sizes], "width": [ids.itemsize], "ids": [ids.tobytes()]}
            return pa.RecordBatch.from_pydict(row, _schema(("width", pa.int32()), ("ids", pa.binary())))

        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                own = batch.slice(lo, 512)
                for doc, ids in zip(own.column(0).to_pylist(), enc.texts([x or "" for x in own.column(1).to_pylist()])):
                    held += [ids, end]
                    docs_.append(doc)
                    sizes.append(len(ids) + 1)
                    total += len(ids) + 1
                    if total >= BLOCK:
                        yield flush()
                        before += total
                        block += 1
                        held, docs_, sizes, total = [], [], [], 0
        if docs_:
            yield flush()

    by = [F.col("doc_id").asc_nulls_first(), F.col("hash").asc()]
    ordered = docs.withColumn("hash", F.xxhash64("text")).repartitionByRange(*by).sortWithinPartitions(*by, F.col("text").asc_nulls_first())
    plain = ordered.select("doc_id", "text").mapInArrow(encode, _ROWS + "width int, ids binary")
    spark = docs.sparkSession
    before = spark.conf.get(_CLEANUP, None)
    spark.conf.set(_CLEANUP, "true")
    try:
        plain.write.option("compression", "none").parquet(path)
    finally:
        spark.conf.unset(_CLEANUP) if before is None else spark.conf.set(_CLEANUP, before)
    out = spark.read.schema(plain.schema).parquet(path)
    out._wc_path = path
    return out


def _schema(*last: tuple[str, pa.DataType]) -> pa.Schema:
    return pa.schema([("part", pa.int32()), ("block", pa.int32()), ("part_start", pa.int64()), ("n_tokens", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("lengths", pa.list_(pa.int64())), *last])


def _plain_ids(batch: pa.RecordBatch) -> Iterator[np.ndarray]:
    """The ids of rows whose last columns are width, ids."""
    width = batch.column(batch.num_columns - 2).to_pylist()
    for w, ids in zip(width, batch.column(batch.num_columns - 1)):
        yield np.frombuffer(ids.as_buffer(), f"<u{w}")


def token_counts(plain: DataFrame) -> DataFrame:
    """How often each token occurs in blocks of plain ids: token, n."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << 16, np.int64)
        for batch in batches:
            for ids in _plain_ids(batch):
                own = np.bincount(ids, minlength=len(total))
                own[: len(total)] += total
                total = own
        at = np.nonzero(total)[0]
        yield pa.RecordBatch.from_pydict({"token": at.astype(np.int32), "n": total[at]}, pa.schema([("token", pa.int32()), ("n", pa.int64())]))

    return plain.select("width", "ids").mapInArrow(count, "token int, n long").groupBy("token").agg(F.sum("n").alias("n"))


def write_token_files(docs: DataFrame, path: str, vocabulary: str = "byte_bpe_50k.json", end_id: int = 2, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Encode all documents in ascending order of their ids into a file set at path.

    Texts are encoded once: their plain ids lie in a table beside the file set until the blocks are written.
    """
    spark = docs.sparkSession
    plain = token_blocks(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")), f"{path}-plain", vocabulary, end_id)
    rows = token_counts(plain).collect()  # at most one row per vocabulary entry
    counts = np.zeros(max([r.token for r in rows], default=0) + 1, np.int64)
    for r in rows:
        counts[r.token] = r.n
    freq = normalised(counts)
    spark.createDataFrame([(BITS, freq.astype("<u4").tobytes())], "bits int, freq binary").coalesce(1).write.parquet(f"{path}/table")

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = Coder(freq)
        for batch in batches:
            for r, ids in enumerate(_plain_ids(batch)):
                own = [batch.column(c).slice(r, 1) for c in range(6)]
                yield pa.RecordBatch.from_arrays([*own, pa.array([coder.encode(ids)], pa.binary())], schema=_schema(("payload", pa.binary())))

    plain.mapInArrow(code, _ROWS + "payload binary").write.option("compression", "none").parquet(f"{path}/blocks")
    drop_written(plain)


def read_token_files(spark: SparkSession, path: str) -> DataFrame:
    """Documents of a file set: doc_id, start (tokens of all documents before it), n_tokens, ids_crc32, ids (binary)."""
    ship(spark)
    blocks = spark.read.parquet(f"{path}/blocks")
    table = spark.read.parquet(f"{path}/table").first()  # one row, bounded by the vocabulary
    freq, bits = np.frombuffer(bytes(table.freq), "<u4"), table.bits
    totals = blocks.groupBy("part").agg(F.sum("n_tokens").alias("n"))  # one row per written part
    offsets = totals.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("base"))
    kinds = pa.schema([("doc_id", pa.int64()), ("part", pa.int32()), ("within", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64()), ("ids", pa.binary())])

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = Coder(freq, bits)
        for batch in batches:
            for r in range(batch.num_rows):
                part, start, docs_, sizes, payload = (batch.column(c)[r] for c in range(5))
                ids = coder.decode(payload.as_buffer().to_pybytes()).astype("<u4")
                sizes, at = np.array(sizes.as_py(), np.int64), 0
                ends = np.cumsum(sizes)
                raw = [ids[e - s : e].tobytes() for s, e in zip(sizes.tolist(), ends.tolist())]
                out = {"doc_id": docs_.as_py(), "part": [part.as_py()] * len(raw), "within": start.as_py() + ends - sizes, "n_tokens": sizes, "ids_crc32": [zlib.crc32(x) for x in raw], "ids": raw}
                yield pa.RecordBatch.from_pydict(out, kinds)

    got = blocks.select("part", "part_start", "doc_ids", "lengths", "payload").mapInArrow(decode, "doc_id long, part int, within long, n_tokens long, ids_crc32 long, ids binary")
    return got.join(offsets, "part").select("doc_id", (F.col("base") + F.col("within")).alias("start"), "n_tokens", "ids_crc32", "ids")


def token_file_digest(docs: DataFrame, vocabulary: str = "byte_bpe_50k.json", end_id: int = 2) -> DataFrame:
    """Write documents as a file set in the shared folder, read it back, and describe each document."""
    spark = docs.sparkSession
    path = fresh_path(spark, "tokens")
    write_token_files(docs, path, vocabulary, end_id)
    return read_token_files(spark, path).drop("ids")
