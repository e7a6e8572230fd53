"""Byte-level BPE over a whole corpus that encodes every distinct pre-token once.

Each input partition is read in blocks of whole documents. A block turns its pre-tokens into
positions in its own list of distinct ones, so the exploded (document, position, pre-token)
rows travel as one packed column of numbers. The distinct pre-tokens of all blocks are dealt
by hash into buckets (a row for each block and bucket that it has pre-tokens in). A task
streams the rows of a bucket, encodes each of the bucket's pre-tokens once, however many blocks
hold it, and sends the ids back; it holds one row and the bucket's distinct pre-tokens.
Blocks then put the ids of their documents together by position. Decoding joins ids with the
table of token bytes, which has at most one row per vocabulary entry.

Blocks are named by input partition and number, and both passes over the input carry a
digest of the block's content. Files and written tables have the same partitions at each
read; input that comes out of a shuffle need not, so it is written to the shared folder first.

Defined cases: a null text counts as empty; an empty table gives an empty result; repeated
rows give a row each; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walkcluster.llm import _vec
from walkcluster.llm._base import partitions, ship, written
from walkcluster.llm.tokenizers_ import rank_table

#: Characters of a block; one longer document makes a block of its own.
BLOCK_CHARS = 4_000_000
#: White space as the rank files' library understands it.
_SPACES = r"\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
_state: dict = {}


def _pattern():
    if "pattern" not in _state:
        import regex
        from walkcluster._tokenizer_assets import PATTERN

        p = PATTERN.replace(r"[^\s\p{L}\p{N}]", rf"[^{_SPACES}\p{{L}}\p{{N}}]").replace(r"\S", f"[^{_SPACES}]").replace(r"\s", f"[{_SPACES}]")
        _state["pattern"] = regex.compile(p)
    return _state["pattern"]


def _encoding(ranks: str):
    if ("enc", ranks) not in _state:
        import tiktoken
        from walkcluster._tokenizer_assets import PATTERN

        _state["enc", ranks] = tiktoken.Encoding("ranks", pat_str=PATTERN, mergeable_ranks=rank_table(ranks), special_tokens={})
    return _state["enc", ranks]


def _token_bytes(ranks: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The token-byte table as arrays: pool of bytes, offset and length by id."""
    if ("bytes", ranks) not in _state:
        table = rank_table(ranks)
        size = np.zeros(max(table.values()) + 1, np.int64)
        by_id = [b""] * len(size)
        for b, k in table.items():
            by_id[k], size[k] = b, len(b)
        off = np.cumsum(size) - size
        _state["bytes", ranks] = np.frombuffer(b"".join(by_id), np.uint8), off, size
    return _state["bytes", ranks]


def _split(texts: list[str]) -> tuple[np.ndarray, np.ndarray, list]:
    """Keys of all pre-tokens in order, their number by text, and how to spell them: (text, begin, end) arrays."""
    joined = "".join(texts)
    cp = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
    size = np.fromiter(map(len, texts), np.int64, len(texts))
    bound = np.concatenate([[0], np.cumsum(size)])
    first = np.zeros(len(cp), bool)
    first[bound[:-1][size > 0]] = True
    start = _vec.pieces_with_spaces(cp, first, _vec.tables()["cls"][cp])
    begin = np.nonzero(start)[0]
    end = np.append(begin[1:], len(cp))
    return _vec.span_keys(cp, begin, end), np.diff(np.searchsorted(begin, bound)), [joined, begin, end]


def _plain(text: str) -> bool:
    if text.isascii():
        return True
    cp = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    return bool(cp.max() < _vec.TABLE and not (_vec.tables()["cls"][cp] == _vec.FOREIGN).any())


def _block(texts: list[str]) -> tuple[list[bytes], np.ndarray, np.ndarray, np.ndarray]:
    """Distinct pre-tokens by falling frequency, their keys, the position of each pre-token among them, and counts by text."""
    keys: list[np.ndarray] = []
    spelled: list = []  # how to spell each part's pre-tokens
    counts = np.zeros(len(texts), np.int64)
    run: list[int] = []
    held = 0

    def take(own: np.ndarray, spell) -> None:
        keys.append(own)
        spelled.append(spell)

    def plain(parts: list[str]) -> np.ndarray:
        own, n, (joined, begin, end) = _split(parts)
        take(own, lambda i: joined[begin[i] : end[i]])
        return n

    def flush() -> None:
        nonlocal held
        if run:
            counts[run] = plain([texts[i] for i in run])
            run.clear()
        held = 0

    for i, text in enumerate(texts):
        if not text:
            continue
        if _plain(text):
            parts = _vec.windows(text)
            if len(parts) == 1:
                run.append(i)
                held += len(text)
                if held >= _vec.WINDOW // 2:
                    flush()
                continue
            flush()
            for p in parts:
                counts[i] += plain([p])[0]
        else:
            flush()
            found = _pattern().findall(text)
            own = np.array([int.from_bytes(hashlib.blake2b(w.encode("utf-8", "surrogatepass"), digest_size=8).digest(), "little") | 1 for w in found], np.uint64)
            take(own, found.__getitem__)
            counts[i] = len(found)
    flush()
    flat = np.concatenate(keys) if keys else np.zeros(0, np.uint64)
    names, where, back, often = np.unique(flat, return_index=True, return_inverse=True, return_counts=True)
    order = np.lexsort((names, -often))  # frequent ones first, so that most positions are small
    rank = np.empty(len(order), np.int64)
    rank[order] = np.arange(len(order))
    ends = np.cumsum([len(k) for k in keys])
    part = np.searchsorted(ends, where[order], side="right")
    within = where[order] - (ends - [len(k) for k in keys])[part] if len(order) else order
    words = [spelled[k](i).encode("utf-8", "surrogatepass") for k, i in zip(part.tolist(), within.tolist())]
    return words, names[order], rank[back], counts


def _packed(x: np.ndarray) -> bytes:
    """Numbers by frequency rank would be small; planes of their bytes compress well."""
    x = x.astype("<u4")
    return zstandard.compress(np.ascontiguousarray(x.view(np.uint8).reshape(-1, 4).T).tobytes(), 3)


def _unpacked(b: bytes) -> np.ndarray:
    raw = np.frombuffer(zstandard.decompress(b), np.uint8)
    return np.ascontiguousarray(raw.reshape(4, -1).T).view("<u4").ravel()


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[str, list, tuple]]:
    part, number, ids, texts, held = TaskContext.get().partitionId(), 0, [], [], 0
    for batch in batches:
        for lo in range(0, batch.num_rows, 256):
            own = batch.slice(lo, 256)
            for doc, text in zip(own.column(0).to_pylist(), own.column(1).to_pylist()):
                ids.append(doc)
                texts.append(text or "")
                held += len(text or "")
                if held >= BLOCK_CHARS:
                    yield f"{part}-{number}", ids, _block(texts)
                    number, ids, texts, held = number + 1, [], [], 0
    if ids:
        yield f"{part}-{number}", ids, _block(texts)


def _digest(keys: np.ndarray) -> bytes:
    return hashlib.blake2b(keys.tobytes(), digest_size=16).digest()


def _same_at_each_read(source: DataFrame) -> DataFrame:
    """source, written first if a shuffle or a cache deals its rows."""
    plan = source._jdf.queryExecution().executedPlan().toString()
    return written(source, "source") if re.search("Exchange|InMemoryTableScan|ExistingRDD", plan) else source


def encode_documents(docs: DataFrame, ranks: str = "byte_bpe_multi_50k.tiktoken", id_col: str = "doc_id", text_col: str = "text", buckets: int | None = None) -> DataFrame:
    """doc_id, ids (binary, little-endian unsigned 32-bit) of every document."""
    spark = docs.sparkSession
    ship(spark)
    buckets = buckets or 2 * partitions(spark)
    source = _same_at_each_read(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")))

    def words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = pa.schema([("bucket", pa.int32()), ("block", pa.string()), ("words", pa.binary())])
        for name, _, (own, keys, _, _) in _blocks(batches):
            to = (keys % np.uint64(buckets)).astype(np.int64)
            order = np.argsort(to, kind="stable")
            full, first = np.unique(to[order], return_index=True)
            rows = []
            for at in np.split(order, first[1:]) if len(full) else []:
                dealt = [own[i] for i in at.tolist()]
                rows.append(len(dealt).to_bytes(4, "little") + zstandard.compress(np.array([len(w) for w in dealt], "<u4").tobytes() + b"".join(dealt), 3))
            yield pa.RecordBatch.from_pydict({"bucket": full.astype(np.int32), "block": [name] * len(full), "words": rows}, kinds)

    def known(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = _encoding(ranks)
        kinds = pa.schema([("block", pa.string()), ("bucket", pa.int32()), ("ids", pa.binary())])
        ids: dict[bytes, bytes] = {}
        at = None
        for batch in batches:
            for bucket, block, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)):
                if bucket != at:
                    ids, at = {}, bucket
                blob = blob.as_py()
                n, raw = int.from_bytes(blob[:4], "little"), zstandard.decompress(blob[4:])
                ends = np.cumsum(np.frombuffer(raw, "<u4", n).astype(np.int64)) + 4 * n
                got, lo = [], 4 * n
                for hi in ends.tolist():
                    w = raw[lo:hi]
                    lo = hi
                    if w not in ids:
                        ids[w] = np.array(enc.encode_ordinary(w.decode("utf-8", "surrogatepass")), "<u4").tobytes()
                    got.append(ids[w])
                flat = np.frombuffer(b"".join(got), "<u4")
                sizes = _packed(np.array([len(x) // 4 for x in got], "<u4"))
                yield pa.RecordBatch.from_pydict({"block": [block], "bucket": [bucket], "ids": [len(sizes).to_bytes(4, "little") + sizes + _packed(flat)]}, kinds)

    def positions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = pa.schema([("block", pa.string()), ("doc_ids", pa.list_(pa.int64())), ("counts", pa.list_(pa.int64())), ("at", pa.binary()), ("owners", pa.binary()), ("digest", pa.binary())])
        for name, ids, (_, keys, at, counts) in _blocks(batches):
            owners = keys % np.uint64(buckets)
            row = {"block": [name], "doc_ids": [ids], "counts": [counts], "at": [_packed(at)], "owners": [_packed(owners)], "digest": [_digest(keys)]}
            yield pa.RecordBatch.from_pydict(row, kinds)

    def together(left: pa.Table, right: pa.Table) -> pa.Table:
        out: dict[str, list] = {"doc_id": [], "ids": []}
        for r in range(left.num_rows):
            owners = _unpacked(left.column("owners")[r].as_py()).astype(np.int64)
            at = _unpacked(left.column("at")[r].as_py()).astype(np.int64)
            size, off, pools, base = np.zeros(len(owners), np.int64), np.zeros(len(owners), np.int64), [], 0
            for k in range(right.num_rows):
                blob = right.column("ids")[k].as_py()
                m = int.from_bytes(blob[:4], "little")
                own, flat = _unpacked(blob[4 : 4 + m]).astype(np.int64), _unpacked(blob[4 + m :])
                where = np.nonzero(owners == right.column("bucket")[k].as_py())[0]
                if len(where) != len(own):
                    raise ValueError("a block changed between two reads of the input")
                size[where], off[where] = own, base + np.cumsum(own) - own
                pools.append(flat)
                base += len(flat)
            pool = np.concatenate(pools) if pools else np.zeros(0, np.uint32)
            if len(owners) and not size.all():
                raise ValueError("a block changed between two reads of the input")
            lo = 0
            for doc, n in zip(left.column("doc_ids")[r].as_py(), left.column("counts")[r].as_py()):
                own = at[lo : lo + n]
                lo += n
                out["doc_id"].append(doc)
                out["ids"].append(_vec.ragged(pool, off[own], size[own]).astype("<u4").tobytes())
        return pa.Table.from_pydict(out, pa.schema([("doc_id", pa.int64()), ("ids", pa.binary())]))

    dealt = source.mapInArrow(words, "bucket int, block string, words binary").repartition("bucket").sortWithinPartitions("bucket")
    encoded = dealt.mapInArrow(known, "block string, bucket int, ids binary")
    placed = source.mapInArrow(positions, "block string, doc_ids array<long>, counts array<long>, at binary, owners binary, digest binary")
    return placed.groupBy("block").cogroup(encoded.groupBy("block")).applyInArrow(together, "doc_id long, ids binary")


def decode_documents(encoded: DataFrame, ranks: str = "byte_bpe_multi_50k.tiktoken") -> DataFrame:
    """Adds decoded (binary) to rows of doc_id, ids."""
    ship(encoded.sparkSession)

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pool, off, size = _token_bytes(ranks)
        for batch in batches:
            for lo in range(0, batch.num_rows, 64):
                own = batch.slice(lo, 64)
                raw = [np.frombuffer(x.as_buffer(), "<u4").astype(np.int64) for x in own.column(1)]
                text = [_vec.ragged(pool, off[x], size[x]).tobytes() for x in raw]
                yield pa.RecordBatch.from_arrays([own.column(0), own.column(1), pa.array(text, pa.binary())], ["doc_id", "ids", "decoded"])

    return encoded.select("doc_id", "ids").mapInArrow(decode, "doc_id long, ids binary, decoded binary")


def encoding_digest(docs: DataFrame, ranks: str = "byte_bpe_multi_50k.tiktoken") -> DataFrame:
    """doc_id, n_tokens and digests of ids and of the bytes they decode to."""
    both = decode_documents(encode_documents(docs, ranks), ranks)
    return both.select(
        "doc_id",
        (F.octet_length("ids") / 4).cast("long").alias("n_tokens"),
        F.sha2("ids", 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )
