"""WARC archives as tables of record chunks.

An archive is a table of rows (archive, record_no, record_id, chunk_no, data, digest_so_far):
chunk 0 holds a record's header, later chunks hold its block, CHUNK bytes each, and the last ends
with the two line ends that close a record. The data of an archive in order of record and
chunk number is a WARC/1.1 file. digest_so_far is the SHA-1 of all payload bytes up to and
with the chunk, so a reader checks each chunk as it comes and holds one at a time; payloads
of any length pass through writer and reader as views of CHUNK bytes.

Of payloads that are equal and have at least min_revisit bytes, the row with the largest id
gets a response record and the others get revisit records that name it. Payloads are equal
when SHA-1, SHA-256 and length are.

Defined cases: a null payload is empty and has a response record; rows with a null id have no
URI of their own to be revisited by, so they are never the response while another copy has
an id; of repeated rows with one id and payload one is the response and the rest revisit it;
an empty table gives an empty archive; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from walkcluster.llm._base import fresh_path, ship

CHUNK = 1 << 20
MIN_REVISIT = 1000
_ARCHIVE = "archive int, record_no long, record_id string, chunk_no int, data binary, digest_so_far string"
_DATE = "2024-01-01T00:00:00Z"
_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_FIELD = re.compile(rb"^([A-Za-z-]+): *(.*?)\r$", re.M)


def with_types(pages: DataFrame, id_col: str, payload_col: str, min_revisit: int = MIN_REVISIT) -> DataFrame:
    """page_id, url, payload, size, sha1, record_type, refers_to."""
    spark = pages.sparkSession
    salts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    url = F.col("url").cast("string") if "url" in pages.columns else F.lit(None).cast("string")
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), url.alias("url"), F.coalesce(F.col(payload_col), F.lit("")).alias("payload"))
    size, sha1, both = F.octet_length("payload").cast("long"), F.sha1("payload"), F.concat(F.unhex(F.sha1("payload")), F.unhex(F.sha2("payload", 256)))
    salt = F.pmod(F.xxhash64("page_id"), F.lit(salts)).cast("int")
    keyed = rows.select("page_id", salt.alias("salt"), size.alias("size"), both.alias("key")).where(F.col("size") >= min_revisit)
    per_salt = keyed.groupBy("key", "salt").agg(F.max("page_id").alias("top"), F.count(F.lit(1)).alias("n"))
    merged = per_salt.groupBy("key").agg(F.max("top").alias("top"), F.sum("n").alias("n")).where("n > 1")
    routed = per_salt.select("key", "salt").join(merged, "key")
    copy_no = F.row_number().over(Window.partitionBy("key", "salt", "page_id").orderBy(F.lit(1)))
    full = rows.select("page_id", "url", "payload", size.alias("size"), sha1.alias("sha1"), both.alias("key"), salt.alias("salt"))
    typed = full.join(routed, ["key", "salt"], "left").withColumn("copy_no", F.when(F.col("n") > 1, copy_no).otherwise(1))
    first = F.col("n").isNull() | (F.col("page_id").eqNullSafe(F.col("top")) & (F.col("copy_no") == 1))
    return typed.select("page_id", "url", "payload", "size", "sha1", F.when(first, "response").otherwise("revisit").alias("record_type"), F.when(~first, F.col("top")).alias("refers_to"))


def _uri(page: int | None, sha1: str, named: bool, archive: int, number: int) -> str:
    """Records that others may refer to are named by id and payload, the rest by their place; so no two share a name."""
    if page is None:
        return f"urn:row:{archive}-{number}"
    return f"urn:page:{page}:{sha1}" if named else f"urn:page:{page}:{archive}-{number}"


def record_chunks(page: int | None, url: str | None, payload: memoryview, size: int, sha1: str, kind: str, refers_to: int | None, uri: str) -> Iterator[tuple[bytes, str]]:
    """Chunks of one record and the digest of the payload so far."""
    head = [b"WARC/1.1", b"WARC-Type: " + kind.encode(), f"WARC-Record-ID: <{uri}>".encode(), f"WARC-Date: {_DATE}".encode()]
    target = re.sub(r"[\r\n]", " ", url or "")
    if target:
        head.append(b"WARC-Target-URI: " + target.encode("utf-8", "surrogatepass"))
    head += [b"WARC-Payload-Digest: sha1:" + sha1.encode(), b"X-Payload-Length: " + str(size).encode()]
    if page is not None:
        head.append(b"X-Page: " + str(page).encode())
    if kind == "revisit":
        head.append(b"WARC-Profile: " + _PROFILE.encode())
        if refers_to is not None:
            head += [f"WARC-Refers-To: <{_uri(refers_to, sha1, True, 0, 0)}>".encode(), b"X-Refers-To-Page: " + str(refers_to).encode()]
        payload = memoryview(b"")
    head += [b"Content-Type: text/html; charset=utf-8", b"Content-Length: " + str(len(payload)).encode()]
    h = hashlib.sha1()
    yield b"\r\n".join(head) + b"\r\n\r\n", h.hexdigest()
    for lo in range(0, len(payload), CHUNK):
        part = payload[lo : lo + CHUNK]
        h.update(part)
        yield bytes(part), h.hexdigest()
    yield b"\r\n\r\n", h.hexdigest()


def write_archives(pages: DataFrame, path: str, id_col: str = "page_id", payload_col: str = "html", min_revisit: int = MIN_REVISIT) -> None:
    """One archive per task, as chunk rows under path."""
    ship(pages.sparkSession)
    kinds = pa.schema([("archive", pa.int32()), ("record_no", pa.int64()), ("record_id", pa.string()), ("chunk_no", pa.int32()), ("data", pa.binary()), ("digest_so_far", pa.string())])

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        archive, number = TaskContext.get().partitionId(), 0
        out: list[tuple] = []
        held = 0
        for batch in batches:
            for r in range(batch.num_rows):
                page, url, payload, size, sha1, kind, refers = (batch.column(c)[r] for c in range(7))
                view = memoryview(payload.as_buffer() or b"")
                uri = _uri(page.as_py(), sha1.as_py(), kind.as_py() == "response" and size.as_py() >= min_revisit, archive, number)
                for k, (data, sofar) in enumerate(record_chunks(page.as_py(), url.as_py(), view, size.as_py(), sha1.as_py(), kind.as_py(), refers.as_py(), uri)):
                    out.append((archive, number, uri, k, data, sofar))
                    held += len(data)
                    if held > 4 * CHUNK:
                        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), kinds)], schema=kinds)
                        out, held = [], 0
                number += 1
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), kinds)], schema=kinds)

    with_types(pages, id_col, payload_col, min_revisit).mapInArrow(write, _ARCHIVE).write.option("compression", "zstd").parquet(path)


class RecordReader:
    """Takes the chunks of one record in order and checks them as they come."""

    def __init__(self) -> None:
        self.fields: dict[str, str] | None = None
        self.size = 0
        self.hash = hashlib.sha1()

    def feed(self, data: memoryview, sofar: str) -> None:
        if self.fields is None:
            raw = bytes(data)
            if not raw.startswith(b"WARC/1.1\r\n") or not raw.endswith(b"\r\n\r\n"):
                raise ValueError("a record does not begin with a header")
            self.fields = {k.decode().lower(): v.decode("utf-8", "surrogatepass") for k, v in _FIELD.findall(raw)}
            self.left = int(self.fields["content-length"])
            return
        if self.left:
            self.size += len(data)
            self.left -= len(data)
            self.hash.update(data)
            if self.left < 0 or self.hash.hexdigest() != sofar:
                raise ValueError("a chunk does not fit its record's digest")
        elif bytes(data) != b"\r\n\r\n":
            raise ValueError("a record does not end where its length says")
        else:
            self.closed = True

    def close(self) -> dict:
        f = self.fields or {}
        if not getattr(self, "closed", False) or self.left:
            raise ValueError("a record is cut short")
        digest = f["warc-payload-digest"].removeprefix("sha1:")
        if f["warc-type"] == "response" and (self.hash.hexdigest() != digest or self.size != int(f["x-payload-length"])):
            raise ValueError("a payload does not fit its digest")
        number = lambda k: int(f[k]) if k in f else None
        return {"record_id": f["warc-record-id"].strip("<>"), "page_id": number("x-page"), "url": f.get("warc-target-uri"), "payload_bytes": int(f["x-payload-length"]), "payload_digest": digest, "record_type": f["warc-type"], "refers_to": number("x-refers-to-page")}


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """One row per record, each checked chunk by chunk: record_id, page_id, url, payload_bytes, payload_digest, record_type, refers_to."""
    ship(spark)
    kinds = pa.schema([("record_id", pa.string()), ("page_id", pa.int64()), ("url", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64())])

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, reader, rows = None, None, []
        for batch in batches:
            for a, n, k, data, sofar in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), batch.column(3), batch.column(4).to_pylist()):
                if (a, n) != key:
                    if reader is not None:
                        rows.append(reader.close())
                    if len(rows) >= 1000:
                        yield pa.RecordBatch.from_pylist(rows, kinds)
                        rows = []
                    key, reader, expect = (a, n), RecordReader(), 0
                if k != expect:
                    raise ValueError("a chunk is missing")
                expect += 1
                reader.feed(memoryview(data.as_buffer()), sofar)
        if reader is not None:
            rows.append(reader.close())
        if rows:
            yield pa.RecordBatch.from_pylist(rows, kinds)

    chunks = spark.read.parquet(path).select("archive", "record_no", "chunk_no", "data", "digest_so_far")
    ordered = chunks.repartition("archive", "record_no").sortWithinPartitions("archive", "record_no", "chunk_no")
    return ordered.mapInArrow(read, "record_id string, page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long")


def warc_bytes(chunks: Iterable) -> Iterator[bytes]:
    """The bytes of one archive's WARC file from its chunk rows in order (for export by a file writer)."""
    for row in chunks:
        yield bytes(row.data)


def archive_round_trip(pages: DataFrame) -> DataFrame:
    """Write pages into archives in the shared folder and read them back."""
    path = fresh_path(pages.sparkSession, "warc")
    write_archives(pages, path)
    return read_archives(pages.sparkSession, path).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
