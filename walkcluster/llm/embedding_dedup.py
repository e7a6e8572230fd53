"""Near-duplicate vectors: spherical k-means cells, blocked cosine products, one kept per group.

Centroids are fitted on at most MAX_FIT vectors (those with the smallest hashes), and every
vector gets a home cell, its nearest centroid. A vector x reaches
a cell if a vector that links with it may be at home there: if cos(x, y) >= t then
|x - y| <= r = sqrt(2 - 2t), so a home c of y satisfies x.c' - x.c <= r |c' - c| for every
centroid c', and the angle from x to c is at most the cell's largest home angle plus
arccos(t). Two vectors that link reach each other's cells, so comparing, for each pair of
cells, the rows of either that reach the other loses nothing at any number of cells.
Near-duplicates are cheap; vectors spread evenly over many dimensions reach nearly every
cell, and then the work is that of comparing all pairs in blocks.

A cell's rows are dealt to blocks of about BLOCK rows by a hash; each pair of blocks is a group of
its own. A group returns, for each vector, the number of its links there and the smallest id of
its part of the group's link graph, so output is linear in the rows. Products are taken in
single precision first; those that rounding could move across the threshold are taken again
in double precision.

Equal vectors are one row with a count from the start. Vectors of different lengths never
link; the most common length has centroids, and each other length (a fault of the data) is a
cell of its own.

Defined cases: vectors that are null, empty, zero, or hold null or non-finite components link with
nothing and stay, each as a row of its own; a null id links with nothing; repeated ids are rows of
their own in n_links; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walkcluster.llm._base import drop_written, partitions, ship, written
from walkcluster.llm.components import component_labels

THRESHOLD, MAX_FIT, MAX_CELLS, CELL_ROWS, BLOCK, BLOCK_BYTES, ROUNDS = 0.9, 8192, 1024, 8192, 8192, 1 << 25, 8


def unit_vectors(rows: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """One row per input row: vec_id, vector (little-endian doubles of length one, null if it can't link), key (digest of the direction)."""
    ship(rows.sparkSession)
    kinds = pa.schema([("vec_id", pa.int64()), ("vector", pa.binary()), ("key", pa.binary())])

    def scale(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            col = batch.column(1)
            flat = col.values.to_numpy(zero_copy_only=False)  # null components become NaN
            size = np.where(col.is_valid(), np.diff(col.offsets.to_numpy()), 0)
            start = col.offsets.to_numpy()[:-1]
            out: list[bytes | None] = [None] * len(col)
            keys: list[bytes | None] = [None] * len(col)
            for d in np.unique(size[size > 0]).tolist():
                own = np.nonzero(size == d)[0]
                x = flat[start[own][:, None] + np.arange(d)]
                good = np.isfinite(x).all(1) & (x != 0).any(1)
                x = x[good] / np.abs(x[good]).max(1, keepdims=True) + 0.0
                unit = _unit(x)
                for k, r in enumerate(own[good].tolist()):
                    out[r], keys[r] = unit[k].tobytes(), hashlib.blake2b(x[k].tobytes(), digest_size=16).digest()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.binary()), pa.array(keys, pa.binary())], schema=kinds)

    source = rows.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).cast("array<double>").alias("v"))
    return source.mapInArrow(scale, "vec_id long, vector binary, key binary")


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def centroids(sample: np.ndarray, cells: int, rounds: int = ROUNDS) -> np.ndarray:
    """Spherical k-means from evenly taken rows; an empty cell keeps its centroid."""
    c = sample[np.linspace(0, len(sample) - 1, cells).astype(int)].copy()
    for _ in range(rounds):
        home = (sample @ c.T).argmax(1)
        for k in range(cells):
            s = sample[home == k].sum(0)
            n = np.linalg.norm(s)
            if n > 0:
                c[k] = s / n
    return c


def _matrix(col: pa.ChunkedArray | pa.Array) -> np.ndarray:
    """Vectors of one length as rows."""
    held = col.to_pylist()
    return np.frombuffer(b"".join(held), "<f8").reshape(len(held), -1)


def reaches(x: np.ndarray, c: np.ndarray, radius: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Each row's home, and which cells may be home to a vector that links with it: rows x cells."""
    dots = x @ c.T
    home = dots.argmax(1)
    reach, turn = np.sqrt(2 - 2 * threshold), np.arccos(threshold)
    out = np.arccos(np.clip(dots, -1, 1)) <= radius + turn + 1e-6
    for near in np.argsort(-dots, axis=1)[:, :4].T:  # the bound holds for every centroid; the nearest ones cut most
        gap = np.sqrt(np.maximum(0, (c[near] ** 2).sum(1)[:, None] + (c**2).sum(1) - 2 * c[near] @ c.T))
        out &= dots[np.arange(len(x)), near][:, None] - dots <= reach * gap + 1e-6
    out[np.arange(len(x)), home] = True
    return home, out


def _group_links(left: np.ndarray, right: np.ndarray, same: bool, threshold: float) -> np.ndarray:
    near = np.empty((len(left), len(right)), bool)
    slack = max(1e-4, 1.2e-7 * left.shape[1])
    single = right.astype(np.float32).T
    for lo in range(0, len(left), 256):
        dots = left[lo : lo + 256].astype(np.float32) @ single
        part = dots >= threshold
        a, b = np.nonzero(np.abs(dots - np.float32(threshold)) <= slack)
        for k in range(0, len(a), 16384):
            p, q = a[k : k + 16384], b[k : k + 16384]
            part[p, q] = (left[lo + p] * right[q]).sum(1) >= threshold
        near[lo : lo + 256] = part
    if same:
        np.fill_diagonal(near, False)
    return near


def _lowest(near: np.ndarray, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The smallest id in each row's and column's part of the group's link graph."""
    big = np.iinfo(np.int64).max
    while True:
        old_a, old_b = a, b
        down = np.full(len(b), big)
        new_a = a.copy()
        for lo in range(0, len(a), 256):
            part = near[lo : lo + 256]
            new_a[lo : lo + 256] = np.minimum(a[lo : lo + 256], np.where(part, b, big).min(1, initial=big))
            down = np.minimum(down, np.where(part, new_a[lo : lo + 256, None], big).min(0, initial=big))
        a, b = new_a, np.minimum(b, down)
        if (a == old_a).all() and (b == old_b).all():
            return a, b


def vector_links(units: DataFrame, threshold: float = THRESHOLD, max_fit: int = MAX_FIT, cell_rows: int = CELL_ROWS, block: int = BLOCK) -> tuple[DataFrame, DataFrame]:
    """From rows of unit_vectors that can link: classes (key, cid, copies, vector) and what groups found (cid, links, other)."""
    ship(units.sparkSession)
    classes = written(units.groupBy("key").agg(F.min("vec_id").alias("cid"), F.count(F.lit(1)).alias("copies"), F.first("vector").alias("vector")), "vectors")
    lengths = classes.groupBy((F.octet_length("vector") / 8).cast("int").alias("d")).count().orderBy(F.desc("count"), "d").collect()  # distinct lengths
    total, d = (lengths[0]["count"], lengths[0].d) if lengths else (0, 1)
    rows = classes.where(F.octet_length("vector") == 8 * d).select("vector").orderBy(F.xxhash64("key"), "key").limit(max_fit).collect()  # bounded by max_fit
    sample = np.array([np.frombuffer(r.vector, "<f8") for r in rows]) if rows else np.ones((1, 1))
    cells = max(1, min(MAX_CELLS, total // cell_rows, len(sample) // 8))
    c = centroids(sample, cells)

    def homes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 2048):
                dots = _matrix(batch.column(0).slice(lo, 2048)) @ c.T
                yield pa.RecordBatch.from_arrays([pa.array(dots.argmax(1).astype(np.int32)), pa.array(np.arccos(np.clip(dots.max(1), -1, 1)))], ["cell", "angle"])

    common = classes.where(F.octet_length("vector") == 8 * d)
    per_cell = common.select("vector").mapInArrow(homes, "cell int, angle double").groupBy("cell").agg(F.max("angle").alias("angle"), F.count(F.lit(1)).alias("n")).collect()  # MAX_CELLS rows at most
    radius, blocks = np.zeros(cells), np.ones(cells + len(lengths), np.int64)
    most = lambda n, size: -(-n // max(1, min(block, BLOCK_BYTES // (8 * size))))
    for r in per_cell:
        radius[r.cell], blocks[r.cell] = r.angle, most(r.n, d)
    odd = {r.d: cells + k for k, r in enumerate(lengths) if r.d != d}  # cells of the other lengths
    for r in lengths[1:]:
        blocks[odd[r.d]] = most(r["count"], r.d)
    base = np.cumsum(blocks) - blocks
    kinds = pa.schema([("i", pa.int64()), ("j", pa.int64()), ("side", pa.int32()), ("cid", pa.int64()), ("copies", pa.int64()), ("vector", pa.binary())])

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for big in batches:
            size = pc.binary_length(big.column(0)).to_numpy() // 8
            for length in np.unique(size).tolist():
                held = big.take(pa.array(np.nonzero(size == length)[0]))
                for lo in range(0, held.num_rows, 512):
                    batch = held.slice(lo, 512)
                    if length == d:
                        home, to = reaches(_matrix(batch.column(0)), c, radius, threshold)
                        r, k = np.nonzero(to)
                    else:
                        home = np.full(batch.num_rows, odd[length])
                        r, k = np.arange(batch.num_rows), home
                    cid = batch.column(1).to_numpy()
                    own = base[home] + (cid.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)).astype(np.int64) % blocks[home]
                    r, k = np.repeat(r, blocks[k]), np.repeat(k, blocks[k])
                    first = np.concatenate([[True], (r[1:] != r[:-1]) | (k[1:] != k[:-1])])
                    at = np.arange(len(r))
                    other = base[k] + at - np.maximum.accumulate(np.where(first, at, 0))
                    for n in range(0, len(r), 4096):
                        x, y = own[r[n : n + 4096]], other[n : n + 4096]
                        rows = batch.take(pa.array(r[n : n + 4096]))
                        yield pa.RecordBatch.from_arrays([pa.array(np.minimum(x, y)), pa.array(np.maximum(x, y)), pa.array((x > y).astype(np.int32)), rows.column(1), rows.column(2), rows.column(0)], schema=kinds)

    def compare(table: pa.Table) -> pa.Table:
        side, cid, copies = (table.column(n).to_numpy() for n in ("side", "cid", "copies"))
        x = _matrix(table.column("vector"))
        same = table.column("i")[0].as_py() == table.column("j")[0].as_py()
        left = np.nonzero(side == 0)[0]
        right = left if same else np.nonzero(side == 1)[0]
        near = _group_links(x[left], x[right], same, threshold)
        left, right = left[near.any(1)], right[near.any(0)]  # few rows as a rule
        near = near[near.any(1)][:, near.any(0)]
        low_a, low_b = _lowest(near, cid[left], cid[right])
        down, across = np.zeros(len(left), np.int64), np.zeros(len(right), np.int64)
        for lo in range(0, len(left), 256):
            part = near[lo : lo + 256].astype(np.int64)
            down[lo : lo + 256] = part @ copies[right]
            across += copies[left[lo : lo + 256]] @ part
        if same:
            return pa.table({"cid": cid[left], "links": down, "other": low_a})
        return pa.table({"cid": np.append(cid[left], cid[right]), "links": np.append(down, across), "other": np.append(low_a, low_b)})

    dealt = classes.select("vector", "cid", "copies").mapInArrow(deal, "i long, j long, side int, cid long, copies long, vector binary")
    return classes, dealt.groupBy("i", "j").applyInArrow(compare, "cid long, links long, other long")


def vector_groups(rows: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", threshold: float = THRESHOLD) -> DataFrame:
    """One row per vector: vec_id, n_links, component_id, kept."""
    salts = partitions(rows.sparkSession)
    units = written(unit_vectors(rows, id_col, vec_col), "units")
    can_link = F.col("vec_id").isNotNull() & F.col("vector").isNotNull()
    classes, found = vector_links(units.where(can_link), threshold)
    found = written(found, "found")
    labels = component_labels(found.select(F.col("cid").alias("a"), F.col("other").alias("b")).where("a <> b"))
    links = found.groupBy("cid").agg(F.sum("links").alias("links"))
    whole = classes.select("key", "cid", "copies").join(links, "cid", "left").join(labels.withColumnRenamed("v", "cid"), "cid", "left")
    whole = whole.select("key", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("label", "cid").alias("component_id"))
    whole = written(whole, "whole")
    for table in (found, classes, labels):
        drop_written(table)
    # a very common vector is spread over salts on its way back
    linked = units.where(can_link).select("vec_id", "key", F.pmod(F.xxhash64("vec_id"), F.lit(salts)).alias("salt"))
    routed = linked.select("key", "salt").distinct().join(whole, "key")
    out = linked.join(routed, ["key", "salt"]).select("vec_id", "n_links", "component_id")
    out = out.union(units.where(~can_link).select("vec_id", F.lit(0).cast("long"), "vec_id"))
    return out.withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))
