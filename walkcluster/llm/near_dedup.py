"""Near-duplicate documents by an inverted join on minhash coordinates, confirmed on full sets.

A document's set holds its distinct five-word shingles. Its signature has COORDINATES minima;
each (coordinate, value) pair is a token of an inverted table. Documents with equal sets are
one class from the start, so copies never meet in a list.

Which classes can share at least MATCHES tokens follows from counts alone:

* a token of one class matches nothing and is skipped, and so is a class with fewer than
  MATCHES shared tokens;
* of s shared tokens, two classes with MATCHES common ones must meet among the
  s - MATCHES + 1 rarest of either, so only that prefix is posted and the longest lists are
  skipped.

Every member of a list is compared with the list's leader (the smallest by a hash of its id, so
lists of one group mostly share theirs) and classes that link become one component; a further
round, with other leaders and one pair for each member and component of leaders, joins most
of what is left.

What then remains are lists with several components. Members of a list's largest component are
compared with the other members, and those with one another, in blocks of bounded size by
SKETCH further coordinates. A block returns which components may have a link, as a spanning
forest, so its output is linear in its rows. Components joined by such edges form a region;
no link leaves a region. Regions are dealt to blocks once more, now with full sets: a block
confirms pairs across components, the most alike first, passes over pairs that links found
before have joined, and returns a spanning forest of confirmed links. So no step emits all
pairs of a group, and each link between components is found or implied by found ones.

A pair with similarity 0.75 has 48 matches of 64 expected; it has fewer than 32 with
probability about 2e-6. Of the 4096 further coordinates, kept as one bit each, 3584 bits are
expected to agree and fewer than 3478 do with probability about 4e-7. There is no other loss
and no cap.

Defined cases: null texts and texts without words have empty sets, link with nothing and stay;
a null id links with nothing, its component is null and it stays; repeated rows with the same
id and text get equal rows; of an id with several texts each row has
its own text's result, and classes with one smallest id are one component; an empty table
gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from walkcluster.llm import _vec
from walkcluster.llm._base import drop_written, partitions, ship, written
from walkcluster.llm.components import component_labels

COORDINATES, MATCHES, WORDS, PERCENT = 64, 32, 5, 75
#: Further coordinates (one bit each) and the equal bits that pairs across components need.
SKETCH, SKETCH_MATCHES, LEADER_ROUNDS = 4096, 3478, 1
#: Members of a posting list or region that one task compares with as many others, and the shingles they may have in all.
LIST_BLOCK, BLOCK_SHINGLES = 1024, 1 << 20
_A = np.random.default_rng(77).integers(1, 2**63, COORDINATES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_B = np.random.default_rng(78).integers(1, 2**63, SKETCH, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_STEP = np.uint64(0xD1342543DE82EF95)
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BLANK = np.zeros(256, bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True


def shingle_sets(texts: list[str], words: int = WORDS) -> Iterator[np.ndarray]:
    """For each text its set as sorted distinct 64-bit hashes."""
    held: list[bytes] = []
    size = 0
    for text in texts:
        raw = text.encode("utf-8", "surrogatepass")
        if held and size + len(raw) > _vec.WINDOW:
            yield from _sets(held, words)
            held, size = [], 0
        held.append(raw)
        size += len(raw)
    if held:
        yield from _sets(held, words)


def _sets(raws: list[bytes], words: int) -> Iterator[np.ndarray]:
    ends = np.cumsum([len(r) + 1 for r in raws])
    cp = _LOWER[np.frombuffer(b" ".join(raws) + b" ", np.uint8)]
    solid = ~_BLANK[cp]
    edge = np.diff(np.concatenate([[0], solid.view(np.int8)]))
    begin, end = np.nonzero(edge == 1)[0], np.nonzero(edge == -1)[0]
    keys = _vec.span_keys(cp.astype(np.uint32), begin, end)
    cut = np.concatenate([[0], np.searchsorted(begin, ends)])
    with np.errstate(over="ignore"):
        n = len(keys) - words + 1
        if n > 0:
            h = keys[:n].copy()
            for k in range(1, words):
                h = h * _STEP + keys[k : k + n]
            h = _vec.mix(h)
        for lo, hi in zip(cut[:-1].tolist(), cut[1:].tolist()):
            if hi - lo >= words:
                yield np.unique(h[lo : hi - words + 1])
            elif hi > lo:
                whole = np.uint64(hi - lo)
                for k in keys[lo:hi]:
                    whole = whole * _STEP + k
                yield _vec.mix(np.array([whole], np.uint64))
            else:
                yield np.zeros(0, np.uint64)


def signature(own: np.ndarray) -> np.ndarray:
    """Tokens of a set: coordinate number above, 32 bits of the coordinate's minimum below."""
    low = np.full(COORDINATES, np.iinfo(np.uint64).max, np.uint64)
    with np.errstate(over="ignore"):
        for k in range(0, len(own), 4096):
            low = np.minimum(low, (own[k : k + 4096, None] * _A).min(0))
    return (np.arange(COORDINATES, dtype=np.int64) << 32) | (low >> np.uint64(32)).astype(np.int64)


def sketch(own: np.ndarray) -> bytes:
    """One bit of the minimum of each further coordinate."""
    low = np.full(SKETCH, np.iinfo(np.uint64).max, np.uint64)
    with np.errstate(over="ignore"):
        for k in range(0, len(own), 16):
            low = np.minimum(low, (own[k : k + 16, None] * _B).min(0))
    return np.packbits(((low >> np.uint64(20)) & np.uint64(1)).astype(bool)).tobytes()


def set_key(own: np.ndarray) -> bytes:
    """Digest of a whole set."""
    return hashlib.blake2b(own.tobytes(), digest_size=16).digest()


def signatures(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, set_key (digest of the whole set), tokens."""
    ship(docs.sparkSession)
    kinds = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("set_key", pa.binary()), ("tokens", pa.list_(pa.int64()))])

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                own = batch.slice(lo, 256)
                sets = list(shingle_sets([x or "" for x in own.column(1).to_pylist()]))
                sig = np.stack([signature(s) for s in sets]) if sets else np.zeros((0, COORDINATES), np.int64)
                flat = pa.ListArray.from_arrays(pa.array(np.arange(0, sig.size + 1, COORDINATES, dtype=np.int32)), pa.array(sig.ravel()))
                keys = [set_key(s) for s in sets]
                yield pa.RecordBatch.from_arrays([own.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array(keys, pa.binary()), flat], schema=kinds)

    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return source.mapInArrow(sign, "doc_id long, n_shingles long, set_key binary, tokens array<long>")


def postings(classes: DataFrame) -> DataFrame:
    """cid, n, shared (tokens that other classes have too), prefix (those to be posted)."""
    tokens = classes.select("cid", "n", F.explode("tokens").alias("token"))
    often = tokens.groupBy("token").agg(F.count(F.lit(1)).alias("df")).where("df > 1")
    shared = tokens.join(often, "token").groupBy("cid", "n").agg(F.sort_array(F.collect_list(F.struct("df", "token"))).alias("s"))
    kept = shared.where(F.size("s") >= MATCHES)
    return kept.select("cid", "n", F.col("s.token").alias("shared"), F.slice("s.token", F.lit(1), F.size("s") - F.lit(MATCHES - 1)).alias("prefix"))


def _similar_sizes(a: str = "n", b: str = "m"):
    return F.least(a, b) * 100 >= F.greatest(a, b) * PERCENT


def leader_pairs(cand: DataFrame, comps: DataFrame | None = None, seed: int = 0) -> DataFrame:
    """Pairs (a, b) of a member and its list's leader that have enough matches.

    Without comps (cid, comp) the leader is the list's first by a hash of ids; with them it is
    another one, only pairs across components count, and a member has one pair for each
    component of leaders.
    """
    draw = F.xxhash64("cid", F.lit(seed))
    known = cand.withColumn("comp", F.col("cid")) if comps is None else cand.join(comps, "cid")
    posts = known.select("cid", "comp", F.explode("prefix").alias("token"))
    leaders = posts.groupBy("token").agg(F.min(F.struct(draw.alias("h"), F.col("cid").alias("b"), F.col("comp").alias("cb"))).alias("r"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi")
    met = posts.join(leaders.select("token", "r.h", "r.b", "r.cb"), "token").where("comp <> cb")
    chosen = met.groupBy("cid", "cb").agg(F.min(F.struct("h", "b")).alias("r")).select("cid", "r.b")
    pairs = chosen.select(F.least("cid", "b").alias("a"), F.greatest("cid", "b").alias("b")).distinct()
    left = cand.select(F.col("cid").alias("a"), "n", F.col("shared").alias("sa"))
    right = cand.select(F.col("cid").alias("b"), F.col("n").alias("m"), F.col("shared").alias("sb"))
    both = pairs.join(left, "a").join(right, "b").where(_similar_sizes())
    return both.where(F.size(F.array_intersect("sa", "sb")) >= MATCHES).select("a", "b")


def _dense(lists: pa.ChunkedArray) -> np.ndarray:
    """Values by coordinate; a missing one is a negative number of its row's own."""
    col = lists.combine_chunks()
    out = np.repeat(-1 - np.arange(len(col), dtype=np.int64)[:, None], COORDINATES, 1)
    flat = col.flatten().to_numpy(zero_copy_only=False)
    row = np.repeat(np.arange(len(col)), np.diff(col.offsets.to_numpy()))
    out[row, flat >> 32] = flat & 0xFFFFFFFF
    return out


def _forest(a: np.ndarray, b: np.ndarray, root: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Positions of pairs that join trees of root, each join once, and the roots after them."""
    at, picked = np.arange(len(a)), []
    while True:
        ra, rb = root[a[at]], root[b[at]]
        at, low, high = at[ra != rb], np.minimum(ra, rb)[ra != rb], np.maximum(ra, rb)[ra != rb]
        if not len(at):
            return np.concatenate(picked) if picked else at, root
        order = np.lexsort((low, high))
        order = order[np.unique(high[order], return_index=True)[1]]
        picked.append(at[order])
        up = np.arange(len(root))
        up[high[order]] = low[order]
        while (up[up] != up).any():
            up = up[up]
        root = up[root]


def _dealt(rows: DataFrame, light: DataFrame, key: str, carried: list[str]) -> DataFrame:
    """Rows (cid, n, comp, key) of groups with several components to pairs of blocks: key, i, j, own, cid, n, comp, carried.

    A group's largest component fills blocks of its own, which meet all blocks of the others but
    not one another. light has the columns cid, n, comp, key of the same rows.
    """
    per = light.groupBy(key, "comp").agg(F.count(F.lit(1)).alias("k"), F.sum("n").alias("w"))
    groups = per.groupBy(key).agg(F.max(F.struct("k", "comp", "w")).alias("top"), F.sum("k").alias("k"), F.sum("w").alias("w"), F.count(F.lit(1)).alias("comps")).where("comps > 1")
    blocks = lambda k, w: F.greatest(F.ceil(k / LIST_BLOCK), F.ceil(w / BLOCK_SHINGLES)).cast("int")
    groups = groups.select(key, F.col("top.comp").alias("main"), blocks(F.col("top.k"), F.col("top.w")).alias("g"), blocks(F.col("k") - F.col("top.k"), F.col("w") - F.col("top.w")).alias("h"))
    met = rows.join(groups, key).withColumn("in_main", F.col("comp") == F.col("main"))
    met = met.withColumn("own", F.when(F.col("in_main"), F.pmod(F.xxhash64("cid"), "g")).otherwise(F.col("g") + F.pmod(F.xxhash64("cid"), "h")).cast("int"))
    met = met.withColumn("other", F.explode(F.sequence(F.when(F.col("in_main"), F.col("g")).otherwise(0), F.col("g") + F.col("h") - 1)))
    return met.select(key, F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "cid", "n", "comp", *carried)


def _alike(table: pa.Table, token: int | None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Pairs of a block across components that sizes and sketches allow: rows x, y, differing bits; and each row's component by number.

    With a token, a pair counts in the first list that both post only.
    """
    i, j = (table.column(c)[0].as_py() for c in ("i", "j"))
    own, n = table.column("own").to_numpy(), table.column("n").to_numpy()
    comp = np.unique(table.column("comp").to_numpy(), return_inverse=True)[1]
    prefix = _dense(table.column("prefix")) if token is not None else None
    marks = np.frombuffer(b"".join(table.column("sketch").to_pylist()), np.uint64).reshape(len(n), SKETCH // 64)
    left, right = np.nonzero(own == i)[0], np.nonzero(own == j)[0]
    found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = [(np.zeros(0, np.int64),) * 3]
    for lo in range(0, len(left), 64):
        x = left[lo : lo + 64]
        good = comp[x][:, None] != comp[right][None, :]
        small, large = np.minimum(n[x][:, None], n[right]), np.maximum(n[x][:, None], n[right])
        good &= small * 100 >= large * PERCENT
        if i == j:
            good &= x[:, None] < right[None, :]
        for k in range(token >> 32) if token is not None else ():
            good &= prefix[x, k][:, None] != prefix[right, k][None, :]
        a, b = np.nonzero(good)
        for k in range(0, len(a), 16384):
            p, q = x[a[k : k + 16384]], right[b[k : k + 16384]]
            bits = np.bitwise_count(marks[p] ^ marks[q]).sum(1)
            match = bits <= SKETCH - SKETCH_MATCHES
            found.append((p[match], q[match], bits[match].astype(np.int64)))
    x, y, bits = (np.concatenate(c) for c in zip(*found))
    return x, y, bits, comp


def likely_joins(cand: DataFrame, sets: DataFrame, comps: DataFrame) -> DataFrame:
    """Pairs (a, b) of components that a link may join: forests that connect all such components."""
    known = cand.select("cid", "n", "prefix").join(comps, "cid")
    light = known.select("cid", "n", "comp", F.explode("prefix").alias("token"))
    posts = known.join(sets.select("cid", "sketch"), "cid").select("cid", "n", "comp", "prefix", "sketch", F.explode("prefix").alias("token"))

    def look(table: pa.Table) -> pa.Table:
        x, y, _, comp = _alike(table, table.column("token")[0].as_py())
        names, root = table.column("comp").to_numpy(), np.arange(comp.max() + 1)
        at, _ = _forest(comp[x], comp[y], root)
        a, b = names[x[at]], names[y[at]]
        return pa.table({"a": np.minimum(a, b), "b": np.maximum(a, b)})

    return _dealt(posts, light, "token", ["prefix", "sketch"]).groupBy("token", "i", "j").applyInArrow(look, "a long, b long").distinct()


def _linked(x: np.ndarray, y: np.ndarray) -> bool:
    """Whether two sorted sets reach the similarity."""
    at = np.searchsorted(x, y)
    both = int(np.count_nonzero(x[np.minimum(at, len(x) - 1)] == y))
    return 100 * both >= PERCENT * (len(x) + len(y) - both)


def _joins(a: np.ndarray, b: np.ndarray, order: np.ndarray, root: np.ndarray, linked) -> list[int]:
    """Positions of confirmed pairs that connect whatever links among the pairs connect.

    order: the pairs from the likeliest on. Pairs inside one tree are passed over; each round asks
    for twice as many pairs a tree as the last one.
    """
    picked, todo, most = [], order, 1
    while True:
        ra, rb = root[a[todo]], root[b[todo]]
        todo, high = todo[ra != rb], np.maximum(ra, rb)[ra != rb]
        if not len(todo):
            return picked
        by = np.argsort(high, kind="stable")
        starts = np.concatenate([[0], np.nonzero(np.diff(high[by]))[0] + 1])
        nth = np.arange(len(by)) - np.repeat(starts, np.diff(np.append(starts, len(by))))
        now = np.zeros(len(todo), bool)
        now[by[nth < most]] = True
        good = np.array([k for k in todo[now] if linked(k)], np.int64)
        if len(good):
            at, root = _forest(a[good], b[good], root)
            picked += good[at].tolist()
        todo, most = todo[~now], 2 * most


def joining_links(cand: DataFrame, sets: DataFrame, comps: DataFrame, regions: DataFrame) -> DataFrame:
    """Pairs (a, b) of components of a region (v, label) that confirmed links join, as forests."""
    inside = cand.select("cid", "n").join(comps, "cid").join(regions.select(F.col("v").alias("comp"), F.col("label").alias("region")), "comp")

    def confirm(table: pa.Table) -> pa.Table:
        x, y, bits, comp = _alike(table, None)
        own = [np.frombuffer(v.as_buffer(), "<u8") if v.is_valid else None for v in table.column("hashes")] if len(x) else []
        at = _joins(comp[x], comp[y], np.argsort(bits, kind="stable"), np.arange(comp.max() + 1), lambda k: _linked(own[x[k]], own[y[k]]))
        names = table.column("comp").to_numpy()
        a, b = names[x[at]], names[y[at]]
        return pa.table({"a": np.minimum(a, b), "b": np.maximum(a, b)})

    return _dealt(inside.join(sets, "cid"), inside, "region", ["sketch", "hashes"]).groupBy("region", "i", "j").applyInArrow(confirm, "a long, b long").distinct()


def confirmed(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs whose full sets reach the similarity."""
    kinds = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = np.zeros(batch.num_rows, bool)
            for r, (x, y) in enumerate(zip(batch.column(2), batch.column(3))):
                keep[r] = _linked(np.frombuffer(x.as_buffer(), "<u8"), np.frombuffer(y.as_buffer(), "<u8"))
            at = np.nonzero(keep)[0]
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(at)), batch.column(1).take(pa.array(at))], schema=kinds)

    left, right = sets.select(F.col("cid").alias("a"), F.col("hashes").alias("x")), sets.select(F.col("cid").alias("b"), F.col("hashes").alias("y"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y").mapInArrow(check, "a long, b long")


def full_sets(docs: DataFrame, classes: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """cid (the class's number), hashes (sorted, little-endian unsigned 64-bit), sketch of the classes (cid, set_key, node).

    Texts travel compressed to the classes' ids. The join is a merge at every size: the ids grow with the documents.
    """
    packed_kind = pa.schema([("cid", pa.int64()), ("hash", pa.int64()), ("packed", pa.binary())])
    kinds = pa.schema([("cid", pa.int64()), ("hashes", pa.binary()), ("sketch", pa.binary())])

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        squeeze = zstandard.ZstdCompressor(level=1).compress
        for batch in batches:
            raw = [squeeze((x or "").encode("utf-8", "surrogatepass")) for x in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(raw, pa.binary())], schema=packed_kind)

    def hashes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                own = batch.slice(lo, 256)
                sets = list(shingle_sets([zstandard.decompress(x).decode("utf-8", "surrogatepass") for x in own.column(1).to_pylist()]))
                out: list[tuple] = []
                for held, named in zip(sets, own.column(0).to_pylist()):
                    key = set_key(held)
                    out += [(x["node"], held.astype("<u8").tobytes(), sketch(held)) for x in named if x["set_key"] == key]
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), kinds)] if out else [pa.array([], f.type) for f in kinds], schema=kinds)

    text = F.coalesce(F.col(text_col), F.lit(""))
    source = docs.select(F.col(id_col).cast("long").alias("cid"), F.xxhash64(text).alias("hash"), text.alias("text")).where("cid IS NOT NULL")
    named = classes.groupBy("cid").agg(F.collect_list(F.struct("set_key", "node")).alias("named"))  # more than one only where an id has several texts
    met = source.mapInArrow(pack, "cid long, hash long, packed binary").hint("merge").join(named.hint("merge"), "cid")
    return met.dropDuplicates(["cid", "hash"]).select("named", "packed").mapInArrow(hashes, "cid long, hashes binary, sketch binary")


def _contracted(comps: DataFrame, joins: DataFrame) -> DataFrame:
    """comps (cid, comp) after joins (a, b) of components."""
    to = component_labels(joins)
    out = comps.join(to.select(F.col("v").alias("comp"), "label"), "comp", "left").select("cid", F.coalesce("label", "comp").alias("comp"))
    return written(out, "comps")


def _joined_by_ids(placed: DataFrame) -> DataFrame:
    """Classes (set_key, cid, component_id) with components that hold one id joined, named by their smallest id."""
    at = placed.groupBy("cid").agg(F.min("component_id").alias("b"))
    same = written(placed.join(at, "cid").where("component_id <> b").select(F.col("component_id").alias("a"), "b").distinct(), "joins")
    to = component_labels(same)
    whole = placed.join(to.withColumnRenamed("v", "component_id"), "component_id", "left").select("set_key", "cid", F.coalesce("label", "component_id").alias("part"))
    least = whole.groupBy("part").agg(F.min("cid").alias("component_id"))
    return whole.join(least, "part").select("set_key", "cid", "component_id")


def near_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, kept."""
    salts = partitions(docs.sparkSession)
    sigs = written(signatures(docs, id_col, text_col), "signatures")
    linkable = sigs.where("n_shingles > 0 AND doc_id IS NOT NULL").withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int"))
    per_salt = linkable.groupBy("set_key", "salt").agg(F.min("doc_id").alias("least"))
    names = per_salt.groupBy("set_key").agg(F.min("least").alias("cid"))
    # classes whose smallest id is another class's too (an id with several texts) get numbers of their own
    turn = F.row_number().over(Window.partitionBy("cid").orderBy("set_key"))
    names = written(names.withColumn("node", F.when(turn == 1, F.col("cid")).otherwise(F.xxhash64("cid", "set_key"))), "names")
    classes = linkable.join(names.withColumnRenamed("set_key", "k"), (F.col("doc_id") == F.col("cid")) & (F.col("set_key") == F.col("k"))).dropDuplicates(["cid", "k"])
    cand = written(postings(classes.select(F.col("node").alias("cid"), F.col("n_shingles").alias("n"), "tokens")), "postings")
    sets = written(full_sets(docs, names.join(cand.select(F.col("cid").alias("node")), "node", "left_semi"), id_col, text_col), "sets")
    comps = written(cand.select("cid", F.col("cid").alias("comp")), "comps")
    for seed in range(LEADER_ROUNDS):
        links = confirmed(leader_pairs(cand, comps if seed else None, seed), sets)
        if seed:
            name = lambda side: comps.select(F.col("cid").alias(side), F.col("comp").alias(f"c{side}"))
            links = links.join(name("a"), "a").join(name("b"), "b").select(F.col("ca").alias("a"), F.col("cb").alias("b")).distinct()
        links = written(links, "links")
        if not links.limit(1).count():
            break
        comps = _contracted(comps, links)
        drop_written(links)
    likely = written(likely_joins(cand, sets, comps), "likely")
    if likely.limit(1).count():
        joins = written(joining_links(cand, sets, comps, component_labels(likely)), "joins")
        if joins.limit(1).count():
            comps = _contracted(comps, joins)
        drop_written(joins)
    drop_written(likely)
    for table in (cand, sets):
        drop_written(table)
    placed = names.join(comps.withColumnRenamed("cid", "node"), "node", "left").select("set_key", "cid", F.coalesce("comp", "node").alias("component_id"))
    if names.where("node <> cid").limit(1).count():
        placed = _joined_by_ids(written(placed, "placed"))
    routed = per_salt.select("set_key", "salt").join(placed.drop("cid"), "set_key")
    linked = linkable.join(routed, ["set_key", "salt"]).select("doc_id", "n_shingles", "component_id")
    alone = sigs.where("n_shingles = 0 OR doc_id IS NULL").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    return linked.union(alone).withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def drop_near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs whose ids near_groups keeps, with all their columns; repeated rows of such an id all stay."""
    keep = near_groups(docs, id_col, text_col).where("kept").select(F.col("doc_id").alias("__keep")).distinct()
    return docs.join(keep, F.col(id_col).eqNullSafe(keep["__keep"]), "left_semi")
