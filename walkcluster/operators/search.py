"""Keyword search: over the whole graph, and over the summary graph with clusters opened on demand."""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from walkcluster.model import Graph
from walkcluster.operators.measures import arc_degrees
from walkcluster.operators.summary import bucket_rows, cluster_store, store_buckets, store_part, superedges
from walkcluster.session import drop_path, drop_written, written, written_in_turns

SPLIT = r"[^a-z0-9#_]+"
#: Words of queries in a column of bits.
BITS = 62
#: Ids of closed clusters in a mixed graph: this plus the cluster's id.
CLOSED = 10**16


@dataclass(frozen=True)
class Query:
    query_id: int
    words: tuple[str, ...]
    kind: str | None = None


_NEAR = re.compile(r"^\s*(\w+)\s*\(\s*near\s+(.*?)\s*\)\s*$", re.I)


def parse_query(query_id: int, text: str) -> Query:
    """Plain keywords, or 'kind (near words)'."""
    m = _NEAR.match(text)
    words = [w for w in re.split(SPLIT, (m[2] if m else text).lower()) if w]
    if not words:
        raise ValueError("a query needs a keyword")
    return Query(query_id, tuple(dict.fromkeys(words)), m[1].lower() if m else None)


def keyword_index(nodes: DataFrame, *cols: str) -> DataFrame:
    """word, id of every word in the given columns (label if none)."""
    text = F.concat_ws(" ", *[F.col(c) for c in (cols or ("label",))])
    return nodes.select("id", F.explode(F.array_distinct(F.split(F.lower(text), SPLIT))).alias("word")).where("word <> ''").select("word", "id")


def query_table(spark: SparkSession, queries: list[Query]) -> DataFrame:
    rows = [(q.query_id, k, w) for q in queries for k, w in enumerate(q.words)]
    return spark.createDataFrame(pa.table({"query_id": pa.array([r[0] for r in rows], pa.int32()), "word_no": pa.array([r[1] for r in rows], pa.int32()), "word": [r[2] for r in rows]}))


def keyword_nodes(index: DataFrame, words: DataFrame) -> DataFrame:
    """query_id, word_no, id."""
    return index.join(F.broadcast(words), "word").select("query_id", "word_no", "id")


def relax(arcs: DataFrame, sources: DataFrame, hops: int) -> DataFrame:
    """query_id, word_no, id, dist, parent: shortest distances from a word's nodes within some hops."""
    best = sources.select("query_id", "word_no", "id", F.lit(0.0).alias("dist"), F.col("id").alias("parent"))
    for _ in range(hops):
        sent = best.join(arcs, F.col("id") == F.col("src")).select("query_id", "word_no", F.col("dst").alias("id"), (F.col("dist") + F.col("weight")).alias("dist"), F.col("src").alias("parent"))
        new = written(best.unionByName(sent).groupBy("query_id", "word_no", "id").agg(F.min(F.struct("dist", "parent")).alias("b")).select("query_id", "word_no", "id", "b.dist", "b.parent"), "reached")  # read twice by the next hop
        drop_written(best)
        best = new
    return best


def unit_weights(edges: DataFrame) -> bool:
    """Every edge weighs 1: distances are numbers of steps, and words can travel as bits."""
    return not edges.where("weight IS NULL OR weight <> 1").limit(1).count()


def bit_table(spark: SparkSession, queries: list[Query]) -> tuple[DataFrame, list[str]]:
    """query_table with a bit of its own for every word, in columns of BITS bits each, and their names."""
    rows = [(q.query_id, k, w) for q in queries for k, w in enumerate(q.words)]
    cols = [f"b{c}" for c in range(-(-len(rows) // BITS))]
    bits = {c: pa.array([1 << (n % BITS) if n // BITS == j else 0 for n in range(len(rows))], pa.int64()) for j, c in enumerate(cols)}
    return spark.createDataFrame(pa.table({"query_id": pa.array([r[0] for r in rows], pa.int32()), "word_no": pa.array([r[1] for r in rows], pa.int32()), "word": [r[2] for r in rows], **bits})), cols


def _or(df: DataFrame, key: str, cols: list[str]) -> DataFrame:
    return df.groupBy(key).agg(*[F.bit_or(c).alias(c) for c in cols])


def _by_level(tables: list[DataFrame], cols: list[str]) -> DataFrame:
    """id, and every column at every level (b0_2: b0 after two steps)."""
    rows = None
    for h, t in enumerate(tables):
        part = t.select("id", F.lit(h).alias("h"), *cols)
        rows = part if rows is None else rows.unionByName(part)
    return rows.groupBy("id").agg(*[F.coalesce(F.bit_or(F.when(F.col("h") == h, F.col(c))), F.lit(0)).cast("long").alias(f"{c}_{h}") for h in range(len(tables)) for c in cols])


def word_levels(arcs: DataFrame, index: DataFrame, bits: DataFrame, cols: list[str], hops: int) -> DataFrame:
    """id, and by level the bits of the words with a node within so many steps (_by_level), written."""
    now = written(_or(index.join(F.broadcast(bits), "word"), "id", cols), "reached")
    tables = [now]
    for _ in range(hops):
        sent = now.join(arcs.select("src", "dst"), F.col("id") == F.col("src")).select(F.col("dst").alias("id"), *cols)
        now = written(_or(now.unionByName(sent), "id", cols), "reached")
        tables.append(now)
    out = written(_by_level(tables, cols), "levels")
    for t in tables:
        drop_written(t)
    return out


def _have(cols: list[str], level: int, want: list[str]):
    """All wanted bits are there at a level."""
    out = F.lit(True)
    for c, w in zip(cols, want):
        out = out & (F.col(f"{c}_{level}").bitwiseAND(F.col(w)) == F.col(w))
    return out


def _steps(cols: list[str], hops: int, want: list[str]):
    """The wanted words' steps, added up, where all are there after hops."""
    return sum((F.bit_count(F.col(w).bitwiseAND(F.bitwise_not(F.col(f"{c}_{h}")))) for h in range(hops) for c, w in zip(cols, want)), F.lit(0)).cast("double")


def _query_bits(bits: DataFrame, cols: list[str]) -> DataFrame:
    """query_id, q0 ...: all bits of a query."""
    return bits.groupBy("query_id").agg(*[F.bit_or(c).alias(f"q{k}") for k, c in enumerate(cols)])


def _level_roots(levels: DataFrame, bits: DataFrame, cols: list[str], hops: int, k: int) -> DataFrame:
    """roots from word_levels."""
    want = [f"q{j}" for j in range(len(cols))]
    full = levels.join(F.broadcast(_query_bits(bits, cols)), _have(cols, hops, want)).select("query_id", "id", _steps(cols, hops, want).alias("cost"))
    best = full.withColumn("n", F.row_number().over(Window.partitionBy("query_id").orderBy("cost", "id"))).where(F.col("n") <= k)
    return best.select("query_id", F.col("n").cast("long").alias("rank"), F.col("id").alias("root"), "cost")


def _level_trees(arcs: DataFrame, levels: DataFrame, bits: DataFrame, cols: list[str], hops: int, k: int) -> DataFrame:
    """query_id, rank, root, cost, word_no, at (the leaf), path of the best roots: each step goes to the least neighbour that is nearer."""
    best = written(_level_roots(levels, bits, cols, hops, k), "roots")
    legs = best.join(levels.withColumnRenamed("id", "root"), "root").join(bits, "query_id")
    legs = written(legs.select("query_id", "rank", "root", "cost", "word_no", *cols, F.col("root").alias("at"), F.array("root").alias("path"), _steps(cols, hops, cols).alias("left")), "legs")
    for _ in range(hops):
        near = legs.where("left > 0").join(arcs.select(F.col("src").alias("at"), F.col("dst").alias("id")), "at").join(levels, "id").where(_have(cols, hops, cols)).where(_steps(cols, hops, cols) == F.col("left") - 1)
        to = near.groupBy("query_id", "rank", "word_no").agg(F.min("id").alias("next"))
        moved = legs.join(to, ["query_id", "rank", "word_no"], "left").select("query_id", "rank", "root", "cost", "word_no", *cols, F.coalesce("next", "at").alias("at"), F.when(F.col("next").isNull(), F.col("path")).otherwise(F.concat("path", F.array("next"))).alias("path"), F.greatest(F.col("left") - 1, F.lit(0.0)).alias("left"))
        legs = written(moved, "legs")
    return legs


def roots(reached: DataFrame, words: DataFrame, k: int) -> DataFrame:
    """query_id, rank, root, cost of the k cheapest nodes that all words of a query reach."""
    need = words.groupBy("query_id").agg(F.count(F.lit(1)).alias("need"))
    full = reached.groupBy("query_id", "id").agg(F.sum("dist").alias("cost"), F.count(F.lit(1)).alias("got")).join(F.broadcast(need), "query_id").where("got = need")
    ranked = full.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("cost", "id")).cast("long"))
    return ranked.where(F.col("rank") <= k).select("query_id", "rank", F.col("id").alias("root"), "cost")


def connect_full(g: Graph, index: DataFrame, queries: list[Query], k: int = 10, hops: int = 4) -> DataFrame:
    """The k best connecting roots of each query, searching the whole graph.

    Where every edge weighs 1, a node holds a bit for each word in reach, and one pass over the arcs a step serves all
    words of all queries; other weights take a row for each node and word.
    """
    if unit_weights(g.edges):
        bits, cols = bit_table(g.edges.sparkSession, queries)
        return _level_roots(word_levels(g.arcs(), index, bits, cols, hops), bits, cols, hops, k)
    words = query_table(g.edges.sparkSession, queries)
    return roots(relax(g.arcs(), keyword_nodes(index, words), hops), words, k)


def answer_trees(g: Graph, index: DataFrame, queries: list[Query], k: int = 10, hops: int = 4) -> DataFrame:
    """query_id, rank, root, cost, paths (word_no, leaf, path from root to leaf) of the best roots."""
    paths = F.sort_array(F.collect_list(F.struct("word_no", F.col("at").alias("leaf"), "path"))).alias("paths")
    if unit_weights(g.edges):
        bits, cols = bit_table(g.edges.sparkSession, queries)
        levels = word_levels(g.arcs(), index, bits, cols, hops)
        return _level_trees(g.arcs(), levels, bits, cols, hops, k).groupBy("query_id", "rank", "root", "cost").agg(paths)
    words = query_table(g.edges.sparkSession, queries)
    reached = written(relax(g.arcs(), keyword_nodes(index, words), hops), "reached")
    best = roots(reached, words, k)
    legs = best.join(reached, (reached["id"] == best["root"]) & (reached["query_id"] == best["query_id"])).select(best["query_id"], "rank", "root", "cost", "word_no", F.col("root").alias("at"), F.array("root").alias("path"))
    up = reached.select("query_id", "word_no", F.col("id").alias("at"), F.col("parent").alias("next"))
    for _ in range(hops):
        legs = legs.join(up, ["query_id", "word_no", "at"]).select("query_id", "rank", "root", "cost", "word_no", F.col("next").alias("at"), F.when(F.col("next") == F.col("at"), F.col("path")).otherwise(F.concat("path", F.array("next"))).alias("path"))
    return legs.groupBy("query_id", "rank", "root", "cost").agg(paths)


def _mixed(raw: DataFrame, opened: DataFrame) -> DataFrame:
    """query_id, src, dst, weight of the arcs that touch an opened cluster; closed clusters are one node each.

    raw: query_id, src, dst, weight, cdst of the opened clusters' arcs. A closed cluster costs
    nothing inside and its arcs keep their least weight, so no distance is overestimated.
    """
    known = raw.join(opened.select("query_id", F.col("cluster_id").alias("cdst"), F.lit(True).alias("o")), ["query_id", "cdst"], "left")
    real = known.where("o").select("query_id", "src", "dst", "weight")
    shut = known.where("o IS NULL").groupBy("query_id", "src", (F.col("cdst") + CLOSED).alias("dst")).agg(F.min("weight").alias("weight"))
    return real.unionByName(shut).unionByName(shut.select("query_id", F.col("dst").alias("src"), F.col("src").alias("dst"), "weight"))


def _relax_mixed(summary: DataFrame, arcs: DataFrame | None, opened: DataFrame, sources: DataFrame, hops: int) -> DataFrame:
    """Distances with the closed clusters of the best path; paths with fewer of them win ties."""
    inside = lambda c: F.when(F.col(c) >= CLOSED, F.array(F.col(c) - CLOSED)).otherwise(F.array().cast("array<bigint>"))
    best = sources.select("query_id", "word_no", "id", F.lit(0.0).alias("dist"), inside("id").alias("closed")).distinct()
    for _ in range(hops):
        over = best.where(F.col("id") >= CLOSED).join(summary, F.col("id") - CLOSED == F.col("csrc")).join(opened.select("query_id", F.col("cluster_id").alias("cdst")), ["query_id", "cdst"], "left_anti")
        sent = over.select("query_id", "word_no", (F.col("cdst") + CLOSED).alias("id"), (F.col("dist") + F.col("weight")).alias("dist"), F.array_union("closed", F.array("cdst")).alias("closed"))
        if arcs is not None:
            real = best.join(arcs, (best["id"] == arcs["src"]) & (best["query_id"] == arcs["query_id"])).select(best["query_id"], "word_no", F.col("dst").alias("id"), (F.col("dist") + F.col("weight")).alias("dist"), F.array_union("closed", inside("dst")).alias("closed"))
            sent = sent.unionByName(real)
        new = best.unionByName(sent).groupBy("query_id", "word_no", "id").agg(F.min(F.struct("dist", F.size("closed").alias("n"), "closed")).alias("b")).select("query_id", "word_no", "id", "b.dist", "b.closed")
        new = written(new, "reached")  # read twice by the next hop
        drop_written(best)
        best = new
    return best


def connect_summary(g: Graph, c: DataFrame, index: DataFrame, queries: list[Query], k: int = 10, hops: int = 4, store: str | None = None) -> tuple[DataFrame, DataFrame]:
    """The answers of connect_full from the summary graph, opening clusters only when the search meets them.

    Returns the answers and the touches (query_id, touch_no, cluster_id). A candidate whose cost
    could still be among the k best and whose paths cross closed clusters makes these open (the 2k cheapest in the first round, twice as many in each further one, so the rounds are few
    however many clusters there are); when none is left, the k best are final. Only the summary
    and the opened clusters' buckets of the store are read; each round opens a cluster of every
    query that goes on, so it ends. store: a path of cluster_store, made if None.
    """
    spark = g.edges.sparkSession
    store = store or cluster_store(g, c)
    words = query_table(spark, queries)
    summary = spark.read.parquet(f"{store}/summary")
    hits = written(keyword_nodes(index, words).join(c, "id"), "hits")
    nobody = words.select("query_id").distinct().withColumn("cluster_id", F.lit(-1).cast("long"))
    opened = written(nobody.withColumn("touch_no", F.lit(0)), "opened")
    need = words.groupBy("query_id").agg(F.count(F.lit(1)).alias("need"))
    raw = arcs = None
    turn = 0
    while True:
        turn += 1
        now = opened.select("query_id", "cluster_id")
        if raw is not None:
            arcs = written(_mixed(raw, now), "mixed")
        sources = hits.join(now.withColumn("o", F.lit(True)), ["query_id", "cluster_id"], "left").select("query_id", "word_no", F.when(F.col("o"), F.col("id")).otherwise(F.col("cluster_id") + CLOSED).alias("id")).distinct()
        reached = _relax_mixed(summary, arcs, now, sources, hops)
        full = written(reached.groupBy("query_id", "id").agg(F.sum("dist").alias("cost"), F.count(F.lit(1)).alias("got"), F.array_distinct(F.flatten(F.collect_list("closed"))).alias("closed")).join(F.broadcast(need), "query_id").where("got = need"), "candidates")
        drop_written(reached)
        if arcs is not None:
            drop_written(arcs)
        real = full.where("size(closed) = 0").withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("cost", "id")).cast("long"))
        last = real.where(F.col("rank") == k).select("query_id", F.col("cost").alias("kth"))
        open_next = full.where("size(closed) > 0").join(last, "query_id", "left").where("kth IS NULL OR cost <= kth").select("query_id", F.explode("closed").alias("cluster_id"), "cost")
        cheap = Window.partitionBy("query_id").orderBy("cost", "cluster_id")
        more = written(open_next.groupBy("query_id", "cluster_id").agg(F.min("cost").alias("cost")).withColumn("n", F.row_number().over(cheap)).where(F.col("n") <= 2**turn * k).select("query_id", "cluster_id", F.lit(turn).alias("touch_no")), "more")
        if not more.limit(1).count():
            answers = real.where(F.col("rank") <= k).select("query_id", "rank", F.col("id").alias("root"), "cost")
            return answers, opened.where("cluster_id >= 0")
        drop_written(full)
        opened = written(opened.unionByName(more), "opened")
        part = written(store_part(spark, store, more.select("query_id", "cluster_id")).select("query_id", "src", "dst", "weight", F.col("dst_cluster").alias("cdst")), "part")
        raw = part if raw is None else raw.unionByName(part)


def activation(arcs: DataFrame, deg: DataFrame, sources: DataFrame, hops: int, decay: tuple[int, int] = (1, 2)) -> DataFrame:
    """query_id, id, score: activation from keyword nodes, halved per hop and shared among neighbours, added up (whole units)."""
    p, q = decay
    now = sources.groupBy("query_id", "id").agg((F.count(F.lit(1)) * (1 << 40)).alias("act"))
    score = now
    for _ in range(hops):
        share = now.join(deg, "id").select("query_id", F.col("id").alias("src"), F.expr(f"(act * {p} div {q}) div deg").alias("share"))
        now = share.join(arcs.select("src", "dst"), "src").groupBy("query_id", F.col("dst").alias("id")).agg(F.sum("share").alias("act")).where("act > 0")
        score = score.unionByName(now)
    return score.groupBy("query_id", "id").agg(F.sum("act").alias("score"))


def _near_answers(score: DataFrame, nodes: DataFrame, queries: list[Query], k: int) -> DataFrame:
    spark = nodes.sparkSession
    kinds = spark.createDataFrame(pa.table({"query_id": pa.array([q.query_id for q in queries], pa.int32()), "kind": [q.kind or "" for q in queries]}))
    wanted = score.join(nodes.select("id", "kind"), "id").join(F.broadcast(kinds), ["query_id", "kind"])
    return _best(wanted, k)


def _best(score: DataFrame, k: int) -> DataFrame:
    """query_id, rank, id, score of the k nodes with the highest scores."""
    ranked = score.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "id")).cast("long"))
    return ranked.where(F.col("rank") <= k).select("query_id", "rank", "id", "score")


def near_full(g: Graph, index: DataFrame, queries: list[Query], k: int = 10, hops: int = 3) -> DataFrame:
    """query_id, rank, id, score: the nodes of the wanted kind with the most activation."""
    words = query_table(g.edges.sparkSession, queries)
    arcs = g.arcs().select("src", "dst")
    return _near_answers(activation(arcs, arc_degrees(arcs), keyword_nodes(index, words), hops), g.nodes, queries, k)


def near_summary(g: Graph, c: DataFrame, index: DataFrame, queries: list[Query], k: int = 10, hops: int = 3, decay: tuple[int, int] = (1, 2), store: str | None = None, at_once: int = 2) -> tuple[DataFrame, DataFrame]:
    """near_full's answers while only the clusters that hold active nodes are opened; with the touches.

    Arcs come from the opened clusters' buckets of the store alone (a path of cluster_store, made and deleted if
    None), at_once buckets at a time, so that only these arcs lie in shuffle files. All arcs of a node lie in its cluster, so its
    degree is known once that is open. Nothing is sent on after the last step, so there only nodes of the wanted kind receive.
    """
    spark = g.edges.sparkSession
    path = store or cluster_store(g, c, only=("arcs",))
    p, q = decay
    kinds = spark.createDataFrame(pa.table({"query_id": pa.array([x.query_id for x in queries], pa.int32()), "wanted": [x.kind or "" for x in queries]}))
    asked = sorted({x.kind or "" for x in queries})
    first = keyword_nodes(index, query_table(spark, queries)).groupBy("query_id", "id").agg((F.count(F.lit(1)) * (1 << 40)).alias("act"))
    now = written(first.join(c, "id").join(g.nodes.select("id", "kind"), "id", "left").select("query_id", "id", "cluster_id", "kind", "act"), "active")
    score, touched = [], []
    for h in range(hops + 1):
        score.append(written(now.join(F.broadcast(kinds), "query_id").where("kind = wanted").select("query_id", "id", "act"), "score"))
        if h == hops:
            break
        touched.append(written(now.select("query_id", "cluster_id", F.lit(h).alias("touch_no")).distinct(), "touched"))
        buckets, of = store_buckets(spark, path, touched[-1])
        parts = []
        for some in (buckets[i : i + at_once] for i in range(0, len(buckets), at_once)):
            arcs = bucket_rows(spark, path, some).select("src", "dst", "dst_cluster", "dst_kind")
            here = now.where(F.pmod(F.xxhash64("cluster_id"), F.lit(of)).isin(some))
            share = here.join(arc_degrees(arcs), "id").select("query_id", F.col("id").alias("src"), F.expr(f"(act * {p} div {q}) div deg").alias("share")).where("share > 0")
            if h == hops - 1:
                share, arcs = share.join(F.broadcast(kinds), "query_id"), arcs.where(F.col("dst_kind").isin(asked))
            sent = share.join(arcs, "src")
            sent = sent.where("dst_kind = wanted") if h == hops - 1 else sent
            to = [F.col("dst").alias("id"), F.col("dst_cluster").alias("cluster_id"), F.col("dst_kind").alias("kind")]
            parts.append(written(sent.groupBy("query_id", *to).agg(F.sum("share").alias("act")), "part"))
        every = reduce(DataFrame.unionByName, parts) if parts else now.limit(0)
        drop_written(now)
        now = written_in_turns(every, "id", lambda x: x.groupBy("query_id", "id", "cluster_id", "kind").agg(F.sum("act").alias("act")), "active")
        for x in parts:
            drop_written(x)
    drop_written(now)
    if store is None:
        drop_path(spark, path)
    total = reduce(DataFrame.unionByName, score).groupBy("query_id", "id").agg(F.sum("act").alias("score"))
    met = reduce(DataFrame.unionByName, touched)
    return _best(total, k), met.groupBy("query_id", "cluster_id").agg(F.min("touch_no").alias("touch_no"))


def cache_misses(touches: DataFrame) -> DataFrame:
    """query_id, misses with a cold cache that holds every cluster."""
    return touches.groupBy("query_id").agg(F.count_distinct("cluster_id").alias("misses"))


def replay_cache(touches: DataFrame, capacity: int) -> DataFrame:
    """query_id, misses of a least-recently-used cache of some clusters, cold at each query's start."""

    def run(table: pa.Table) -> pa.Table:
        held: dict[int, None] = {}
        misses = 0
        for x in table.sort_by([("touch_no", "ascending"), ("cluster_id", "ascending")]).column("cluster_id").to_pylist():
            if x in held:
                held.pop(x)
            else:
                misses += 1
                if len(held) >= capacity:
                    held.pop(next(iter(held)))
            held[x] = None
        return pa.table({"query_id": pa.array([table.column("query_id")[0].as_py()], pa.int32()), "misses": pa.array([misses], pa.int64())})

    return touches.groupBy("query_id").applyInArrow(run, "query_id int, misses long")


def search_spread(g: Graph, c: DataFrame, hops: int = 2) -> DataFrame:
    """cluster_id, reached: clusters within some hops on the summary graph."""
    e = superedges(g, c)
    arcs = e.select(F.col("csrc").alias("a"), F.col("cdst").alias("b")).unionByName(e.select(F.col("cdst").alias("a"), F.col("csrc").alias("b")))
    seen = c.select(F.col("cluster_id").alias("start")).distinct().withColumn("at", F.col("start"))
    for _ in range(hops):
        seen = seen.unionByName(seen.join(arcs, F.col("at") == F.col("a")).select("start", F.col("b").alias("at"))).distinct()
    return seen.groupBy(F.col("start").alias("cluster_id")).agg(F.count(F.lit(1)).alias("reached"))
