"""Graphs built from relations, pages, events, texts, vectors and conversations."""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from walkcluster.model import KIND_STEP, KINDS, Graph, undirected
from walkcluster.session import once, written

RELATIONS = {
    "region": ("r_regionkey", "r_name"),
    "nation": ("n_nationkey", "n_name"),
    "customer": ("c_custkey", "c_name"),
    "supplier": ("s_suppkey", "s_name"),
    "part": ("p_partkey", "p_name"),
    "orders": ("o_orderkey", "o_orderpriority"),
    "lineitem": ("lkey", "l_shipdate"),
}
#: (child, its column, parent); the parent's key is in RELATIONS.
FOREIGN_KEYS = [("nation", "n_regionkey", "region"), ("customer", "c_nationkey", "nation"), ("supplier", "s_nationkey", "nation"), ("orders", "o_custkey", "customer"), ("lineitem", "l_orderkey", "orders"), ("lineitem", "l_partkey", "part"), ("lineitem", "l_suppkey", "supplier")]
FOREST = ["region", "nation", "customer", "orders", "lineitem"]
#: The small worked graph: 18 nodes, 29 edges.
TOY = [(0, 1), (0, 2), (0, 5), (1, 2), (1, 3), (1, 4), (1, 5), (1, 6), (2, 7), (3, 5), (3, 6), (3, 9), (7, 16), (7, 17), (8, 12), (8, 15), (9, 11), (9, 17), (10, 11), (10, 13), (11, 13), (11, 14), (11, 16), (11, 17), (12, 13), (13, 14), (14, 15), (14, 16), (15, 17)]


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def node_id(kind: str, key):
    return (F.lit(KINDS[kind] * KIND_STEP) + key.cast("long")).alias("id")


def relation(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A relation's rows; lineitem gets lkey, as order and line number are no key there."""
    df = read(spark, sf_dir, name)
    if name == "lineitem":
        df = df.withColumn("lkey", F.col("l_orderkey") * 100 + F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*df.columns)))
    return df


def tuple_graph(spark: SparkSession, sf_dir: str, relations: Iterable[str] = tuple(RELATIONS)) -> Graph:
    """Every row a node, every foreign key an edge."""
    names = list(relations)
    rows = {n: relation(spark, sf_dir, n) for n in names}
    nodes = edges = None
    for n in names:
        key, label = RELATIONS[n]
        part = rows[n].select(node_id(n, F.col(key)), F.lit(n).alias("kind"), F.col(label).cast("string").alias("label"))
        nodes = part if nodes is None else nodes.unionByName(part)
    for child, col, parent in FOREIGN_KEYS:
        if child in names and parent in names:
            a, b = node_id(child, F.col(RELATIONS[child][0])), node_id(parent, F.col(col))
            part = rows[child].where(F.col(col).isNotNull()).select(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst"), F.lit(1.0).alias("weight"), F.lit(f"{child}-{parent}").alias("kind"))
            edges = part if edges is None else edges.unionByName(part)
    return Graph(nodes, edges)


#: Columns with the words that a keyword search finds a row by.
WORDS = {"region": ["r_name"], "nation": ["n_name"], "customer": ["c_name", "c_mktsegment"], "supplier": ["s_name"], "part": ["p_name", "p_brand", "p_type"], "orders": ["o_orderpriority"]}


def tuple_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """id, text of the rows of all relations that have words."""
    out = None
    for name, cols in WORDS.items():
        part = read(spark, sf_dir, name).select(node_id(name, F.col(RELATIONS[name][0])), F.concat_ws(" ", *cols).alias("text"))
        out = part if out is None else out.unionByName(part)
    return out


def tuple_forest(spark: SparkSession, sf_dir: str) -> Graph:
    return tuple_graph(spark, sf_dir, FOREST)


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, href of every anchor, with entities read."""
    pages = read(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all(F.coalesce("html", F.lit("")), F.lit(r'<a href="([^"]*)"'), 1)).alias("href"))
    href = F.col("href")
    for a, b in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&amp;", "&")):
        href = F.replace(href, F.lit(a), F.lit(b))
    return pages.select("page_id", href.alias("href"))


def dense_ids(df: DataFrame, col: str) -> DataFrame:
    """col, rank (1 to n in order of col) of the distinct values, without a sort in one task.

    Values are dealt by range; a value's rank is its number in its part plus the sizes of the parts before.
    """
    spark = df.sparkSession
    dealt = written(df.select(col).distinct().repartitionByRange(col).sortWithinPartitions(col).withColumn("m", F.monotonically_increasing_id()), "ranks")
    part = F.shiftright("m", 33)
    sizes = dealt.groupBy(part.alias("part")).agg(F.count(F.lit(1)).alias("n"))  # one row per part
    before = sizes.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("base"))
    return dealt.withColumn("part", part).join(F.broadcast(before), "part").select(col, (F.col("base") + F.col("m").bitwiseAND(F.lit((1 << 33) - 1)) + 1).alias("rank"))


def _link_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    links = page_links(spark, sf_dir)
    return links.join(dense_ids(links, "href"), "href").select(node_id("page", F.col("page_id")).alias("src"), node_id("target", F.col("rank")).alias("dst"), "href")


def link_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """Pages and what they link to; repeated links count once, directions are kept aside."""
    named = once(spark, (sf_dir, "link_edges"), lambda: _link_edges(spark, sf_dir).distinct())
    pages = read(spark, sf_dir, "pages").select(node_id("page", F.col("page_id")), F.lit("page").alias("kind"), F.col("url").alias("label"))
    targets = named.select(F.col("dst").alias("id"), F.lit("target").alias("kind"), F.col("href").alias("label")).distinct()
    edges = named.select("src", "dst", F.lit(1.0).alias("weight"), F.lit("link").alias("kind"))
    return Graph(pages.unionByName(targets), edges, named.select("src", "dst", F.lit(1.0).alias("weight")))


def co_purchase_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """Parts that an order holds together; the weight counts such orders."""
    lines = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    a, b = lines.select("l_orderkey", F.col("l_partkey").alias("a")), lines.select("l_orderkey", F.col("l_partkey").alias("b"))
    pairs = a.join(b, "l_orderkey").where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).cast("double").alias("weight"))
    nodes = read(spark, sf_dir, "part").select(node_id("part", F.col("p_partkey")), F.lit("part").alias("kind"), F.col("p_name").alias("label"))
    return Graph(nodes, pairs.select(node_id("part", F.col("a")).alias("src"), node_id("part", F.col("b")).alias("dst"), "weight", F.lit("co_purchase").alias("kind")))


def user_event_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """Users and event types; the weight counts events."""
    events = read(spark, sf_dir, "events").select("user_id", "event_type")
    types = dense_ids(events, "event_type")
    edges = events.groupBy("user_id", "event_type").count().join(F.broadcast(types), "event_type")
    nodes = events.select(node_id("user", F.col("user_id")), F.lit("user").alias("kind"), F.col("user_id").cast("string").alias("label")).distinct()
    nodes = nodes.unionByName(types.select(node_id("event_type", F.col("rank")), F.lit("event_type").alias("kind"), F.col("event_type").alias("label")))
    return Graph(nodes, edges.select(node_id("user", F.col("user_id")).alias("src"), node_id("event_type", F.col("rank")).alias("dst"), F.col("count").cast("double").alias("weight"), F.lit("event").alias("kind")))


def knn_pairs(spark: SparkSession, sf_dir: str, k: int, block_rows: int = 2000) -> DataFrame:
    """a, b, sim: the k nearest other vectors of each by cosine; blocks meet blocks, k rows leave each."""
    vectors = read(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    blocks = max(1, vectors.count() // block_rows)
    one = vectors.withColumn("i", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)))
    left = one.withColumn("j", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)).cast("array<long>")))
    right = one.select(F.col("i").alias("j"), "vec_id", "v").withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)).cast("array<long>")))

    def near(a, b):
        ids, x, y = a["vec_id"].to_numpy(), np.stack(a["v"].to_numpy()), np.stack(b["v"].to_numpy())
        other = b["vec_id"].to_numpy()
        sim = np.round((x / np.linalg.norm(x, axis=1, keepdims=True)) @ (y / np.linalg.norm(y, axis=1, keepdims=True)).T, 9)
        sim[ids[:, None] == other[None, :]] = -2
        take = np.stack([np.lexsort((other, -row))[: min(k, len(other))] for row in sim])
        import pandas as pd

        return pd.DataFrame({"a": np.repeat(ids, take.shape[1]), "b": other[take].ravel(), "sim": np.take_along_axis(sim, take, 1).ravel()})

    parts = left.groupBy("i", "j").cogroup(right.groupBy("i", "j")).applyInPandas(near, "a long, b long, sim double").where("sim > -2")
    best = Window.partitionBy("a").orderBy(F.desc("sim"), "b")
    return parts.withColumn("r", F.row_number().over(best)).where(F.col("r") <= k).drop("r")


def knn_graph(spark: SparkSession, sf_dir: str, k: int = 10, mutual: bool = False) -> Graph:
    pairs = once(spark, (sf_dir, f"knn{k}"), lambda: knn_pairs(spark, sf_dir, k))
    both = pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "sim").groupBy("a", "b").agg(F.max("sim").alias("weight"), F.count(F.lit(1)).alias("n"))
    both = both.where("n = 2") if mutual else both
    nodes = read(spark, sf_dir, "embeddings").select(node_id("vector", F.col("vec_id")), F.lit("vector").alias("kind"), F.col("label").cast("string").alias("label"))
    return Graph(nodes, both.select(node_id("vector", F.col("a")).alias("src"), node_id("vector", F.col("b")).alias("dst"), "weight", F.lit("knn").alias("kind")))


def shingle_pairs(spark: SparkSession, sf_dir: str, words: int = 5, max_df: int | None = None, block: int = 512) -> DataFrame:
    """a, b, n: documents by the number of shingles they share; max_df leaves out shingles of more documents.

    Documents with equal shingle sets are one class, and shingles held by the same classes are one
    entry with a weight. An entry's classes meet in blocks, so that none lands in one task.
    The output still has a row for every pair of documents with a shingle in common.
    """
    text = F.split(F.lower(F.trim(F.coalesce("text", F.lit("")))), r"[ \n\t\r]+")
    toks = read(spark, sf_dir, "documents").select("doc_id", text.alias("w")).where(F.size("w") >= words)
    sets = toks.select("doc_id", F.array_distinct(F.transform(F.sequence(F.lit(1), F.size("w") - words + 1), lambda i: F.concat_ws(" ", *[F.get("w", i + k - 1) for k in range(words)]))).alias("s"))
    docs = written(sets.select("doc_id", F.sha2(F.array_join(F.sort_array("s"), "\n"), 256).alias("key")), "docs")  # no shingle holds a line end
    classes = written(docs.groupBy("key").agg(F.min("doc_id").alias("cid"), F.count(F.lit(1)).alias("copies")), "classes")
    rows = sets.join(classes.select(F.col("cid").alias("doc_id"), "copies"), "doc_id").select(F.col("doc_id").alias("cid"), "copies", F.explode_outer("s").alias("s"))  # no set is empty; explode would push a filter on s, and with it the split, into the lambda
    held = rows.groupBy("s").agg(F.sum("copies").alias("df"), F.count(F.lit(1)).alias("m"), *[F.bit_xor(F.xxhash64(F.lit(k), "cid")).alias(f"h{k}") for k in (1, 2)])
    held = held.where(F.col("df") >= 2 if max_df is None else F.col("df").between(2, max_df))
    entries = held.groupBy("m", "h1", "h2").agg(F.min("s").alias("s"), F.count(F.lit(1)).alias("n"))
    kept = written(rows.join(entries.select("s", "m", "n"), "s"), "kept")

    def blocked(df: DataFrame, total: str, own: str) -> tuple[DataFrame, DataFrame]:
        """Both sides of a join on i, j in which each two rows of a key meet once (in both orders where i = j)."""
        last = F.ceil(F.col(total) / block).cast("long") - 1
        dealt = df.withColumn("own", F.pmod(F.xxhash64(own), last + 1)).withColumn("last", last)
        left = dealt.withColumn("j", F.explode(F.sequence("own", "last"))).withColumnRenamed("own", "i")
        right = dealt.withColumn("i", F.explode(F.sequence(F.lit(0).cast("long"), "own"))).withColumnRenamed("own", "j")
        return left.drop("last", total), right.drop("last", total)

    left, right = blocked(kept.where("m > 1").select("s", "m", "n", "cid"), "m", "cid")
    met = left.withColumnRenamed("cid", "x").join(right.drop("n").withColumnRenamed("cid", "y"), ["s", "i", "j"]).where("i < j OR x < y")
    between = met.groupBy(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y")).agg(F.sum("n").alias("n"))
    of = docs.join(classes, "key").select("cid", "copies", "doc_id")
    lists = of.groupBy("cid", "copies", F.pmod(F.xxhash64("doc_id"), F.ceil(F.col("copies") / block).cast("long")).alias("part")).agg(F.collect_list("doc_id").alias("ids"))
    a, b = lists.select(F.col("cid").alias("x"), F.col("ids").alias("a")), lists.select(F.col("cid").alias("y"), F.col("ids").alias("b"))
    across = between.join(a, "x").join(b, "y").select(F.explode("a").alias("a"), "b", "n").select("a", F.explode("b").alias("b"), "n")
    left, right = blocked(of.where("copies > 1").join(kept.groupBy("cid").agg(F.sum("n").alias("n")), "cid"), "copies", "doc_id")
    inside = left.withColumnRenamed("doc_id", "a").join(right.drop("n").withColumnRenamed("doc_id", "b"), ["cid", "i", "j"]).where("i < j OR a < b").select("a", "b", "n")
    return across.unionByName(inside).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "n")


def text_graph(spark: SparkSession, sf_dir: str, words: int = 5, max_df: int | None = None, min_shared: int = 3) -> Graph:
    pairs = once(spark, (sf_dir, f"shingles{words}-{max_df}"), lambda: shingle_pairs(spark, sf_dir, words, max_df)).where(F.col("n") >= min_shared)
    nodes = read(spark, sf_dir, "documents").select(node_id("document", F.col("doc_id")), F.lit("document").alias("kind"), F.col("source").alias("label"))
    return Graph(nodes, pairs.select(node_id("document", F.col("a")).alias("src"), node_id("document", F.col("b")).alias("dst"), F.col("n").cast("double").alias("weight"), F.lit("shingle").alias("kind")))


def conversation_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """A star of turns around each conversation, and each turn with the next."""
    turns = read(spark, sf_dir, "conversations").select("conv_id", "turn", (F.col("conv_id") * 1_000_000 + F.col("turn")).alias("key"), "role")
    star = turns.select(node_id("conversation", F.col("conv_id")).alias("src"), node_id("turn", F.col("key")).alias("dst"), F.lit(1.0).alias("weight"), F.lit("has").alias("kind"))
    later = F.lead("key").over(Window.partitionBy("conv_id").orderBy("turn", "key"))
    chain = turns.withColumn("next", later).where("next IS NOT NULL AND next <> key").select(node_id("turn", F.col("key")).alias("src"), node_id("turn", F.col("next")).alias("dst"), F.lit(1.0).alias("weight"), F.lit("next").alias("kind"))
    nodes = turns.select(node_id("conversation", F.col("conv_id")), F.lit("conversation").alias("kind"), F.col("conv_id").cast("string").alias("label")).unionByName(turns.select(node_id("turn", F.col("key")), F.lit("turn").alias("kind"), F.col("role").alias("label"))).distinct()
    return Graph(nodes, undirected(star.unionByName(chain)))


def nation_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """Nations; the weight counts lines of customers of one that suppliers of the other fill."""
    c, s, o, line = (read(spark, sf_dir, t) for t in ("customer", "supplier", "orders", "lineitem"))
    rows = line.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    links = rows.select(node_id("nation", F.col("c_nationkey")).alias("src"), node_id("nation", F.col("s_nationkey")).alias("dst"), F.lit(1.0).alias("weight"))
    nodes = read(spark, sf_dir, "nation").select(node_id("nation", F.col("n_nationkey")), F.lit("nation").alias("kind"), F.col("n_name").alias("label"))
    return Graph(nodes, undirected(links))


def toy_graph(spark: SparkSession) -> Graph:
    nodes = spark.createDataFrame(pa.table({"id": pa.array(range(18), pa.int64()), "kind": ["toy"] * 18, "label": [f"n{k}" for k in range(18)]}))
    edges = spark.createDataFrame(pa.table({"src": pa.array([a for a, _ in TOY], pa.int64()), "dst": pa.array([b for _, b in TOY], pa.int64()), "weight": [1.0] * len(TOY), "kind": ["toy"] * len(TOY)}))
    return Graph(nodes, edges)


def stored(spark: SparkSession, sf_dir: str, name: str, make) -> Graph:
    """A builder's graph as written tables, made once per application."""
    g = None

    def get():
        nonlocal g
        g = g or make(spark, sf_dir)
        return g

    nodes = once(spark, (sf_dir, f"{name}-nodes"), lambda: get().nodes)
    edges = once(spark, (sf_dir, f"{name}-edges"), lambda: get().edges)
    return Graph(nodes, edges)
