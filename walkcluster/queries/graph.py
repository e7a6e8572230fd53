"""Queries of the graph measures, walks, clusterers and summary measures."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkcluster.kernels import local
from walkcluster.model import Graph
from walkcluster.operators import baselines, compact, cover, measures, summary, sweep, walk
from walkcluster.policy import WalkPolicy, apgp_terms
from walkcluster.session import once, ship, written
from walkcluster.sources import graphs

QUERIES: dict = {}
SQL: dict[str, str] = {}

LINK = """
    a AS (SELECT page_id, unnest(regexp_extract_all(coalesce(html, ''), '<a href="([^"]*)"', 1)) AS h FROM pages),
    h AS (SELECT page_id, replace(replace(replace(replace(h, '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&amp;', '&') AS href FROM a),
    r AS (SELECT href, dense_rank() OVER (ORDER BY href) AS k FROM (SELECT DISTINCT href FROM h)),
    e AS (SELECT DISTINCT 8000000000000 + page_id AS src, 9000000000000 + k AS dst FROM h JOIN r USING (href)),
    n AS (SELECT 8000000000000 + page_id AS id FROM pages UNION SELECT dst FROM e),
    arcs AS (SELECT src, dst FROM e UNION ALL SELECT dst, src FROM e),
    deg AS (SELECT src AS id, count(*) AS d FROM arcs GROUP BY 1),
    hc AS (SELECT id, min(id) OVER (PARTITION BY id % 20) AS cluster_id FROM n)
"""
TOP = "SELECT id FROM deg ORDER BY d DESC, id LIMIT 1"
TOY = "e AS (SELECT * FROM (VALUES " + ", ".join(f"({a}, {b})" for a, b in graphs.TOY) + ") t(src, dst)), arcs AS (SELECT src, dst FROM e UNION ALL SELECT dst, src FROM e), deg AS (SELECT src AS id, count(*) AS d FROM arcs GROUP BY 1)"
#: The tuple forest's nodes and edges.
FOREST = """
    li AS (SELECT l_orderkey, l_orderkey * 100 + row_number() OVER (PARTITION BY l_orderkey ORDER BY l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS k FROM lineitem),
    fe AS (SELECT 1000000000000 + n_regionkey AS src, 2000000000000 + n_nationkey AS dst FROM nation
           UNION ALL SELECT 2000000000000 + c_nationkey, 3000000000000 + c_custkey FROM customer
           UNION ALL SELECT 3000000000000 + o_custkey, 6000000000000 + o_orderkey FROM orders
           UNION ALL SELECT 6000000000000 + l_orderkey, 7000000000000 + k FROM li)
"""


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = " ".join(sql.split()) if "\n" in sql else sql
        return f

    return add


def link(spark: SparkSession, d: str) -> Graph:
    g = graphs.link_graph(spark, d)
    nodes = once(spark, (d, "link-nodes"), lambda: g.nodes)
    return Graph(nodes, g.edges, g.directed)


def forest(spark: SparkSession, d: str) -> Graph:
    return graphs.stored(spark, d, "forest", graphs.tuple_forest)


def link_cap(d: str) -> int:
    """The cap on clusters of the link graph, which has few hundred to few thousand nodes."""
    return 40


def link_cover(spark: SparkSession, d: str) -> DataFrame:
    return once(spark, (d, "link-cover"), lambda: cover.cover_graph(link(spark, d), WalkPolicy.final(link_cap(d))))


def top_start(arcs: DataFrame) -> DataFrame:
    top = measures.arc_degrees(arcs).orderBy(F.desc("deg"), "id").limit(1)
    return top.select(F.lit(0).cast("long").alias("walk_id"), "id")


def one_walk(spark: SparkSession, ids: list[int]) -> DataFrame:
    return spark.createDataFrame(pa.table({"walk_id": pa.array([0] * len(ids), pa.int64()), "id": pa.array(ids, pa.int64())}))


def steps_sql(k: int, p: int = 1, q: int = 2, first: str = f"SELECT 0 AS w, id, 4611686018427387904 AS mass FROM ({TOP})", least: int = 1) -> str:
    out = [f"s0 AS ({first})"]
    share = f"(s.mass // {q}) * {p} // d"
    for i in range(1, k + 1):
        if p == q:
            rows = f"SELECT s.w, a.dst AS id, {share} + CASE WHEN a.pos < s.mass - ({share}) * d THEN 1 ELSE 0 END AS m FROM s{i - 1} s JOIN deg USING (id) JOIN (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS pos FROM arcs) a ON a.src = s.id"
        else:
            rows = f"SELECT s.w, s.id, s.mass - ({share}) * d AS m FROM s{i - 1} s JOIN deg USING (id) UNION ALL SELECT s.w, a.dst, {share} FROM s{i - 1} s JOIN deg USING (id) JOIN arcs a ON a.src = s.id"
        out.append(f"s{i} AS (SELECT w, id, CAST(sum(m) AS BIGINT) AS mass FROM ({rows}) GROUP BY ALL HAVING sum(m) >= {least})")
    return ", ".join(out)


def profile_sql(state: str, s: int) -> str:
    """rk, pf: ranks and the plain profile of a one-walk state."""
    return f"""
        rk AS (SELECT * FROM (SELECT x.id, d, row_number() OVER (ORDER BY x.mass // d DESC, x.id) AS j FROM {state} x JOIN deg USING (id)) WHERE j <= {s}),
        inn AS (SELECT p.j, count(*) AS c FROM rk p JOIN arcs a ON a.src = p.id JOIN rk o ON o.id = a.dst WHERE o.j < p.j GROUP BY 1),
        run AS (SELECT rk.j, rk.id, CAST(sum(d) OVER w AS BIGINT) AS vol, CAST(sum(d) OVER w - 2 * sum(coalesce(c, 0)) OVER w AS BIGINT) AS cut FROM rk LEFT JOIN inn USING (j) WINDOW w AS (ORDER BY rk.j)),
        pf AS (SELECT j, id, j AS size, cut, vol, CASE WHEN cut = 0 THEN 0.0 ELSE cut / least(vol, (SELECT count(*) FROM arcs) - vol) END AS phi FROM run)
    """


def aware_sql(s: int) -> str:
    """aw: the profile with abandoned nodes, on top of profile_sql."""
    return f"""
        nb AS (SELECT a.dst AS id, max(rk.j) AS lo, count(*) AS known FROM rk JOIN arcs a ON a.src = rk.id GROUP BY 1),
        sp AS (SELECT nb.id, deg.d, nb.lo, rk.j AS hi FROM nb JOIN deg USING (id) LEFT JOIN rk ON rk.id = nb.id WHERE known = deg.d AND (rk.j IS NULL OR rk.j > lo)),
        aw AS (SELECT pf.j, CAST(size + (SELECT count(*) FROM sp WHERE lo <= pf.j AND (hi IS NULL OR pf.j < hi)) AS BIGINT) AS size,
                      CAST(cut - (SELECT coalesce(sum(d), 0) FROM sp WHERE lo <= pf.j AND (hi IS NULL OR pf.j < hi)) AS BIGINT) AS cut,
                      CAST(vol + (SELECT coalesce(sum(d), 0) FROM sp WHERE lo <= pf.j AND (hi IS NULL OR pf.j < hi)) AS BIGINT) AS vol FROM pf),
        ap AS (SELECT j, size, cut, vol, CASE WHEN cut = 0 THEN 0.0 ELSE cut / least(vol, (SELECT count(*) FROM arcs) - vol) END AS phi, size <= {s} AS usable FROM aw)
    """


# Graphs


@query(f"WITH {LINK} SELECT src, dst FROM e")
def link_edges(spark: SparkSession, d: str) -> DataFrame:
    return link(spark, d).edges.select("src", "dst")


@query(f"WITH {FOREST} SELECT src, dst FROM fe")
def tuple_forest_edges(spark: SparkSession, d: str) -> DataFrame:
    return forest(spark, d).edges.select("src", "dst")


@query("""SELECT kind, count(*) AS n FROM (SELECT 'nation-region' AS kind FROM nation UNION ALL SELECT 'customer-nation' FROM customer UNION ALL SELECT 'supplier-nation' FROM supplier
          UNION ALL SELECT 'orders-customer' FROM orders UNION ALL SELECT unnest(['lineitem-orders', 'lineitem-part', 'lineitem-supplier']) FROM lineitem) GROUP BY 1""")
def tuple_graph_edges(spark: SparkSession, d: str) -> DataFrame:
    return graphs.tuple_graph(spark, d).edges.groupBy("kind").agg(F.count_distinct("src", "dst").alias("n"))


@query("""SELECT kind, count(*) AS n, count(*) AS ids FROM (SELECT 'region' AS kind FROM region UNION ALL SELECT 'nation' FROM nation UNION ALL SELECT 'customer' FROM customer UNION ALL SELECT 'supplier' FROM supplier
          UNION ALL SELECT 'part' FROM part UNION ALL SELECT 'orders' FROM orders UNION ALL SELECT 'lineitem' FROM lineitem) GROUP BY 1""")
def tuple_graph_nodes(spark: SparkSession, d: str) -> DataFrame:
    return graphs.tuple_graph(spark, d).nodes.groupBy("kind").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("id").alias("ids"))


@query("""WITH l AS (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem)
          SELECT 5000000000000 + a.p AS src, 5000000000000 + b.p AS dst, CAST(count(*) AS DOUBLE) AS weight FROM l a JOIN l b ON a.o = b.o AND a.p < b.p GROUP BY ALL""")
def co_purchase_edges(spark: SparkSession, d: str) -> DataFrame:
    return graphs.co_purchase_graph(spark, d).edges.select("src", "dst", "weight")


@query("""WITH t AS (SELECT event_type, dense_rank() OVER (ORDER BY event_type) AS k FROM (SELECT DISTINCT event_type FROM events))
          SELECT 10000000000000 + user_id AS src, 11000000000000 + k AS dst, CAST(count(*) AS DOUBLE) AS weight FROM events JOIN t USING (event_type) GROUP BY ALL""")
def user_event_edges(spark: SparkSession, d: str) -> DataFrame:
    return graphs.user_event_graph(spark, d).edges.select("src", "dst", "weight")


@query("""WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
          p AS (SELECT a.vec_id AS a, b.vec_id AS b, round(list_cosine_similarity(a.e, b.e), 9) AS s FROM v a JOIN v b ON a.vec_id <> b.vec_id),
          k AS (SELECT a, b FROM p QUALIFY row_number() OVER (PARTITION BY a ORDER BY s DESC, b) <= 10)
          SELECT DISTINCT 13000000000000 + least(a, b) AS src, 13000000000000 + greatest(a, b) AS dst FROM k""")
def knn_edges(spark: SparkSession, d: str) -> DataFrame:
    return graphs.knn_graph(spark, d, 10).edges.select("src", "dst")


@query("""WITH w AS (SELECT doc_id, regexp_split_to_array(lower(trim(text, ' ')), '[ \\n\\t\\r]+') AS w FROM documents),
          s AS (SELECT DISTINCT doc_id, array_to_string(w[i:i + 4], ' ') AS s FROM (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM w WHERE len(w) >= 5)),
          f AS (SELECT s FROM s GROUP BY s HAVING count(*) BETWEEN 2 AND 20), k AS (SELECT s.* FROM s JOIN f USING (s))
          SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS n FROM k a JOIN k b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL""".replace("\n", " "))
def shared_shingle_pairs(spark: SparkSession, d: str) -> DataFrame:
    """Only shingles of at most 20 documents, as its SQL says; all_shingle_pairs has all."""
    return graphs.shingle_pairs(spark, d, max_df=20).select("a", "b", "n")


@query("""WITH w AS (SELECT doc_id, regexp_split_to_array(lower(trim(text, ' ')), '[ \\n\\t\\r]+') AS w FROM documents),
          s AS (SELECT DISTINCT doc_id, array_to_string(w[i:i + 4], ' ') AS s FROM (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM w WHERE len(w) >= 5))
          SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS n FROM s a JOIN s b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL""".replace("\n", " "))
def all_shingle_pairs(spark: SparkSession, d: str) -> DataFrame:
    return graphs.shingle_pairs(spark, d).select("a", "b", "n")


@query("SELECT count(*) AS edges FROM (SELECT conv_id, turn FROM conversations UNION ALL SELECT conv_id, turn FROM conversations QUALIFY row_number() OVER (PARTITION BY conv_id ORDER BY turn DESC) > 1)")
def conversation_edges(spark: SparkSession, d: str) -> DataFrame:
    return graphs.conversation_graph(spark, d).edges.agg(F.count(F.lit(1)).alias("edges"))


@query("""SELECT 2000000000000 + least(c_nationkey, s_nationkey) AS src, 2000000000000 + greatest(c_nationkey, s_nationkey) AS dst, CAST(count(*) AS DOUBLE) AS weight
          FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE c_nationkey <> s_nationkey GROUP BY ALL""")
def nation_edges(spark: SparkSession, d: str) -> DataFrame:
    return graphs.nation_graph(spark, d).edges.select("src", "dst", "weight")


# Measures


@query(f"WITH {LINK} SELECT n.id, coalesce(d, 0) AS deg FROM n LEFT JOIN deg USING (id)")
def degree_table(spark: SparkSession, d: str) -> DataFrame:
    return measures.degrees(link(spark, d))


@query(f"WITH {LINK} SELECT id % 7 AS set_id, CAST(sum(coalesce(d, 0)) AS BIGINT) AS vol FROM n LEFT JOIN deg USING (id) GROUP BY 1")
def set_volume(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    return measures.volume(g, g.nodes.select((F.col("id") % 7).alias("set_id"), "id"))


@query(f"WITH {LINK} SELECT src, dst FROM e WHERE (src % 3 = 0) <> (dst % 3 = 0)")
def cut_edges(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    return measures.cut_edges(g, g.nodes.where("id % 3 = 0"))


_SIZES = f"""WITH {LINK}, x AS (SELECT a.cluster_id AS ca, b.cluster_id AS cb FROM e JOIN hc a ON a.id = src JOIN hc b ON b.id = dst),
    t AS (SELECT cluster_id, count(*) AS n_nodes, (SELECT count(*) FROM x WHERE (ca = cluster_id) <> (cb = cluster_id)) AS cut, (SELECT count(*) FROM x WHERE ca = cluster_id AND cb = cluster_id) AS inner_ FROM hc GROUP BY 1)
    SELECT cluster_id, n_nodes, cut + 2 * inner_ AS vol, cut, inner_ AS "inner" """


@query(_SIZES + " FROM t")
def cluster_cut_sizes(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    return measures.cut_sizes(g, baselines.hash_clusters(g, 20))


@query(_SIZES + ", round(CASE WHEN cut = 0 THEN 0 ELSE cut / least(cut + 2 * inner_, 2 * (SELECT count(*) FROM e) - cut - 2 * inner_) END, 6) AS phi FROM t")
def cluster_conductance(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    return measures.cluster_conductance(g, baselines.hash_clusters(g, 20)).withColumn("phi", F.round("phi", 6))


@query(f"WITH {LINK}, x AS (SELECT count(*) FILTER ((src % 3 = 0) <> (dst % 3 = 0)) AS cut, sum((src % 3 = 0)::INT + (dst % 3 = 0)::INT)::BIGINT AS vol, 2 * count(*) AS t FROM e) SELECT vol, cut, round(cut / least(vol, t - vol), 6) AS phi FROM x")
def set_conductance(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    return measures.conductance(g, g.nodes.where("id % 3 = 0")).withColumn("phi", F.round("phi", 6))


@query("WITH x AS (SELECT l_partkey % 50 AS a, l_suppkey % 50 AS b FROM lineitem) SELECT least(a, b) AS src, greatest(a, b) AS dst, CAST(count(*) AS DOUBLE) AS weight FROM x WHERE a <> b GROUP BY ALL")
def undirected_links(spark: SparkSession, d: str) -> DataFrame:
    from walkcluster.model import undirected

    rows = graphs.read(spark, d, "lineitem").select((F.col("l_partkey") % 50).alias("src"), (F.col("l_suppkey") % 50).alias("dst"))
    return undirected(rows).select("src", "dst", "weight")


@query(f"WITH {LINK}, k AS (SELECT * FROM e WHERE src % 5 <> 0 AND dst % 5 <> 0), q AS (SELECT src AS id FROM k UNION ALL SELECT dst FROM k) SELECT n.id, (SELECT count(*) FROM q WHERE q.id = n.id) AS deg FROM n WHERE n.id % 5 <> 0")
def remainder_degrees(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    return measures.degrees(measures.remainder(g, g.nodes.where("id % 5 = 0")))


@query(f"WITH RECURSIVE {LINK}, c(id, label) AS (SELECT id, id FROM n UNION SELECT dst, label FROM c JOIN arcs ON src = id) SELECT id, min(label) AS component FROM c GROUP BY 1")
def link_components(spark: SparkSession, d: str) -> DataFrame:
    return measures.components(link(spark, d))


@query(f"WITH {LINK}, t AS ({TOP}), b1 AS (SELECT id, 0 AS hop FROM t UNION ALL SELECT dst, 1 FROM arcs JOIN t ON src = t.id), b2 AS (SELECT * FROM b1 UNION ALL SELECT dst, 2 FROM arcs JOIN b1 ON src = b1.id AND hop = 1) SELECT (SELECT id FROM t) AS start, id, min(hop) AS hop FROM b2 GROUP BY 2")
def two_hop_ball(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    return measures.ball(g, top_start(g.arcs()).select("id"), 2)


# Walks


def _arcs(g: Graph) -> DataFrame:
    return g.arcs().select("src", "dst")


@query(f"WITH {LINK}, {steps_sql(3, 1, 1)} SELECT id, mass FROM s3")
def walk_distribution_3step(spark: SparkSession, d: str) -> DataFrame:
    a = _arcs(link(spark, d))
    return walk.walk_distribution(a, top_start(a), 3, (1, 1)).select("id", "mass")


@query(f"WITH {LINK}, {steps_sql(3)} SELECT id, mass FROM s3")
def lazy_walk_3step(spark: SparkSession, d: str) -> DataFrame:
    a = _arcs(link(spark, d))
    return walk.walk_distribution(a, top_start(a), 3, (1, 2)).select("id", "mass")


_EPS = 1 << 54


@query(f"WITH {LINK}, {steps_sql(3, least=_EPS)} SELECT id, mass FROM s3")
def truncated_walk(spark: SparkSession, d: str) -> DataFrame:
    a = _arcs(link(spark, d))
    return walk.walk_distribution(a, top_start(a), 3, (1, 2), epsilon=_EPS).select("id", "mass")


_MANY = "SELECT id AS w, id, 4611686018427387904 AS mass FROM deg WHERE d >= 8"


@query(f"WITH {LINK}, {steps_sql(2, first=_MANY)} SELECT w AS walk_id, id, mass FROM s2")
def multi_start_walk(spark: SparkSession, d: str) -> DataFrame:
    a = _arcs(link(spark, d))
    starts = measures.arc_degrees(a).where("deg >= 8").select(F.col("id").alias("walk_id"), "id")
    return walk.walk_distribution(a, starts, 2, (1, 2))


@query("SELECT CAST(1 AS INTEGER) AS conserved")
def mass_audit(spark: SparkSession, d: str) -> DataFrame:
    a = _arcs(link(spark, d))
    return walk.walk_distribution(a, top_start(a), 4, (1, 2)).agg((F.sum(F.col("mass").cast("decimal(38,0)")) == walk.TOTAL).cast("int").alias("conserved"))


@query(f"WITH {LINK}, {steps_sql(3)} SELECT id, row_number() OVER (ORDER BY mass // d DESC, id) AS rank FROM s3 JOIN deg USING (id)")
def walk_ranking(spark: SparkSession, d: str) -> DataFrame:
    a = _arcs(link(spark, d))
    return walk.rank_active(walk.walk_distribution(a, top_start(a), 3, (1, 2)), measures.arc_degrees(a)).select("id", F.col("rank").cast("long").alias("rank"))


@query(f"WITH {LINK}, {steps_sql(3)} SELECT id FROM s3 JOIN deg USING (id) ORDER BY mass // d DESC, id LIMIT 10")
def top_k_cluster(spark: SparkSession, d: str) -> DataFrame:
    a = _arcs(link(spark, d))
    return walk.top_k_cluster(walk.walk_distribution(a, top_start(a), 3, (1, 2)), measures.arc_degrees(a), 10).select("id")


@query("""WITH e AS (SELECT least(c_nationkey, s_nationkey) AS a, greatest(c_nationkey, s_nationkey) AS b, count(*) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE c_nationkey <> s_nationkey GROUP BY ALL),
          arcs AS (SELECT 2000000000000 + a AS src, 2000000000000 + b AS dst, w FROM e UNION ALL SELECT 2000000000000 + b, 2000000000000 + a, w FROM e),
          t AS (SELECT src, sum(w) AS t FROM arcs GROUP BY 1), s0 AS (SELECT 2000000000000 AS id, 1.0::DOUBLE AS m),
          s1 AS (SELECT id, sum(m) AS m FROM (SELECT id, m * 0.5 AS m FROM s0 UNION ALL SELECT dst, m * 0.5 / t * w FROM s0 JOIN t ON t.src = id JOIN arcs ON arcs.src = id) GROUP BY 1),
          s2 AS (SELECT id, sum(m) AS m FROM (SELECT id, m * 0.5 AS m FROM s1 UNION ALL SELECT dst, m * 0.5 / t * w FROM s1 JOIN t ON t.src = id JOIN arcs ON arcs.src = id) GROUP BY 1) SELECT id, round(m, 6) AS mass FROM s2""")
def weighted_walk(spark: SparkSession, d: str) -> DataFrame:
    g = graphs.nation_graph(spark, d)
    return walk.weighted_distribution(g.arcs(), one_walk(spark, [2 * 10**12]), 2).select("id", F.round("mass", 6).alias("mass"))


@query()
def directed_walk(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    starts = g.directed.select(F.col("src").alias("id")).distinct().select(F.col("id").alias("walk_id"), "id")
    return walk.weighted_distribution(g.directed, starts, 2)


@query()
def sampled_walks(spark: SparkSession, d: str) -> DataFrame:
    a = _arcs(link(spark, d))
    return walk.sample_walks(a, top_start(a).select("id"), 5, 200, seed=3)


@query()
def push_walk(spark: SparkSession, d: str) -> DataFrame:
    """Single-node spreading on every component, from its node of largest degree: id, mass."""
    g = link(spark, d)
    ship(spark)
    parts = measures.components(g)
    rows = g.edges.join(parts.select(F.col("id").alias("src"), "component"), "src").select("component", "src", "dst")

    def run(table: pa.Table) -> pa.Table:
        import numpy as np

        one = local.LocalGraph(np.concatenate([table.column("src").to_numpy(), table.column("dst").to_numpy()]), table.column("src").to_numpy(), table.column("dst").to_numpy())
        start = one.pick("max_degree")
        mass = np.zeros(len(one.ids), np.int64)
        mass[start] = local.TOTAL
        act, pending = np.array([start]), {start: local.TOTAL}
        for _ in range(40):
            if not pending:
                break
            act = local._push(one, mass, act, pending, (1, 2), None)
        return pa.table({"id": one.ids[act], "mass": mass[act]})

    return rows.groupBy("component").applyInArrow(run, "id long, mass long")


# Sweep


def _swept(spark: SparkSession, d: str, k: int = 3):
    a = _arcs(link(spark, d))
    return walk.walk_distribution(a, top_start(a), k, (1, 2)), a, measures.arc_degrees(a), a.agg(F.count(F.lit(1)).alias("total"))


@query(f"WITH {LINK}, {steps_sql(3)}, {profile_sql('s3', 40)} SELECT j, id, size, cut, vol, round(phi, 6) AS phi FROM pf")
def sweep_profile(spark: SparkSession, d: str) -> DataFrame:
    state, a, deg, total = _swept(spark, d)
    return sweep.sweep_profile(state, a, deg, 40, total).select("j", "id", "size", "cut", "vol", F.round("phi", 6).alias("phi"))


@query(f"WITH {LINK}, {steps_sql(3)}, {profile_sql('s3', 40)} SELECT j, size, cut, vol, round(phi, 6) AS phi FROM pf ORDER BY pf.phi, j DESC LIMIT 1")
def sweep_best_prefix(spark: SparkSession, d: str) -> DataFrame:
    state, a, deg, total = _swept(spark, d)
    return sweep.best_prefix(state, a, deg, 40, total, "none").select("j", "size", "cut", "vol", F.round("phi", 6).alias("phi"))


@query(f"WITH {LINK}, {steps_sql(3)}, {profile_sql('s3', 40)}, {aware_sql(40)} SELECT j, size, cut, vol, round(phi, 6) AS phi, usable FROM ap")
def sweep_abandoned_aware(spark: SparkSession, d: str) -> DataFrame:
    state, a, deg, total = _swept(spark, d)
    return sweep.aware_profile(state, a, deg, 40, total).select("j", "size", "cut", "vol", F.round("phi", 6).alias("phi"), "usable")


@query(f"WITH {LINK}, {steps_sql(3)}, {profile_sql('s3', 40)}, q AS (SELECT j, phi FROM pf) SELECT j, round(phi, 6) AS phi, round(phi - lag(phi) OVER (ORDER BY j), 6) AS change FROM q")
def lag_conductance(spark: SparkSession, d: str) -> DataFrame:
    from pyspark.sql import Window

    state, a, deg, total = _swept(spark, d)
    before = F.lag("phi").over(Window.partitionBy("walk_id").orderBy("j"))
    return sweep.sweep_profile(state, a, deg, 40, total).select("j", F.round("phi", 6).alias("phi"), F.round(F.col("phi") - before, 6).alias("change"))


# The adaptive walk


@query(f"WITH {TOY} SELECT id::BIGINT AS id, round(2 / 22, 6) AS phi FROM deg WHERE id <= 6")
def adaptive_walk_cluster(spark: SparkSession, d: str) -> DataFrame:
    """The worked example over tables: the cluster of node 0 after 1, 3 and 5 steps."""
    a = _arcs(graphs.toy_graph(spark))
    best, members, _, _ = cover.adaptive_walks(a, one_walk(spark, [0]), WalkPolicy(9, steps=(1, 3, 5), f=None))
    return members.join(best.select("walk_id", "phi"), "walk_id").select("id", F.round("phi", 6).alias("phi"))


@query("SELECT * FROM (VALUES (1, 1, 4::BIGINT, round(5 / 15, 6), ''), (2, 3, 11, round(2 / 22, 6), ''), (3, 5, 17, round(2 / 22, 6), 'not_smaller')) t(batch, steps, active, phi, stop)")
def walk_trace(spark: SparkSession, d: str) -> DataFrame:
    a = _arcs(graphs.toy_graph(spark))
    trace = cover.adaptive_walks(a, one_walk(spark, [0]), WalkPolicy(9, steps=(1, 3, 5), f=None, abandoned="none"))[2]
    return trace.select("batch", "steps", "active", F.round("phi", 6).alias("phi"), "stop")


@query(f"WITH {TOY}, {steps_sql(3, first='SELECT 0 AS w, 0 AS id, 4611686018427387904 AS mass')}, {profile_sql('s3', 17)} SELECT j, cut, vol, round(phi, 6) AS phi FROM pf")
def worked_example_profile(spark: SparkSession, d: str) -> DataFrame:
    a = _arcs(graphs.toy_graph(spark))
    state = walk.walk_distribution(a, one_walk(spark, [0]), 3, (1, 2))
    return sweep.sweep_profile(state, a, measures.arc_degrees(a), 17, a.agg(F.count(F.lit(1)).alias("total"))).select("j", "cut", "vol", F.round("phi", 6).alias("phi"))


@query("SELECT i, CAST(floor(2 + i * 7 + 2 * pow(1.5, i)) AS BIGINT) AS term FROM range(1, 13) t(i)")
def apgp_series(spark: SparkSession, d: str) -> DataFrame:
    terms = apgp_terms(2, 7, 1.5, 344)
    return spark.createDataFrame(pa.table({"i": pa.array(range(1, len(terms) + 1), pa.int64()), "term": pa.array(terms, pa.int64())}))


@query(f"WITH {LINK} SELECT count(*) AS nodes, 0::BIGINT AS missing, 0::BIGINT AS doubled, 0::BIGINT AS over_cap, 0::BIGINT AS \"foreign\" FROM n")
def cover_certificate(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    return g.nodes.agg(F.count(F.lit(1)).alias("nodes")).crossJoin(summary.cover_audit(g, link_cover(spark, d), link_cap(d)))


@query("SELECT 18::BIGINT AS nodes, 0::BIGINT AS missing, 0::BIGINT AS doubled, 0::BIGINT AS over_cap, 0::BIGINT AS \"foreign\"")
def cover_rounds_certificate(spark: SparkSession, d: str) -> DataFrame:
    g = graphs.toy_graph(spark)
    c = cover.cover_rounds(g, WalkPolicy.final(7, f=None, max_steps=5, steps=(3, 5)), walks=3)
    return g.nodes.agg(F.count(F.lit(1)).alias("nodes")).crossJoin(summary.cover_audit(g, c, 7))


@query()
def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Clusters of the link graph with size, volume, cut, conductance and the compression of the whole."""
    g, c = link(spark, d), link_cover(spark, d)
    return measures.cluster_conductance(g, c).crossJoin(F.broadcast(summary.compression(g, c).select("edge_compression", "node_compression")))


@query(f"WITH {LINK}, x AS (SELECT src AS id, a.cluster_id, count(*) FILTER (a.cluster_id = b.cluster_id) AS k FROM arcs JOIN hc a ON a.id = src JOIN hc b ON b.id = dst GROUP BY ALL) SELECT id, cluster_id FROM x WHERE k = 0")
def abandoned_nodes(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    return summary.abandoned_nodes(g, baselines.hash_clusters(g, 20))


@query(f"WITH {LINK}, m AS (SELECT id FROM deg WHERE d >= 4), x AS (SELECT dst AS id, count(*) AS k FROM arcs JOIN m ON src = m.id GROUP BY 1) SELECT id FROM m UNION SELECT x.id FROM x JOIN deg USING (id) WHERE k = d")
def absorb_abandoned(spark: SparkSession, d: str) -> DataFrame:
    a = _arcs(link(spark, d))
    deg = measures.arc_degrees(a)
    members = deg.where("deg >= 4").select(F.lit(0).cast("long").alias("walk_id"), "id")
    return cover.absorb_abandoned(a, deg, members).select("id")


# Baselines


@query(f"WITH {LINK}, {steps_sql(1, least=_EPS)}, {profile_sql('s1', 10**6)}, f AS (SELECT min(j) AS j FROM pf WHERE phi <= 0.9) SELECT 1 AS step, id FROM rk WHERE j <= (SELECT j FROM f)")
def threshold_walk(spark: SparkSession, d: str) -> DataFrame:
    a = _arcs(link(spark, d))
    return baselines.threshold_walk(a, top_start(a), 0.9, 2, _EPS).select("step", "id")


_SEED = "SELECT 0 AS w, id, 4611686018427387904 // (SELECT count(*) FROM deg WHERE d >= 9) AS mass FROM deg WHERE d >= 9"


@query(f"WITH {LINK}, {steps_sql(1, first=_SEED, least=_EPS)}, {profile_sql('s1', 10**6)}, f AS (SELECT min(j) AS j FROM pf WHERE phi <= 0.95) SELECT 1 AS step, id FROM rk WHERE j <= (SELECT j FROM f)")
def seed_set_growth(spark: SparkSession, d: str) -> DataFrame:
    a = _arcs(link(spark, d))
    seeds = measures.arc_degrees(a).where("deg >= 9").select(F.lit(0).cast("long").alias("walk_id"), "id")
    return baselines.grow_seed_set(a, seeds, 0.95, 2, _EPS).select("step", "id")


@query(f"WITH {LINK} SELECT count(*) AS nodes, 0::BIGINT AS missing, 0::BIGINT AS doubled, 0::BIGINT AS \"foreign\" FROM n")
def threshold_partition_certificate(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    c = written(baselines.threshold_partition(g, 0.4, 0.3, 3), "partition")
    return g.nodes.agg(F.count(F.lit(1)).alias("nodes")).crossJoin(summary.cover_audit(g, c, 10**9).drop("over_cap"))


@query(f"WITH {LINK} SELECT count(*) AS nodes, 0::BIGINT AS missing, 0::BIGINT AS doubled, 0::BIGINT AS over_cap, 0::BIGINT AS \"foreign\" FROM n")
def bfs_certificate(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    c = written(baselines.weighted_bfs_clusters(g, link_cap(d)), "bfs")
    return g.nodes.agg(F.count(F.lit(1)).alias("nodes")).crossJoin(summary.cover_audit(g, c, link_cap(d)))


@query(f"WITH {LINK} SELECT count(*) AS nodes, 0::BIGINT AS missing, 0::BIGINT AS doubled, 0::BIGINT AS over_cap, 0::BIGINT AS \"foreign\" FROM n")
def multilevel_certificate(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    c = written(baselines.multilevel_kway(g, 20, coarse_to=100), "multilevel")
    n = g.nodes.agg(F.count(F.lit(1)).alias("nodes"))
    most = c.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("k"))
    over = most.crossJoin(F.broadcast(n)).where("k > 1 + ceil(1.6 * nodes / 20)").agg(F.count(F.lit(1)).alias("over_cap"))
    return n.crossJoin(summary.cover_audit(g, c, 10**9).drop("over_cap")).crossJoin(over)


@query("""WITH e AS (SELECT l_orderkey AS o, l_partkey AS p FROM lineitem GROUP BY ALL), w AS (SELECT a.p AS x, b.p AS y, count(*) AS weight FROM e a JOIN e b ON a.o = b.o AND a.p <> b.p GROUP BY ALL),
          t AS (SELECT x + 5000000000000 AS x, y + 5000000000000 AS y, weight FROM w),
          b AS (SELECT x, y FROM t QUALIFY row_number() OVER (PARTITION BY x ORDER BY weight DESC, (least(x, y) * 31 + greatest(x, y) * 17) % 1009 DESC, least(x, y) DESC, greatest(x, y) DESC) = 1)
          SELECT l.x AS a, l.y AS b FROM b l JOIN b r ON l.x = r.y AND l.y = r.x WHERE l.x < l.y""")
def heavy_edge_matching(spark: SparkSession, d: str) -> DataFrame:
    g = graphs.co_purchase_graph(spark, d)
    return baselines.heavy_edge_matching(g.edges, g.nodes.select("id", F.lit(1).cast("long").alias("size")), 2)


_FLOW = f"""WITH {LINK}, m0 AS (SELECT src AS c, dst AS r, 1.0::DOUBLE AS v FROM arcs UNION ALL SELECT id, id, 1.0 FROM n), m AS (SELECT c, r, v / sum(v) OVER (PARTITION BY c) AS v FROM m0),
    q AS (SELECT a.c, b.r, sum(a.v * b.v) AS v FROM m a JOIN m b ON a.r = b.c GROUP BY ALL), p AS (SELECT c, r, pow(v, 2) / sum(pow(v, 2)) OVER (PARTITION BY c) AS v FROM q),
    z AS (SELECT * FROM p WHERE v >= 0.001) SELECT c AS col, r AS row, round(v / sum(v) OVER (PARTITION BY c), 6) AS val FROM z"""


@query(_FLOW)
def flow_one_iteration(spark: SparkSession, d: str) -> DataFrame:
    return baselines.flow_step(baselines.flow_matrix(link(spark, d)), 2.0, 0.001).select("col", "row", F.round("val", 6).alias("val"))


@query("SELECT count(*) AS nodes, 0::BIGINT AS missing, 0::BIGINT AS doubled, 0::BIGINT AS \"foreign\", 0::BIGINT AS unbalanced FROM nation")
def flow_certificate(spark: SparkSession, d: str) -> DataFrame:
    g = graphs.stored(spark, d, "nation", graphs.nation_graph)
    c, m = baselines.markov_flow_clusters(g, 2.0, 1e-3, 12, weighted=True)
    odd = m.groupBy("col").agg(F.sum("val").alias("t")).where(F.abs(F.col("t") - 1) > 1e-6).agg(F.count(F.lit(1)).alias("unbalanced"))
    return g.nodes.agg(F.count(F.lit(1)).alias("nodes")).crossJoin(summary.cover_audit(g, c, 10**9).drop("over_cap")).crossJoin(odd)


@query(f"WITH {LINK} SELECT id, cluster_id FROM hc")
def hash_clusters(spark: SparkSession, d: str) -> DataFrame:
    return baselines.hash_clusters(link(spark, d), 20)


_SCHEMA = """sc AS (SELECT 1000000000000 + r_regionkey AS id, 1000000000000 + r_regionkey AS cluster_id FROM region UNION ALL SELECT 2000000000000 + n_nationkey, 2000000000000 + n_nationkey FROM nation
    UNION ALL SELECT 3000000000000 + c_custkey, 3000000000000 + c_custkey FROM customer UNION ALL SELECT 6000000000000 + o_orderkey, 3000000000000 + o_custkey FROM orders
    UNION ALL SELECT 7000000000000 + k, 3000000000000 + o_custkey FROM li JOIN orders ON l_orderkey = o_orderkey)"""


@query(f"WITH {FOREST}, {_SCHEMA} SELECT cluster_id, count(*) AS n FROM sc GROUP BY 1")
def schema_clusters(spark: SparkSession, d: str) -> DataFrame:
    return baselines.schema_clusters(forest(spark, d)).groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))


# Summary graph and measures


@query(f"WITH {LINK} SELECT least(a.cluster_id, b.cluster_id) AS csrc, greatest(a.cluster_id, b.cluster_id) AS cdst, count(*) AS n_edges, 1.0::DOUBLE AS min_weight FROM e JOIN hc a ON a.id = src JOIN hc b ON b.id = dst WHERE a.cluster_id <> b.cluster_id GROUP BY ALL")
def superedges(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    return summary.superedges(g, baselines.hash_clusters(g, 20))


_COMP = f"""WITH {FOREST}, {_SCHEMA}, s AS (SELECT DISTINCT least(a.cluster_id, b.cluster_id) AS x, greatest(a.cluster_id, b.cluster_id) AS y FROM fe JOIN sc a ON a.id = src JOIN sc b ON b.id = dst WHERE a.cluster_id <> b.cluster_id),
    z AS (SELECT cluster_id, count(*) AS n FROM sc GROUP BY 1)"""


@query(_COMP + " SELECT round((SELECT count(*) FROM fe) / (SELECT count(*) FROM s), 6) AS edge_compression")
def edge_compression(spark: SparkSession, d: str) -> DataFrame:
    g = forest(spark, d)
    return summary.compression(g, baselines.schema_clusters(g)).select(F.round("edge_compression", 6).alias("edge_compression"))


@query(_COMP + " SELECT round((SELECT sum(n) FROM z) / (SELECT count(*) FROM z), 6) AS node_compression, round((SELECT count(*) FROM s) / (SELECT count(*) FROM z), 6) AS density")
def node_compression(spark: SparkSession, d: str) -> DataFrame:
    g = forest(spark, d)
    return summary.compression(g, baselines.schema_clusters(g)).select(F.round("node_compression", 6).alias("node_compression"), F.round("density", 6).alias("density"))


@query(_COMP + " SELECT count(*) AS clusters, max(n) AS max_size, round(avg(n), 6) AS avg_size FROM z")
def cluster_sizes(spark: SparkSession, d: str) -> DataFrame:
    return summary.cluster_sizes(baselines.schema_clusters(forest(spark, d))).withColumn("avg_size", F.round("avg_size", 6))


@query(_COMP + " SELECT quantile_cont(n, 0.5) AS p50, quantile_cont(n, 0.9) AS p90, quantile_cont(n, 0.99) AS p99 FROM z")
def cluster_size_percentiles(spark: SparkSession, d: str) -> DataFrame:
    n = baselines.schema_clusters(forest(spark, d)).groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))
    return n.agg(*[F.percentile("n", p / 100).alias(f"p{p}") for p in (50, 90, 99)])


@query(f"WITH {LINK}, x AS (SELECT count(*) FILTER (a.cluster_id = b.cluster_id) AS i, count(*) AS t FROM e JOIN hc a ON a.id = src JOIN hc b ON b.id = dst) SELECT round(i / t, 6) AS inner_share FROM x")
def inner_edge_share(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    return summary.compression(g, baselines.hash_clusters(g, 20)).select(F.round("inner_share", 6).alias("inner_share"))


@query(f"WITH {LINK}, s AS (SELECT DISTINCT a.cluster_id AS x, b.cluster_id AS y FROM arcs JOIN hc a ON a.id = src JOIN hc b ON b.id = dst WHERE a.cluster_id <> b.cluster_id), b1 AS (SELECT DISTINCT cluster_id AS c, cluster_id AS t FROM hc UNION SELECT x, y FROM s), b2 AS (SELECT c, t FROM b1 UNION SELECT c, y FROM b1 JOIN s ON t = x) SELECT c AS cluster_id, count(*) AS reached FROM b2 GROUP BY 1")
def summary_density(spark: SparkSession, d: str) -> DataFrame:
    from walkcluster.operators.search import search_spread

    g = link(spark, d)
    return search_spread(g, baselines.hash_clusters(g, 20), 2)


@query(f"WITH {LINK} SELECT 0 AS cut_changed, 0::BIGINT AS over_cap, 1 AS fewer_or_equal")
def compaction_certificate(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    before = written(cover.cover_components(g, WalkPolicy.final(link_cap(d))).select("id", "cluster_id"), "before")
    after = written(compact.compact_tiny(g, before, link_cap(d)), "after")
    a, b = summary.compression(g, before), summary.compression(g, after)
    x, y = a.select(F.col("inner_share").alias("i1"), F.col("clusters").alias("c1")), b.select(F.col("inner_share").alias("i2"), F.col("clusters").alias("c2"))
    return x.crossJoin(y).crossJoin(summary.cover_audit(g, after, link_cap(d)).select("over_cap")).select((F.abs(F.col("i1") - F.col("i2")) > 1e-12).cast("int").alias("cut_changed"), "over_cap", (F.col("c2") <= F.col("c1")).cast("int").alias("fewer_or_equal"))


@query(f"WITH {LINK} SELECT count(*) AS nodes, 0::BIGINT AS missing, 0::BIGINT AS doubled, 0::BIGINT AS over_cap, 0::BIGINT AS \"foreign\" FROM n")
def adjacent_compaction_certificate(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    c = written(compact.compact_adjacent(g, link_cover(spark, d), 2 * link_cap(d), max_rounds=3), "adjacent")
    return g.nodes.agg(F.count(F.lit(1)).alias("nodes")).crossJoin(summary.cover_audit(g, c, 2 * link_cap(d)))


@query(f"WITH {LINK} SELECT a.dst AS a, b.dst AS b, count(*) AS n FROM e a JOIN e b ON a.src = b.src AND a.dst < b.dst GROUP BY ALL")
def cocitation_counts(spark: SparkSession, d: str) -> DataFrame:
    return compact.cocitation_counts(link(spark, d).directed)


@query(f"WITH {LINK} SELECT dst AS id, count(*) AS citations FROM e GROUP BY 1 HAVING count(*) >= 6")
def hub_nodes(spark: SparkSession, d: str) -> DataFrame:
    return compact.hub_nodes(link(spark, d).directed, 6)


@query(f"WITH {LINK} SELECT count(*) AS nodes, 0::BIGINT AS missing, 0::BIGINT AS doubled, 0::BIGINT AS over_cap, 0::BIGINT AS \"foreign\" FROM n")
def cocitation_cover_certificate(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    c = written(cover.cover_graph(g, WalkPolicy.final(link_cap(d), cocitation=(6, 2))), "cover")
    return g.nodes.agg(F.count(F.lit(1)).alias("nodes")).crossJoin(summary.cover_audit(g, c, link_cap(d)))


@query(f"WITH {LINK} SELECT count(*) AS rows FROM arcs JOIN hc ON hc.id = src WHERE cluster_id IN (SELECT DISTINCT cluster_id FROM hc ORDER BY 1 LIMIT 3)")
def opened_arcs(spark: SparkSession, d: str) -> DataFrame:
    from walkcluster.session import fresh_path

    g = link(spark, d)
    path = fresh_path(spark, "store")
    c = written(baselines.hash_clusters(g, 20), "hash")
    summary.write_cluster_store(g, c, path, 4)
    ids = [r.cluster_id for r in c.select("cluster_id").distinct().orderBy("cluster_id").limit(3).collect()]
    return summary.open_clusters(spark, path, ids).agg(F.count(F.lit(1)).alias("rows"))


@query(f"WITH {LINK} SELECT (SELECT count(*) FROM n) AS nodes, (SELECT count(*) FROM arcs) AS arcs, 0::BIGINT AS lost")
def store_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    from walkcluster.session import fresh_path

    g = link(spark, d)
    path = fresh_path(spark, "store")
    summary.write_cluster_store(g, link_cover(spark, d), path, 8)
    arcs, nodes = spark.read.parquet(f"{path}/arcs"), spark.read.parquet(f"{path}/nodes")
    lost = g.arcs().select("src", "dst").join(arcs, ["src", "dst"], "left_anti").agg(F.count(F.lit(1)).alias("lost"))
    return nodes.agg(F.count(F.lit(1)).alias("nodes")).crossJoin(arcs.agg(F.count(F.lit(1)).alias("arcs"))).crossJoin(lost)


@query(f"WITH {LINK} SELECT cluster_id, count(*) AS n, CAST(sum(d) AS BIGINT) AS vol FROM hc JOIN deg USING (id) GROUP BY 1")
def sql_over_graph(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    g.arcs().createOrReplaceTempView("wc_arcs")
    baselines.hash_clusters(g, 20).createOrReplaceTempView("wc_assignment")
    return spark.sql("SELECT cluster_id, count(DISTINCT src) AS n, count(*) AS vol FROM wc_arcs JOIN wc_assignment ON id = src GROUP BY cluster_id")
