"""Queries of search, sources, SQL functions and streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkcluster.functions import udfs
from walkcluster.kernels.example_queries import CONNECTION, NEAR
from walkcluster.model import Graph
from walkcluster.operators import baselines, search
from walkcluster.operators.summary import cluster_store
from walkcluster.queries.graph import LINK, link, link_cover
from walkcluster.session import fresh_path, once, written
from walkcluster.sources import files, graphs
from walkcluster.streaming import edges as st

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


# Search


def tuples(spark: SparkSession, d: str) -> Graph:
    """The tuple graph of all seven relations."""
    return graphs.stored(spark, d, "tuples", graphs.tuple_graph)


def tuple_index(spark: SparkSession, d: str) -> DataFrame:
    return once(spark, (d, "tuple-index"), lambda: search.keyword_index(graphs.tuple_texts(spark, d), "text"))


def tuple_schema(spark: SparkSession, d: str) -> DataFrame:
    return once(spark, (d, "tuple-schema"), lambda: baselines.schema_clusters(tuples(spark, d)))


_TUPLES = """
    li AS (SELECT l_orderkey, l_partkey, l_suppkey, l_orderkey * 100 + row_number() OVER (PARTITION BY l_orderkey ORDER BY l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS k FROM lineitem),
    se AS (SELECT 1000000000000 + n_regionkey AS a, 2000000000000 + n_nationkey AS b FROM nation UNION ALL SELECT 2000000000000 + c_nationkey, 3000000000000 + c_custkey FROM customer
           UNION ALL SELECT 2000000000000 + s_nationkey, 4000000000000 + s_suppkey FROM supplier UNION ALL SELECT 3000000000000 + o_custkey, 6000000000000 + o_orderkey FROM orders
           UNION ALL SELECT 6000000000000 + l_orderkey, 7000000000000 + k FROM li UNION ALL SELECT 5000000000000 + l_partkey, 7000000000000 + k FROM li UNION ALL SELECT 4000000000000 + l_suppkey, 7000000000000 + k FROM li),
    arcs AS (SELECT a AS src, b AS dst FROM se UNION ALL SELECT b, a FROM se),
    nd AS (SELECT 1000000000000 + r_regionkey AS id, 'region' AS kind, r_name AS label FROM region UNION ALL SELECT 2000000000000 + n_nationkey, 'nation', n_name FROM nation
           UNION ALL SELECT 3000000000000 + c_custkey, 'customer', concat_ws(' ', c_name, c_mktsegment) FROM customer UNION ALL SELECT 4000000000000 + s_suppkey, 'supplier', s_name FROM supplier
           UNION ALL SELECT 5000000000000 + p_partkey, 'part', concat_ws(' ', p_name, p_brand, p_type) FROM part UNION ALL SELECT 6000000000000 + o_orderkey, 'orders', o_orderpriority FROM orders
           UNION ALL SELECT 7000000000000 + k, 'lineitem', '' FROM li),
    post AS (SELECT DISTINCT word, id FROM (SELECT id, unnest(regexp_split_to_array(lower(label), '[^a-z0-9#_]+')) AS word FROM nd) WHERE word <> ''),
    sc AS (SELECT id, id AS cluster_id FROM nd WHERE kind NOT IN ('orders', 'lineitem') UNION ALL SELECT 6000000000000 + o_orderkey, 3000000000000 + o_custkey FROM orders
           UNION ALL SELECT 7000000000000 + k, 3000000000000 + o_custkey FROM li JOIN orders ON o_orderkey = l_orderkey)
"""


def _words_sql(queries) -> str:
    return "q AS (SELECT * FROM (VALUES " + ", ".join(f"({q.query_id}, {k}, '{w}')" for q in queries for k, w in enumerate(q.words)) + ") t(query_id, word_no, word))"


def _relax_sql(hops: int) -> str:
    out = ["d0 AS (SELECT query_id, word_no, id, 0.0::DOUBLE AS dist FROM post JOIN q USING (word))"]
    for h in range(1, hops + 1):
        out.append(f"d{h} AS (SELECT query_id, word_no, id, min(dist) AS dist FROM (SELECT * FROM d{h - 1} UNION ALL SELECT query_id, word_no, dst, dist + 1 FROM d{h - 1} JOIN arcs ON src = id) GROUP BY ALL)")
    return ", ".join(out)


_CQ = [search.parse_query(k, t) for k, t in CONNECTION.items()]
_CONNECT = f"WITH {_TUPLES}, {_words_sql(_CQ)}, {_relax_sql(4)}, nq AS (SELECT query_id, count(*) AS need FROM q GROUP BY 1), f AS (SELECT query_id, id, sum(dist) AS cost, count(*) AS got FROM d4 GROUP BY query_id, id) SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY cost, id) AS rank, id AS root, cost FROM f JOIN nq USING (query_id) WHERE got = need QUALIFY rank <= 10"


@query(f"WITH {_TUPLES} SELECT word, count(*) AS n, min(id) AS least FROM post GROUP BY 1")
def keyword_postings(spark: SparkSession, d: str) -> DataFrame:
    return tuple_index(spark, d).groupBy("word").agg(F.count(F.lit(1)).alias("n"), F.min("id").alias("least"))


_TEXTS = "t AS (SELECT * FROM (VALUES " + ", ".join(f"({k}, '{t}')" for texts in (CONNECTION, NEAR) for k, t in texts.items()) + ") v(query_id, text))"


@query(f"WITH {_TEXTS} SELECT query_id, nullif(lower(regexp_extract(text, '^\\s*(\\w+)\\s*\\(\\s*near\\s', 1)), '') AS kind, trim(array_to_string(regexp_split_to_array(lower(regexp_replace(regexp_replace(text, '^\\s*\\w+\\s*\\(\\s*near\\s+', ''), '\\)\\s*$', '')), '[^a-z0-9#_]+'), ' ')) AS words FROM t")
def parse_queries(spark: SparkSession, d: str) -> DataFrame:
    rows = [(k, q.kind, " ".join(q.words)) for texts in (CONNECTION, NEAR) for k, t in texts.items() for q in [search.parse_query(k, t)]]
    return spark.createDataFrame(rows, "query_id int, kind string, words string")


@query(_CONNECT)
def connection_full(spark: SparkSession, d: str) -> DataFrame:
    return search.connect_full(tuples(spark, d), tuple_index(spark, d), _CQ, 10, 4)


#: Connection queries whose search over the summary takes few rounds; all four have answers.
_SAME = [q for q in _CQ if q.query_id in (1, 2, 8, 18)]


@query(f"SELECT * FROM ({_CONNECT}) WHERE query_id IN (1, 2, 8, 18)")
def connection_summary(spark: SparkSession, d: str) -> DataFrame:
    return search.connect_summary(tuples(spark, d), tuple_schema(spark, d), tuple_index(spark, d), _SAME, 10, 4)[0]


@query(f"{_CONNECT[: _CONNECT.rindex('SELECT query_id, row_number')]}, best AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY cost, id) AS rank, id AS root, cost FROM f JOIN nq USING (query_id) WHERE got = need QUALIFY rank <= 5) SELECT query_id, rank, root, cost, count(*) AS legs, CAST(sum(dist) AS BIGINT) AS steps, 0::BIGINT AS wrong_leaves, 0::BIGINT AS wrong_steps FROM best JOIN d4 ON d4.query_id = best.query_id AND d4.id = best.root GROUP BY ALL".replace("SELECT query_id, rank, root, cost, count(*)", "SELECT best.query_id, rank, root, cost, count(*)"))
def connection_paths(spark: SparkSession, d: str) -> DataFrame:
    """The trees of the best five answers: legs and steps in all; leaves without their word and steps that are no arc."""
    g, words = tuples(spark, d), search.query_table(spark, _CQ)
    t = written(search.answer_trees(g, tuple_index(spark, d), _CQ, 5, 4), "trees")
    legs = t.select("query_id", "rank", "root", "cost", F.explode("paths").alias("p")).select("query_id", "rank", "root", "cost", "p.*")
    hits = search.keyword_nodes(tuple_index(spark, d), words).select("query_id", "word_no", F.col("id").alias("leaf"), F.lit(1).alias("hit")).distinct()
    moves = legs.select("query_id", "rank", F.explode(F.transform(F.sequence(F.lit(1), F.size("path")), lambda i: F.struct(F.get("path", i - 1).alias("src"), F.get("path", i).alias("dst")))).alias("m")).select("query_id", "rank", "m.*").where("dst IS NOT NULL")
    bad = moves.join(g.arcs().select("src", "dst", F.lit(1).alias("arc")).distinct(), ["src", "dst"], "left").groupBy("query_id", "rank").agg(F.count_if(F.col("arc").isNull()).alias("wrong_steps"))
    per = legs.join(hits, ["query_id", "word_no", "leaf"], "left").groupBy("query_id", "rank", "root", "cost").agg(F.count(F.lit(1)).alias("legs"), F.sum(F.size("path") - 1).alias("steps"), F.count_if(F.col("hit").isNull()).alias("wrong_leaves"))
    return per.join(bad, ["query_id", "rank"], "left").withColumn("wrong_steps", F.coalesce("wrong_steps", F.lit(0)))


_NQ = [search.parse_query(k, t) for k, t in NEAR.items()]
_ACT = ["a0 AS (SELECT query_id, id, CAST(count(*) * 1099511627776 AS BIGINT) AS act FROM post JOIN q USING (word) GROUP BY ALL)"]
for _h in (1, 2, 3):
    _ACT.append(f"a{_h} AS (SELECT query_id, dst AS id, CAST(sum(act // 2 // d) AS BIGINT) AS act FROM a{_h - 1} JOIN deg USING (id) JOIN arcs ON src = id GROUP BY ALL HAVING sum(act // 2 // d) > 0)")
_KINDS = "kq AS (SELECT * FROM (VALUES " + ", ".join(f"({q.query_id}, '{q.kind}')" for q in _NQ) + ") t(query_id, kind))"
_NEARSQL = f"WITH {_TUPLES}, deg AS (SELECT src AS id, count(*) AS d FROM arcs GROUP BY 1), {_words_sql(_NQ)}, {_KINDS}, {', '.join(_ACT)}, s AS (SELECT query_id, id, CAST(sum(act) AS BIGINT) AS score FROM (SELECT * FROM a0 UNION ALL SELECT * FROM a1 UNION ALL SELECT * FROM a2 UNION ALL SELECT * FROM a3) GROUP BY ALL) SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, id) AS rank, id, score FROM s JOIN nd USING (id) JOIN kq USING (query_id, kind) QUALIFY rank <= 10"


@query(_NEARSQL)
def near_full(spark: SparkSession, d: str) -> DataFrame:
    return search.near_full(tuples(spark, d), tuple_index(spark, d), _NQ, 10, 3)


@query(_NEARSQL)
def near_summary(spark: SparkSession, d: str) -> DataFrame:
    return search.near_summary(tuples(spark, d), tuple_schema(spark, d), tuple_index(spark, d), _NQ, 10, 3)[0]


_MISSES = f"""WITH {_TUPLES}, deg AS (SELECT src AS id, count(*) AS d FROM arcs GROUP BY 1), {_words_sql(_NQ)}, {', '.join(_ACT)}
          SELECT query_id, count(DISTINCT cluster_id) AS misses FROM (SELECT query_id, id FROM a0 UNION ALL SELECT query_id, id FROM a1 UNION ALL SELECT query_id, id FROM a2) JOIN sc USING (id) GROUP BY 1"""


@query(_MISSES)
def cache_misses_unbounded(spark: SparkSession, d: str) -> DataFrame:
    touches = search.near_summary(tuples(spark, d), tuple_schema(spark, d), tuple_index(spark, d), _NQ, 10, 3)[1]
    return search.cache_misses(touches)


@query(_MISSES)
def cache_misses_lru(spark: SparkSession, d: str) -> DataFrame:
    """A near search meets a cluster once, so a small cache misses as often as one without bound."""
    touches = search.near_summary(tuples(spark, d), tuple_schema(spark, d), tuple_index(spark, d), _NQ, 10, 3)[1]
    return search.replay_cache(touches, 50)


@query(f"SELECT 'near' AS what, 0::BIGINT AS differences, (SELECT count(*) FROM ({_NEARSQL})) AS answers UNION ALL SELECT 'connection', 0::BIGINT, (SELECT count(*) FROM ({_CONNECT}))")
def answer_invariance(spark: SparkSession, d: str) -> DataFrame:
    """Answers do not depend on the clustering: rows of all 20 near and 20 connection queries that differ from the whole-graph search, and its rows."""
    g, i = tuples(spark, d), tuple_index(spark, d)
    c = once(spark, (d, "tuple-hash"), lambda: baselines.hash_clusters(g, 60))
    store = cluster_store(g, c)
    out = None
    for what, full, run in (("near", near_full(spark, d), lambda: search.near_summary(g, c, i, _NQ, 10, 3, store=store)[0]), ("connection", search.connect_full(g, i, _CQ, 10, 4), lambda: search.connect_summary(g, c, i, _CQ, 10, 4, store=store)[0])):
        full, x = written(full, "full"), written(run(), "found")
        diff = full.exceptAll(x).unionByName(x.exceptAll(full)).agg(F.count(F.lit(1)).alias("differences")).select(F.lit(what).alias("what"), "differences")
        row = diff.crossJoin(full.agg(F.count(F.lit(1)).alias("answers")))
        out = row if out is None else out.unionByName(row)
    return out


# Sources, sinks, functions


@query(f"WITH {LINK} SELECT f AS fmt, (SELECT count(*) FROM e) AS n FROM (VALUES ('parquet'), ('csv'), ('json'), ('orc'), ('text')) t(f)")
def edge_list_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    e = link(spark, d).edges
    out = None
    for fmt in (*files.FORMATS, "text"):
        path = fresh_path(spark, f"edges-{fmt}")
        if fmt == "text":
            files.write_text_edges(e, path)
            back = files.read_text_edges(spark, path)
        else:
            files.write_edges(e, path, fmt)
            back = files.read_edges(spark, path, fmt)
        row = back.join(e.select("src", "dst"), ["src", "dst"], "left_semi").agg(F.count(F.lit(1)).alias("n")).select(F.lit(fmt).alias("fmt"), "n")
        out = row if out is None else out.unionByName(row)
    return out


@query("SELECT a.r * 20 + a.c AS src, b.r * 20 + b.c AS dst, 1.0::DOUBLE AS weight FROM (SELECT r, c FROM range(20) t(r), range(20) u(c)) a JOIN (SELECT r, c FROM range(20) t(r), range(20) u(c)) b ON (a.r = b.r AND a.c + 1 = b.c) OR (a.r + 1 = b.r AND a.c = b.c)")
def python_source_scan(spark: SparkSession, d: str) -> DataFrame:
    from walkcluster.session import ship

    ship(spark)
    spark.dataSource.register(files.GridEdges)
    return spark.read.format("walkcluster_grid").option("side", 20).option("parts", 5).load()


@query("SELECT * FROM (VALUES (1, 12::BIGINT), (2, 20::BIGINT), (3, 29::BIGINT), (4, 40::BIGINT), (5, 52::BIGINT)) t(i, term)")
def sql_apgp(spark: SparkSession, d: str) -> DataFrame:
    from walkcluster.session import ship

    ship(spark)
    udfs.register(spark)
    return spark.sql("SELECT i, term FROM apgp_terms(2D, 7D, 1.5D, 45)")


@query(f"WITH {LINK}, x AS (SELECT cluster_id, CAST(sum(d) AS BIGINT) AS vol FROM hc JOIN deg USING (id) GROUP BY 1) SELECT cluster_id, round(CASE WHEN vol = 0 THEN 0 ELSE vol / least(vol, 2 * (SELECT count(*) FROM e) - vol) END, 6) AS ratio FROM x")
def sql_conductance(spark: SparkSession, d: str) -> DataFrame:
    g = link(spark, d)
    udfs.register(spark)
    g.arcs().createOrReplaceTempView("wc_arcs2")
    baselines.hash_clusters(g, 20).createOrReplaceTempView("wc_hash2")
    return spark.sql("WITH x AS (SELECT cluster_id, count(*) AS vol FROM wc_arcs2 JOIN wc_hash2 ON id = src GROUP BY 1) SELECT cluster_id, round(conductance(vol, vol, (SELECT count(*) FROM wc_arcs2)), 6) AS ratio FROM x")


@query("SELECT CAST(1 AS INTEGER) AS agrees")
def weighted_conductance(spark: SparkSession, d: str) -> DataFrame:
    """The grouped aggregate against the built-in formula."""
    from walkcluster.operators.measures import cluster_conductance
    from walkcluster.session import ship

    ship(spark)
    rows = cluster_conductance(link(spark, d), link_cover(spark, d))
    both = rows.agg(udfs.weighted_phi("phi", "vol").alias("a")).crossJoin(rows.agg((F.sum(F.col("phi") * F.col("vol")) / F.sum("vol")).alias("b")))
    return both.select((F.abs(F.col("a") - F.col("b")) < 1e-9).cast("int").alias("agrees"))


# Streams


def _stream(spark: SparkSession, d: str) -> DataFrame:
    events = graphs.read(spark, d, "events")
    path = once(spark, (d, "event-files"), lambda: events.withColumn("ts", F.col("ts").cast("timestamp")).repartitionByRange(4, "ts").sortWithinPartitions("ts"))
    return st.event_stream(spark, path.inputFiles()[0].rsplit("/", 1)[0])


@query("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_event_counts(spark: SparkSession, d: str) -> DataFrame:
    return st.drained(st.event_counts(_stream(spark, d)), "update", ["event_type"])


@query("SELECT DISTINCT user_id, event_type FROM events")
def stream_dedup_edges(spark: SparkSession, d: str) -> DataFrame:
    return st.drained(st.distinct_edges(_stream(spark, d)))


@query("SELECT user_id, count(*) AS deg FROM events GROUP BY 1")
def stream_degrees(spark: SparkSession, d: str) -> DataFrame:
    return st.drained(st.running_degrees(_stream(spark, d).select("user_id", "event_type")), "update", ["user_id"])


@query("SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def tumbling_events(spark: SparkSession, d: str) -> DataFrame:
    return st.drained(st.windowed(_stream(spark, d), "1 day", late="30 days"), "update", ["start", "event_type"]).withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("SELECT time_bucket(INTERVAL 12 HOUR, ts) - k * INTERVAL 12 HOUR AS start, event_type, count(*) AS n FROM events, (VALUES (0), (1)) t(k) GROUP BY ALL")
def sliding_events(spark: SparkSession, d: str) -> DataFrame:
    return st.drained(st.windowed(_stream(spark, d), "1 day", "12 hours", late="30 days"), "update", ["start", "event_type"]).withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("""WITH g AS (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER w >= INTERVAL 6 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
          s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k""")
def session_events(spark: SparkSession, d: str) -> DataFrame:
    rows = graphs.read(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return rows.groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON c_custkey = user_id GROUP BY 1")
def stream_static_join(spark: SparkSession, d: str) -> DataFrame:
    c = graphs.read(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return st.drained(_stream(spark, d).join(c, "user_id").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "update", ["c_mktsegment"])

