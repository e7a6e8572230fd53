"""The relational operators and functions that the methods stand on, each with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from walkcluster.operators.joins import asof_join, interval_join, salted_join
from walkcluster.sources.graphs import read

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


@query("SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_quantity > 45")
def scan_lineitem(spark: SparkSession, d: str) -> DataFrame:
    return spark.read.schema("l_orderkey long, l_partkey long, l_quantity double").parquet(f"{d}/lineitem.parquet").where("l_quantity > 45")


@query("SELECT o_orderkey, o_totalprice * 1.1 AS gross, CAST(o_custkey AS VARCHAR) AS cust, 'k' || o_orderstatus AS tag FROM orders")
def project_orders(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "orders").select("o_orderkey", (F.col("o_totalprice") * 1.1).alias("gross"), F.col("o_custkey").cast("string").alias("cust"), F.concat(F.lit("k"), "o_orderstatus").alias("tag"))


@query("SELECT p_partkey, p_name FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#1', 'Brand#3') AND p_name LIKE '%ed%' AND regexp_matches(p_name, '^[a-z]+ [a-z]+$') AND p_type IS NOT DISTINCT FROM p_type")
def filter_parts(spark: SparkSession, d: str) -> DataFrame:
    p = read(spark, d, "part")
    keep = F.col("p_size").between(5, 20) & F.col("p_brand").isin("Brand#1", "Brand#3") & F.col("p_name").like("%ed%") & F.col("p_name").rlike("^[a-z]+ [a-z]+$") & F.col("p_type").eqNullSafe(F.col("p_type"))
    return p.where(keep).select("p_partkey", "p_name")


_JOIN = "SELECT o_orderkey, o_custkey, count(*) AS n, sum(l_quantity) AS qty FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL"


@query(_JOIN)
def join_order_lines(spark: SparkSession, d: str) -> DataFrame:
    o, li = read(spark, d, "orders"), read(spark, d, "lineitem")
    return o.join(li.hint("shuffle_hash"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey", "o_custkey").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("qty"))


@query(_JOIN)
def salted_order_lines(spark: SparkSession, d: str) -> DataFrame:
    o, li = read(spark, d, "orders").withColumnRenamed("o_orderkey", "k"), read(spark, d, "lineitem").withColumnRenamed("l_orderkey", "k")
    return salted_join(li, o, "k", 8).groupBy(F.col("k").alias("o_orderkey"), "o_custkey").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("qty"))


@query("SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")
def broadcast_regions(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "nation").join(F.broadcast(read(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name")


@query("SELECT coalesce(c_custkey, -1) AS cust, coalesce(s_suppkey, -1) AS supp FROM (SELECT * FROM customer WHERE c_custkey <= 150) FULL JOIN supplier ON c_custkey = s_suppkey + 50")
def outer_customers_suppliers(spark: SparkSession, d: str) -> DataFrame:
    c, s = read(spark, d, "customer").where("c_custkey <= 150"), read(spark, d, "supplier")
    return c.join(s, F.col("c_custkey") == F.col("s_suppkey") + 50, "full").select(F.coalesce("c_custkey", F.lit(-1)).alias("cust"), F.coalesce("s_suppkey", F.lit(-1)).alias("supp"))


@query("SELECT coalesce(c_custkey, -1) AS cust, coalesce(s_suppkey, -1) AS supp FROM customer FULL JOIN supplier ON c_custkey = s_suppkey + 50")
def outer_all_customers_suppliers(spark: SparkSession, d: str) -> DataFrame:
    """outer_customers_suppliers over all customers."""
    c, s = read(spark, d, "customer"), read(spark, d, "supplier")
    return c.join(s, F.col("c_custkey") == F.col("s_suppkey") + 50, "full").select(F.coalesce("c_custkey", F.lit(-1)).alias("cust"), F.coalesce("s_suppkey", F.lit(-1)).alias("supp"))


@query("SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity > 49)")
def semi_ordered_parts(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "part").join(read(spark, d, "lineitem").where("l_quantity > 49"), F.col("p_partkey") == F.col("l_partkey"), "left_semi").select("p_partkey")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def anti_idle_customers(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "customer").join(read(spark, d, "orders").where("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_acctbal < b.s_acctbal")
def theta_supplier_pairs(spark: SparkSession, d: str) -> DataFrame:
    s = read(spark, d, "supplier")
    a, b = s.alias("a"), s.alias("b")
    return a.join(b, (F.col("a.s_nationkey") == F.col("b.s_nationkey")) & (F.col("a.s_acctbal") < F.col("b.s_acctbal"))).select(F.col("a.s_suppkey").alias("a"), F.col("b.s_suppkey").alias("b"))


@query("""SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p
          ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts >= v.ts AND p.ts < v.ts + INTERVAL 1 HOUR""")
def interval_event_join(spark: SparkSession, d: str) -> DataFrame:
    e = read(spark, d, "events").select("event_id", "user_id", "event_type", "ts")
    v = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("ts").alias("from_ts"))
    p = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), F.col("ts").alias("at_ts"))
    return interval_join(v, p, "user_id", "from_ts", "at_ts", 3600).select("view_id", "purchase_id")


@query("""SELECT p.event_id AS purchase_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p
          ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'view' GROUP BY user_id, ts) v ON p.user_id = v.user_id AND p.ts >= v.ts""")
def asof_purchase_view(spark: SparkSession, d: str) -> DataFrame:
    e = read(spark, d, "events").select("event_id", "user_id", "event_type", "ts")
    v = e.where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("event_id").alias("view_id"))
    p = e.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("purchase_id"))
    return asof_join(p, v, "user_id", "ts", ["view_id"]).select("purchase_id", "view_id")


@query("SELECT n_name, c_custkey, c_acctbal FROM (SELECT n_name, c_custkey, c_acctbal, row_number() OVER (PARTITION BY n_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM nation JOIN customer ON c_nationkey = n_nationkey) WHERE r <= 2")
def lateral_topn(spark: SparkSession, d: str) -> DataFrame:
    n, c = read(spark, d, "nation"), read(spark, d, "customer")
    top = c.groupBy("c_nationkey").agg(F.slice(F.sort_array(F.collect_list(F.struct((-F.col("c_acctbal")).alias("o"), "c_custkey", "c_acctbal"))), 1, 2).alias("t"))
    return n.join(top, F.col("c_nationkey") == F.col("n_nationkey")).select("n_name", F.explode("t").alias("x")).select("n_name", "x.c_custkey", "x.c_acctbal")


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS qty, round(avg(l_discount), 6) AS disc, min(l_tax) AS lo, max(l_tax) AS hi, count(*) FILTER (WHERE l_quantity > 25) AS big FROM lineitem GROUP BY ALL")
def agg_lines(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("qty"), F.round(F.avg("l_discount"), 6).alias("disc"), F.min("l_tax").alias("lo"), F.max("l_tax").alias("hi"), F.count_if(F.col("l_quantity") > 25).alias("big"))


@query("SELECT l_partkey, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def distinct_suppliers(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "lineitem").groupBy("l_partkey").agg(F.count_distinct("l_suppkey").alias("suppliers"))


@query("SELECT CAST(1 AS INTEGER) AS within FROM (SELECT 1)")
def approx_suppliers(spark: SparkSession, d: str) -> DataFrame:
    both = read(spark, d, "lineitem").agg(F.approx_count_distinct("l_suppkey", 0.02).alias("a"), F.count_distinct("l_suppkey").alias("b"))
    return both.select((F.abs(F.col("a") - F.col("b")) <= F.col("b") * 0.06).cast("int").alias("within"))


@query("SELECT o_orderstatus, o_orderpriority, grouping_id(o_orderstatus, o_orderpriority) AS g, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
def rollup_orders(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.grouping_id().alias("g"), F.count(F.lit(1)).alias("n"))


@query("SELECT event_type, user_id % 3 AS shard, count(*) AS n FROM events GROUP BY CUBE (event_type, shard)")
def cube_events(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "events").withColumn("shard", F.col("user_id") % 3).cube("event_type", "shard").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT l_returnflag, l_linestatus, sum(l_quantity) AS qty FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def grouping_sets_lines(spark: SparkSession, d: str) -> DataFrame:
    read(spark, d, "lineitem").createOrReplaceTempView("wc_lines")
    return spark.sql("SELECT l_returnflag, l_linestatus, sum(l_quantity) AS qty FROM wc_lines GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")


@query("SELECT user_id, count(*) FILTER (event_type = 'view') AS view, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY 1")
def pivot_events(spark: SparkSession, d: str) -> DataFrame:
    p = read(spark, d, "events").groupBy("user_id").pivot("event_type", ["view", "purchase"]).agg(F.count(F.lit(1)))
    return p.select("user_id", F.coalesce("view", F.lit(0)).alias("view"), F.coalesce("purchase", F.lit(0)).alias("purchase"))


@query("SELECT p_partkey, 'size' AS k, CAST(p_size AS DOUBLE) AS v FROM part UNION ALL SELECT p_partkey, 'price', p_retailprice FROM part")
def unpivot_parts(spark: SparkSession, d: str) -> DataFrame:
    p = read(spark, d, "part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price"))
    return p.unpivot(["p_partkey"], ["size", "price"], "k", "v")


@query("SELECT o_orderkey, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(rank() OVER v AS INTEGER) AS rk, CAST(dense_rank() OVER v AS INTEGER) AS dr, CAST(ntile(4) OVER w AS INTEGER) AS nt, round(percent_rank() OVER v, 6) AS pr, round(cume_dist() OVER v, 6) AS cd FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def rank_windows(spark: SparkSession, d: str) -> DataFrame:
    w, v = Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return read(spark, d, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(v), 6).alias("pr"), F.round(F.cume_dist().over(v), 6).alias("cd"))


@query("SELECT o_orderkey, lag(o_totalprice) OVER w AS before, lead(o_totalprice) OVER w AS after, first_value(o_orderkey) OVER w AS first, nth_value(o_orderkey, 2) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def offset_windows(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return read(spark, d, "orders").select("o_orderkey", F.lag("o_totalprice").over(w).alias("before"), F.lead("o_totalprice").over(w).alias("after"), F.first("o_orderkey").over(w).alias("first"), F.nth_value("o_orderkey", 2).over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS last3, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS hour FROM events")
def sliding_event_sum(spark: SparkSession, d: str) -> DataFrame:
    e = read(spark, d, "events").withColumn("sec", F.round(F.unix_micros(F.col("ts").cast("timestamp")) / 1e6).cast("long"))
    rows = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    span = Window.partitionBy("user_id").orderBy("sec").rangeBetween(-3600, 0)
    return e.select("event_id", F.count(F.lit(1)).over(rows).alias("last3"), F.count(F.lit(1)).over(span).alias("hour"))


@query("""WITH g AS (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER w > INTERVAL 6 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
          s AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM g)
          SELECT user_id, CAST(session AS BIGINT) AS session, count(*) AS n FROM s GROUP BY ALL""")
def gap_sessions(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = read(spark, d, "events").withColumn("before", F.lag("ts").over(w))
    new = F.when(F.col("before").isNull() | (F.col("ts") > F.col("before") + F.expr("INTERVAL 6 HOURS")), 1).otherwise(0)
    return e.withColumn("new", new).withColumn("session", F.sum("new").over(w)).groupBy("user_id", "session").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 10")
def top_orders(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(10).limit(20)


@query("SELECT c_nationkey, c_custkey FROM customer QUALIFY row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) <= 3")
def topk_per_nation(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return read(spark, d, "customer").withColumn("r", F.row_number().over(w)).where("r <= 3").select("c_nationkey", "c_custkey")


@query("""SELECT k, count(*) AS n FROM (
          (SELECT l_partkey AS k FROM lineitem WHERE l_quantity > 40 UNION SELECT p_partkey FROM part WHERE p_size < 10)
          UNION ALL (SELECT l_partkey FROM lineitem INTERSECT SELECT p_partkey FROM part WHERE p_size > 40)
          UNION ALL (SELECT p_partkey FROM part EXCEPT SELECT l_partkey FROM lineitem WHERE l_quantity > 10)
          UNION ALL (SELECT l_partkey FROM lineitem WHERE l_quantity > 48 EXCEPT ALL SELECT p_partkey FROM part)) GROUP BY 1""")
def set_ops_keys(spark: SparkSession, d: str) -> DataFrame:
    li, p = read(spark, d, "lineitem"), read(spark, d, "part")
    lk = lambda cond: li.where(cond).select(F.col("l_partkey").alias("k"))
    pk = lambda cond: p.where(cond).select(F.col("p_partkey").alias("k"))
    a = lk("l_quantity > 40").union(pk("p_size < 10")).distinct()
    b = lk("true").intersect(pk("p_size > 40"))
    c = pk("true").subtract(lk("l_quantity > 10"))
    e = lk("l_quantity > 48").exceptAll(pk("true"))
    return a.unionByName(b).unionByName(c).unionByName(e).groupBy("k").agg(F.count(F.lit(1)).alias("n"))


@query("""SELECT p_partkey, lower(p_brand) AS low, trim('  ' || p_name || ' ') AS trimmed, split_part(p_name, ' ', 1) AS first_word, regexp_extract(p_brand, '([0-9]+)', 1) AS num,
          regexp_replace(p_name, '[aeiou]', '_', 'g') AS masked, substring(p_name, 2, 3) AS mid, concat_ws('-', p_brand, p_type) AS joined, length(p_name) AS len, instr(p_name, ' ') AS space_at, translate(p_name, 'abc', 'xyz') AS tr FROM part""")
def string_functions(spark: SparkSession, d: str) -> DataFrame:
    n = F.col("p_name")
    return read(spark, d, "part").select("p_partkey", F.lower("p_brand").alias("low"), F.trim(F.concat(F.lit("  "), n, F.lit(" "))).alias("trimmed"), F.split(n, " ")[0].alias("first_word"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("num"), F.regexp_replace(n, "[aeiou]", "_").alias("masked"), F.substring(n, 2, 3).alias("mid"), F.concat_ws("-", "p_brand", "p_type").alias("joined"), F.length(n).cast("long").alias("len"), F.instr(n, " ").cast("long").alias("space_at"), F.translate(n, "abc", "xyz").alias("tr"))


@query("""SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS first_day, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days,
          strftime(CAST(o_orderdate AS DATE) + 30, '%Y-%m-%d') AS due, epoch_us(o_orderdate) AS us, o_orderdate + INTERVAL 90 MINUTE AS later FROM orders""")
def date_functions(spark: SparkSession, d: str) -> DataFrame:
    o = F.col("o_orderdate")
    return read(spark, d, "orders").select("o_orderkey", F.year(o).cast("long").alias("y"), F.month(o).cast("long").alias("m"), F.to_date(F.date_trunc("month", o)).cast("string").alias("first_day"), F.datediff(F.to_date(o), F.to_date(F.lit("1992-01-01"))).cast("long").alias("days"), F.date_add(F.to_date(o), 30).cast("string").alias("due"), F.unix_micros(o.cast("timestamp")).alias("us"), (o + F.expr("INTERVAL 90 MINUTES")).alias("later"))


@query("""SELECT p_partkey, round(pow(p_size, 1.5), 6) AS pw, floor(p_retailprice / 7)::BIGINT AS fl, round(sqrt(p_retailprice), 6) AS rt, least(p_size, 20) AS lo, greatest(p_size, 20) AS hi, p_partkey % 7 AS md, p_partkey // 3 AS dv,
          round(ln(p_retailprice), 6) AS lg, CASE WHEN p_size = 10 THEN NULL ELSE round(p_retailprice / (p_size - 10), 6) END AS td FROM part""")
def math_functions(spark: SparkSession, d: str) -> DataFrame:
    s, r, k = F.col("p_size"), F.col("p_retailprice"), F.col("p_partkey")
    return read(spark, d, "part").select("p_partkey", F.round(F.pow(s, F.lit(1.5)), 6).alias("pw"), F.floor(r / 7).alias("fl"), F.round(F.sqrt(r), 6).alias("rt"), F.least(s, F.lit(20)).alias("lo"), F.greatest(s, F.lit(20)).alias("hi"), F.pmod(k, F.lit(7)).alias("md"), F.expr("p_partkey div 3").alias("dv"), F.round(F.log(r), 6).alias("lg"), F.round(F.try_divide(r, s - 10), 6).alias("td"))


@query("""WITH a AS (SELECT l_orderkey AS k, list_sort(list(DISTINCT l_partkey)) AS xs FROM lineitem GROUP BY 1)
          SELECT k, array_to_string(xs, ',') AS all_parts, len(list_filter(xs, lambda x: x % 2 = 0)) AS evens, list_sum(xs)::BIGINT AS total, array_to_string(xs[1:2], ',') AS head,
          list_has_any(xs, [1, 2, 3]) AS early, len(list_distinct(list_concat(xs, [1, 2]))) AS wide FROM a""")
def array_functions(spark: SparkSession, d: str) -> DataFrame:
    a = read(spark, d, "lineitem").groupBy(F.col("l_orderkey").alias("k")).agg(F.array_sort(F.collect_set("l_partkey")).alias("xs"))
    text = lambda x: F.array_join(F.transform(x, lambda v: v.cast("string")), ",")
    lits = lambda *v: F.array(*[F.lit(x).cast("long") for x in v])
    return a.select("k", text("xs").alias("all_parts"), F.size(F.filter("xs", lambda x: x % 2 == 0)).cast("long").alias("evens"), F.aggregate("xs", F.lit(0).cast("long"), lambda acc, x: acc + x).alias("total"), text(F.slice("xs", 1, 2)).alias("head"), F.arrays_overlap("xs", lits(1, 2, 3)).alias("early"), F.size(F.array_union("xs", lits(1, 2))).cast("long").alias("wide"))


@query("SELECT user_id, count(DISTINCT event_type) AS kinds, count(*) FILTER (event_type = 'view') AS views FROM events GROUP BY 1")
def map_functions(spark: SparkSession, d: str) -> DataFrame:
    per = read(spark, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    m = per.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.size(F.map_keys(F.map_filter("m", lambda k, v: v > 0))).cast("long").alias("kinds"), F.coalesce(F.element_at("m", F.lit("view")), F.lit(0)).alias("views"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(json_extract_string(props, '$.k') AS BIGINT) * 2 AS twice FROM events")
def json_functions(spark: SparkSession, d: str) -> DataFrame:
    e = read(spark, d, "events")
    return e.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), (F.from_json("props", "k long")["k"] * 2).alias("twice"))


@query("SELECT c_custkey, md5(c_name) AS h, sha256(c_name) AS s FROM customer")
def md5_keys(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "customer").select("c_custkey", F.md5("c_name").alias("h"), F.sha2("c_name", 256).alias("s"))


@query("""WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings WHERE vec_id < 60)
          SELECT a.vec_id AS a, b.vec_id AS b, round(list_cosine_similarity(a.e, b.e), 6) AS cos FROM v a JOIN v b ON a.vec_id < b.vec_id""")
def vector_cosine(spark: SparkSession, d: str) -> DataFrame:
    v = read(spark, d, "embeddings").where("vec_id < 60").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p * q), F.lit(0.0), lambda s, t: s + t)
    a, b = v.select(F.col("vec_id").alias("a"), F.col("e").alias("x")), v.select(F.col("vec_id").alias("b"), F.col("e").alias("y"))
    return a.join(b, F.col("a") < F.col("b")).select("a", "b", F.round(dot("x", "y") / F.sqrt(dot("x", "x") * dot("y", "y")), 6).alias("cos"))


@query("""WITH v AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
          x AS (SELECT label, i, avg(e[i]) AS m FROM (SELECT label, e, unnest(range(1, len(e) + 1)) AS i FROM v) GROUP BY ALL),
          c AS (SELECT label, list(m ORDER BY i) AS c FROM x GROUP BY 1)
          SELECT v.vec_id, c.label, round(list_cosine_similarity(v.e, c.c), 6) AS cos FROM v CROSS JOIN c""")
def vector_centroid_cosine(spark: SparkSession, d: str) -> DataFrame:
    """Every vector against the mean vector of every label: whole table, rows linear in the vectors."""
    v = read(spark, d, "embeddings").select("vec_id", "label", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    means = v.select("label", F.posexplode("e").alias("i", "x")).groupBy("label", "i").agg(F.avg("x").alias("m"))
    c = means.groupBy("label").agg(F.transform(F.sort_array(F.collect_list(F.struct("i", "m"))), lambda t: t["m"]).alias("c"))
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p * q), F.lit(0.0), lambda s, t: s + t)
    return v.select("vec_id", "e").crossJoin(F.broadcast(c)).select("vec_id", "label", F.round(dot("e", "c") / F.sqrt(dot("e", "e") * dot("c", "c")), 6).alias("cos"))


@query("SELECT n_name, quantile_cont(c_acctbal, 0.5) AS median, quantile_cont(c_acctbal, 0.9) AS p90 FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def balance_percentiles(spark: SparkSession, d: str) -> DataFrame:
    c = read(spark, d, "customer").join(F.broadcast(read(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    return c.groupBy("n_name").agg(F.percentile("c_acctbal", 0.5).alias("median"), F.percentile("c_acctbal", 0.9).alias("p90"))
