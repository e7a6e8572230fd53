"""Operators over tables against the local clusterers and plain Python."""

import glob
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from walkcluster.kernels import local
from walkcluster.model import Graph, graph_of, undirected
from walkcluster.operators import baselines, compact, cost, cover, joins, measures, search, summary, sweep, walk
from walkcluster.plans import workloads
from walkcluster.policy import WalkPolicy
from walkcluster.session import shared_dir
from walkcluster.sources import files, graphs


def frame(spark, rows, ddl):
    return spark.createDataFrame(rows, ddl)


def blocks(spark, seed=1, k=3, size=8):
    rng = np.random.default_rng(seed)
    n = k * size
    e = [(a, b) for a in range(n) for b in range(a + 1, n) if rng.random() < (0.6 if a // size == b // size else 0.02)]
    return graph_of(frame(spark, e, "src long, dst long"), frame(spark, [(i, "x", str(i)) for i in range(n)], "id long, kind string, label string")), e


def clusters(df):
    out = {}
    for r in df.collect():
        out.setdefault(r.cluster_id, set()).add(r.id)
    return {frozenset(v) for v in out.values()}


def test_loops_and_parallel_links_go(spark):
    e = undirected(frame(spark, [(1, 1), (2, 1), (1, 2), (3, 2)], "src long, dst long")).orderBy("src", "dst").collect()
    assert [(r.src, r.dst, r.weight) for r in e] == [(1, 2, 2.0), (2, 3, 1.0)]


def test_steps_match_the_kernel(spark):
    g, e = blocks(spark)
    arcs = g.arcs().select("src", "dst")
    for spread in ((1, 2), (1, 1)):
        one = local.LocalGraph(np.arange(24), np.array(e)[:, 0], np.array(e)[:, 1])
        mass, act = np.zeros(24, np.int64), np.array([0])
        mass[0] = local.TOTAL
        for _ in range(3):
            act = local.spread_all(one, mass, act, spread)
        got = walk.walk_distribution(arcs, frame(spark, [(0, 0)], "walk_id long, id long"), 3, spread)
        assert {r.id: r.mass for r in got.collect()} == {int(x): int(mass[x]) for x in act}


def hubs(spark, leaves=60, centres=3):
    """Leaves linked to some of the hubs, a chain of leaves, and an isolated node."""
    e = [(h, 100 + k) for h in range(centres) for k in range(leaves) if (k + h) % 4] + [(100 + k, 101 + k) for k in range(0, leaves - 1, 7)]
    ids = {x for ab in e for x in ab} | {99}
    return graph_of(frame(spark, e, "src long, dst long"), frame(spark, [(i, "x", "") for i in ids], "id long, kind string, label string")), sorted(ids)


def test_pruned_steps_are_steps(spark):
    g, ids = hubs(spark)
    arcs = g.arcs().select("src", "dst")
    deg = measures.arc_degrees(arcs)
    owned, total = walk.owned_arcs(arcs, deg), arcs.agg(F.count(F.lit(1)).alias("total"))
    assert sorted(map(tuple, owned.select("src", "dst").collect())) == sorted(map(tuple, arcs.collect()))
    rows = lambda df: sorted(map(tuple, df.collect()))
    for epsilon in (1, 1 << 52, 1 << 55, 1 << 57):
        state = walk.initial_state(frame(spark, [(i, i) for i in ids], "walk_id long, id long"))
        for _ in range(3):
            want = rows(walk.step(state, arcs, deg, (1, 2), epsilon))
            assert rows(walk.pruned_step(state, arcs, deg, owned, (1, 2), epsilon)) == want
            state = frame(spark, want, "walk_id long, id long, mass long")
        assert rows(sweep.sweep_profile(state, arcs, deg, 1 << 30, total, owned)) == rows(sweep.sweep_profile(state, arcs, deg, 1 << 30, total))


def test_threshold_study_does_not_spread_hubs(spark):
    """Walks from 1644 nodes meet a hub of 1500; rows for all pairs would be shuffled."""
    g, ids = hubs(spark, 2000, 1)
    starts = frame(spark, [(i, i) for i in ids if i >= 100], "walk_id long, id long")
    _, spent = cost.measured_cost(spark, lambda: workloads.threshold_study(g, starts, [0.5], 2).collect())
    assert spent["shuffled_mb"] < 6


def test_first_flow_step_is_a_flow_step(spark):
    rng = np.random.default_rng(3)
    alone = 0
    for prune, longest, n in ((0.05, 2, 40), (0.001, 4, 60), (0.01, 6, 60)):
        e = [(int(a), b) for b in range(10, n) for a in rng.integers(0, 10, 2)] + [(0, a) for a in range(1, 10)] + [(a, b) for a in range(10, n) for b in range(a + 1, n) if rng.random() < 0.02]
        m = baselines.flow_matrix(graph_of(frame(spark, e, "src long, dst long")))
        of = lambda df: {(r.col, r.row): r.val for r in df.collect()}
        want, got = of(baselines.flow_step(m, 2.0, prune)), of(baselines.first_flow_step(m, 2.0, prune, longest))
        assert want.keys() == got.keys() and all(abs(want[k] - got[k]) < 1e-12 for k in want)
        flat = of(m)
        length = {c: sum(x[0] == c for x in flat) for c, _ in flat}
        over = lambda c, r: any((c, k) in flat and (k, r) in flat for k in length if length[k] <= longest)
        alone += sum(not over(c, r) for c, r in want)
    assert alone > 100  # rows that flow over hubs alone brings


def test_first_flow_step_does_not_square_hubs(spark):
    """A hub of 1500 would bring 2.25 million rows."""
    g, _ = hubs(spark, 2000, 1)
    m = baselines.flow_matrix(g)
    _, spent = cost.measured_cost(spark, lambda: baselines.markov_flow_clusters(g, 2.0, 1e-2, 1))
    assert spent["shuffled_mb"] < 6
    want, got = ({(r.col, r.row): r.val for r in x.collect()} for x in (baselines.flow_step(m, 2.0, 1e-2), baselines.first_flow_step(m, 2.0, 1e-2)))
    assert want.keys() == got.keys() and all(abs(want[k] - got[k]) < 1e-12 for k in want)


def test_prefix_mode_gives_the_sequential_clusters(spark):
    g, _ = blocks(spark, 3, 2, 6)
    p = WalkPolicy.final(6, f=None, steps=(2,), max_steps=2, compaction="none")
    seq = clusters(cover.cover_components(g, p))
    if len({r.component for r in measures.components(g).collect()}) == 1:
        assert clusters(cover.cover_rounds(g, p, 3, "prefix")) == seq


def test_planted_blocks_come_back(spark):
    g, _ = blocks(spark, 5)
    got = clusters(cover.cover_graph(g, WalkPolicy.final(10)))
    assert {frozenset(range(8 * k, 8 * k + 8)) for k in range(3)} == got


def test_empty_graph(spark):
    g = Graph(frame(spark, [(7, "a", "a")], "id long, kind string, label string"), frame(spark, [], "src long, dst long, weight double, kind string"))
    assert clusters(cover.cover_graph(g, WalkPolicy.final(4))) == {frozenset({7})}
    assert measures.components(g).collect()[0].component == 7
    assert summary.compression(g, cover.cover_graph(g, WalkPolicy.final(4))).first().edge_compression is None


def test_compaction_bundles_only_closed_clusters(spark):
    e = [(0, 1), (2, 3), (4, 5), (6, 7), (7, 8)]
    g = graph_of(frame(spark, e, "src long, dst long"))
    c = frame(spark, [(0, 0), (1, 0), (2, 2), (3, 2), (4, 4), (5, 4), (6, 6), (7, 7), (8, 7)], "id long, cluster_id long")
    got = clusters(compact.compact_tiny(g, c, 4))
    assert frozenset({6}) in got and frozenset({7, 8}) in got and sorted(map(len, got)) == [1, 2, 2, 4]


def test_cocited_targets_share_a_cluster(spark):
    links = frame(spark, [(i, t, 1.0) for i in range(5) for t in (100, 101)] + [(9, 102, 1.0)], "src long, dst long, weight double")
    assert clusters(compact.cocitation_clusters(links, 2, 2, 10)) == {frozenset({100, 101})}


def test_refinement_never_raises_the_cut(spark):
    g, _ = blocks(spark, 7)
    edges, sizes = g.edges.select("src", "dst", "weight"), g.nodes.select("id", F.lit(1).cast("long").alias("size"))
    parts = g.nodes.select("id", (F.col("id") % 3).alias("part"))

    def cut(p):
        a, b = p.select(F.col("id").alias("src"), F.col("part").alias("x")), p.select(F.col("id").alias("dst"), F.col("part").alias("y"))
        return edges.join(a, "src").join(b, "dst").where("x <> y").count()

    assert cut(baselines.refine(edges, sizes, parts, 11, 3)) <= cut(parts)


def test_summary_search_finds_the_same_answers(spark):
    g, _ = blocks(spark, 11)
    index = frame(spark, [("a", 0), ("b", 9), ("b", 17)], "word string, id long")
    q = [search.parse_query(1, "a b")]
    full = [tuple(r) for r in search.connect_full(g, index, q, 5, 4).orderBy("rank").collect()]
    for c in (baselines.hash_clusters(g, 5), g.nodes.select("id", F.floor(F.col("id") / 8).cast("long").alias("cluster_id"))):
        got, touches = search.connect_summary(g, c, index, q, 5, 4)
        assert [tuple(r) for r in got.orderBy("rank").collect()] == full and touches.count() >= 1


def test_lru_cache(spark):
    t = frame(spark, [(1, k, c) for k, c in enumerate([1, 2, 1, 3, 2, 1])], "query_id int, touch_no long, cluster_id long")
    assert search.replay_cache(t, 2).first().misses == 5 and search.replay_cache(t, 9).first().misses == 3


def test_joins(spark):
    big = frame(spark, [(1, i) for i in range(20)] + [(2, 99)], "k int, v int")
    small = frame(spark, [(1, "a"), (2, "b")], "k int, w string")
    assert joins.salted_join(big, small, "k", 4).count() == 21
    left = frame(spark, [(1, 5), (1, 1)], "k int, t long").select("k", F.timestamp_seconds("t").alias("t"))
    right = frame(spark, [(1, 3, 7)], "k int, t long, x int").select("k", F.timestamp_seconds("t").alias("t"), "x")
    assert sorted((r.x for r in joins.asof_join(left, right, "k", "t", ["x"]).collect()), key=str) == [7, None]


def test_jdbc_options():
    o = files.jdbc_options("jdbc:x", "t", "id", 0, 99, 4)
    assert o["numPartitions"] == "4" and o["upperBound"] == "99"
    with pytest.raises(ValueError):
        files.jdbc_options("jdbc:x", "t", "id", 9, 1, 4)


def test_corrupt_lines_are_kept(spark, tmp_path):
    (tmp_path / "e.csv").write_text("1,2,0.5\nx,y,z\n")
    rows = files.read_edges(spark, str(tmp_path / "e.csv"), "csv", "PERMISSIVE").collect()
    assert len(rows) == 2 and sum(r._corrupt_record is not None for r in rows) == 1


def test_filters_and_columns_reach_the_scan(spark, small):
    plan = graphs.read(spark, small, "lineitem").where("l_quantity > 45").select("l_orderkey")._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,45.0)]" in plan and "ReadSchema: struct<l_orderkey:bigint,l_quantity:double>" in plan


def test_sampled_walks_follow_the_distribution(spark):
    g = graphs.toy_graph(spark)
    arcs = g.arcs().select("src", "dst")
    w = walk.sample_walks(arcs, frame(spark, [(0,)], "id long"), 2, 4000, seed=5)
    got = {r.id: r.share for r in walk.visit_frequency(w, 2).collect()}
    want = {r.id: r.mass / walk.TOTAL for r in walk.walk_distribution(arcs, frame(spark, [(0, 0)], "walk_id long, id long"), 2, (1, 1)).collect()}
    assert max(abs(got.get(k, 0) - v) for k, v in want.items()) < 0.03


def test_shingles_of_many_documents_count(spark, tmp_path):
    """30 copies share all; 25 more share one line with them, which over 20 documents hold."""
    line = "this line is in all of them"
    texts = [f"{line} and the copies go on"] * 30 + [f"{line} w{k} x{k} y{k} z{k} v{k}" for k in range(25)] + ["not a shingle of any other text", "too short", None]
    frame(spark, list(enumerate(texts)), "doc_id long, text string").withColumn("source", F.lit("s")).write.parquet(f"{tmp_path}/documents.parquet")

    def shingles(text):
        w = (text or "").lower().strip(" ").split()
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)}

    sets = [shingles(t) for t in texts]
    want = {(a, b): len(sets[a] & sets[b]) for a in range(len(texts)) for b in range(a + 1, len(texts)) if sets[a] & sets[b]}
    for block in (4, 512):
        got = graphs.shingle_pairs(spark, str(tmp_path), block=block).collect()
        assert len(got) == len(want) == 55 * 54 // 2 and {(r.a, r.b): r.n for r in got} == want
    assert graphs.text_graph(spark, str(tmp_path)).edges.count() == len(want)


def several_parts(spark):
    """Three unlike components and an isolated node."""
    rng = random.Random(12)
    e = set()
    for base, n, m in ((0, 30, 70), (100, 18, 30), (200, 8, 9)):
        e |= {(base + i, base + i + 1) for i in range(n - 1)}
        while len([x for x in e if base <= x[0] < base + 100]) < m:
            a, b = sorted(rng.sample(range(n), 2))
            e.add((base + a, base + b))
    g = graph_of(frame(spark, sorted(e), "src long, dst long"))
    lone = frame(spark, [(900, "x", "x")], "id long, kind string, label string")
    return Graph(g.nodes.unionByName(lone), g.edges), sorted(e)


@pytest.mark.parametrize("scope", ["component", "graph"])
def test_prefix_mode_is_the_sequential_order_on_several_components(spark, scope):
    g, _ = several_parts(spark)
    p = WalkPolicy.final(8, f=None, steps=(2, 4), max_steps=4, compaction="none", volume_scope=scope)
    assert clusters(cover.cover_graph(g, p, "prefix", 4)) == clusters(cover.cover_graph(g, p))


@pytest.mark.parametrize("change", [{"on_cap": "end_batch", "f": 1}, {"on_cap": "freeze", "f": 1}, {"on_cap": "finish", "f": 1}, {"min_cluster_size": 6}, {"must_contain_start": True}, {"must_contain_start": True, "abandoned": "none", "min_cluster_size": 3}])
@pytest.mark.parametrize("start", [0, 11])
def test_table_walk_equals_the_kernel(spark, change, start):
    p = WalkPolicy.final(change.get("cap", 4 if "on_cap" in change else 9), **({"f": None} | change), steps=(1, 3, 5), max_steps=5)
    src, dst = (np.array(x) for x in zip(*graphs.TOY))
    one = local.LocalGraph(np.arange(18), src, dst)
    want = local.adaptive_walk(one, start, p)
    arcs = graphs.toy_graph(spark).arcs().select("src", "dst")
    best, members, trace, _ = cover.adaptive_walks(arcs, frame(spark, [(0, start)], "walk_id long, id long"), p)
    assert sorted(r.id for r in members.collect()) == want.members.tolist()
    assert [(r.batch, r.active, r.size) for r in trace.orderBy("batch").collect()] == [(t["batch"], t["active"], t["size"]) for t in want.trace]


def test_tiny_clusters_are_bundled_in_shards(spark):
    c = frame(spark, [(i, i) for i in range(50)], "id long, cluster_id long")
    g = Graph(c.select("id", F.lit("a").alias("kind"), F.lit("a").alias("label")), frame(spark, [], "src long, dst long, weight double, kind string"))
    assert compact.tiny_shards(c, 20) == 3 and compact.tiny_shards(c) == 1
    sizes = [len(x) for x in clusters(compact.compact_tiny(g, c, 10, shards=3))]
    assert sum(sizes) == 50 and max(sizes) <= 10 and len(sizes) <= 7


def test_search_reads_only_opened_buckets(spark):
    g, _ = several_parts(spark)
    c = g.nodes.select("id", (F.floor(F.col("id") / 10) * 10).cast("long").alias("cluster_id"))
    store = summary.cluster_store(g, c, 8)
    part = summary.store_part(spark, store, frame(spark, [(10,)], "cluster_id long"))
    plan = part._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(bucket" in plan and {r.src // 10 for r in part.collect()} == {1}


def test_near_search_keeps_no_more_on_disk_than_it_needs(spark, monkeypatch):
    """Its store and its shuffle files go, and its last step reaches nodes of the wanted kind alone."""
    g = Graph(frame(spark, [(1, "a", "red"), (2, "b", ""), (3, "a", ""), (4, "b", "red"), (5, "c", ""), (6, "a", "")], "id long, kind string, label string"), frame(spark, [(1, 2, 1.0, "x"), (2, 3, 1.0, "x"), (3, 4, 1.0, "x"), (3, 5, 1.0, "x"), (5, 6, 1.0, "x")], "src long, dst long, weight double, kind string"))
    c = g.nodes.select("id", F.floor(F.col("id") / 2).cast("long").alias("cluster_id"))
    index, queries = search.keyword_index(g.nodes), [search.Query(1, ("red",), "a"), search.Query(2, ("red",), "b")]
    active = []
    drop = search.drop_written
    monkeypatch.setattr(search, "drop_written", lambda df: ("/active-" in df._wc_path and active.append({(r.query_id, r.id) for r in df.collect()}), drop(df)))
    shuffles = lambda: len(glob.glob(f"{spark._jvm.org.apache.spark.util.Utils.getLocalDir(spark._jsc.sc().conf())}/blockmgr-*/*/shuffle_*"))
    stores = lambda: set(glob.glob(f"{shared_dir(spark).removeprefix('file://')}/tables/store-*"))
    was, before = stores(), shuffles()
    got, touches = search.near_summary(g, c, index, queries, 10, 3)
    assert stores() == was and shuffles() <= before
    assert active[-1] and {(q, x) for q, x in active[-1]} <= {(1, 1), (1, 3), (1, 6), (2, 2), (2, 4)}
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert rows(got) == rows(search.near_full(g, index, queries, 10, 3))
    assert {(r.query_id, r.cluster_id, r.touch_no) for r in touches.collect()} >= {(1, 0, 0), (1, 2, 0), (1, 1, 1)}


@pytest.mark.parametrize("prefer", ["light", "heavy"])
def test_searches_in_rounds_cover_with_connected_clusters(spark, prefer):
    g, e = several_parts(spark)
    rng = random.Random(5)
    weights = [(a, b, float(rng.randint(1, 9))) for a, b in e]
    g = Graph(g.nodes, undirected(frame(spark, weights, "src long, dst long, weight double")))
    got = clusters(baselines.weighted_bfs_rounds(g, 5, prefer))
    ids = {r.id for r in g.nodes.collect()}
    assert sorted(x for c in got for x in c) == sorted(ids) and max(map(len, got)) <= 5
    near = {x: set() for x in ids}
    for a, b in e:
        near[a].add(b)
        near[b].add(a)
    for c in got:
        seen, todo = set(), [min(c)]
        while todo:
            x = todo.pop()
            if x not in seen:
                seen.add(x)
                todo += near[x] & c
        assert seen == c


def test_a_search_in_rounds_takes_whole_components_and_light_edges(spark):
    e = [(1, 2, 1.0), (2, 3, 1.0), (10, 11, 9.0), (10, 12, 1.0), (10, 13, 2.0), (10, 14, 3.0)]
    g = graph_of(frame(spark, e, "src long, dst long, weight double"))
    got = clusters(baselines.weighted_bfs_rounds(g, 3))
    assert frozenset({1, 2, 3}) in got and len(got) >= 3
    assert clusters(baselines.weighted_bfs_rounds(g, 50)) == {frozenset({1, 2, 3}), frozenset({10, 11, 12, 13, 14})}


def test_gathered_hubs_make_short_cuts(spark):
    g = graph_of(frame(spark, [(i, i + 1) for i in range(6)], "src long, dst long"))
    before = g.nodes.select("id", F.col("id").alias("cluster_id"))
    after = g.nodes.select("id", F.when(F.col("id").isin(1, 5), F.lit(1).cast("long")).otherwise(F.col("id")).alias("cluster_id"))
    got = {(r.d_before, r.d_after): r.nodes for r in summary.summary_distance_shift(g, before, after, frame(spark, [(0,)], "id long"), 4).collect()}
    assert got == {(0, 0): 1, (1, 1): 1, (2, 2): 1, (3, 3): 1, (4, 2): 1, (None, 1): 1, (None, 2): 1}


def test_cost_of_a_run(spark):
    from walkcluster.operators import cost

    n, spent = cost.measured_cost(spark, lambda: spark.range(100_000).groupBy((F.col("id") % 10).alias("k")).count().count())
    assert n == 10 and set(spent) == set(cost.COST)
    assert spent["seconds"] > 0 and spent["task_seconds"] > 0 and spent["shuffled_mb"] > 0 and spent["tasks_unseen"] == 0
    assert cost.measured_cost(spark, lambda: 1)[1]["tasks"] == 0


def test_cost_of_queries_by_clustering(spark):
    from walkcluster.operators import cost
    from walkcluster.plans import workloads

    g = graphs.toy_graph(spark)
    index = search.keyword_index(g.nodes)
    whole = g.nodes.select("id", F.lit(0).cast("long").alias("cluster_id"))
    rows = workloads.query_cost(g, index, {"one": whole}, [search.parse_query(1, "toy (near n0 n3)")], hops=1, k=3).collect()
    assert [(r.method, r.queries, r.misses) for r in rows] == [("one", 1, 1)]
    assert set(rows[0].asDict()) == {"method", "queries", "misses", *cost.COST} and rows[0].tasks > 0


def test_multilevel_seeds_parts_the_same_way_at_any_size(spark):
    """More nodes without links than the driver's old limit of 20,000: parts stay balanced, none is dealt by a hash."""
    nodes = spark.range(20_100).select("id", F.lit("a").alias("kind"), F.lit("a").alias("label"))
    g = Graph(nodes, undirected(frame(spark, [(0, 1), (2, 3)], "src long, dst long")))
    sizes = [r["count"] for r in baselines.multilevel_kway(g, 100).groupBy("cluster_id").count().collect()]
    assert len(sizes) == 100 and sum(sizes) == 20_100 and max(sizes) <= 1.1 * 201 + 1


def test_leaves_of_a_star_match_each_other(spark):
    edges = frame(spark, [(0, k, 1.0) for k in range(1, 10)], "src long, dst long, weight double")
    sizes = frame(spark, [(k, 1) for k in range(10)], "id long, size long")
    pick = baselines._heaviest(edges, sizes, 4)
    pairs = baselines._mutual(pick)
    more = baselines.sibling_matching(pick, pairs, 4)
    met = [x for r in pairs.unionByName(more).collect() for x in (r.a, r.b)]
    assert pairs.count() == 1 and len(met) == len(set(met)) == 10


def test_words_as_bits_find_what_rows_find(spark, monkeypatch):
    """More words than a column of bits holds, repeated arcs, words without nodes: answers and trees as with a row for each word."""
    rng = random.Random(3)
    e = sorted({tuple(sorted(rng.sample(range(60), 2))) for _ in range(80)})
    nodes = spark.range(60).select("id", F.lit("a").alias("kind"), F.lit("a").alias("label"))
    g = Graph(nodes, undirected(frame(spark, e, "src long, dst long")))
    index = frame(spark, [(f"w{rng.randrange(30)}", i) for i in range(60) for _ in range(2)], "word string, id long").distinct()
    queries = [search.Query(n, tuple(f"w{x}" for x in rng.sample(range(33), rng.choice([1, 2, 3])))) for n in range(40)]
    assert sum(len(q.words) for q in queries) > search.BITS
    get = lambda f, k: sorted(map(tuple, f(g, index, queries, k, 4).collect()))
    bits = get(search.connect_full, 7), get(search.answer_trees, 3)
    monkeypatch.setattr(search, "unit_weights", lambda edges: False)
    assert bits == (get(search.connect_full, 7), get(search.answer_trees, 3)) and bits[0]
