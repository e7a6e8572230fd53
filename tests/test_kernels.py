"""The local clusterers against the worked example and plain Python."""

from fractions import Fraction

import numpy as np
import pytest

from walkcluster.kernels import local
from walkcluster.kernels.local import TOTAL, LocalGraph, abandoned_by, adaptive_walk, cover, spread_all, sweep, threshold_taken, threshold_walk, weighted_bfs
from walkcluster.operators.search import parse_query
from walkcluster.policy import WalkPolicy, apgp_terms
from walkcluster.sources.graphs import TOY


def toy():
    e = np.array(TOY)
    return LocalGraph(np.arange(18), e[:, 0], e[:, 1])


def random_graph(rng, n, p):
    e = np.array([(a, b) for a in range(n) for b in range(a + 1, n) if rng.random() < p] or [(0, 1)])
    return e, LocalGraph(np.arange(n), e[:, 0], e[:, 1])


def test_series():
    assert apgp_terms(2, 7, 1.5, 251)[:11] == [12, 20, 29, 40, 52, 66, 85, 109, 141, 187, 251]
    assert apgp_terms(2, 7, 1.5, 5, first_index=0)[0] == 4


@pytest.mark.parametrize("cap", [7, 8, 9, 12, 16, 17])
@pytest.mark.parametrize("abandoned", ["none", "aware", "post"])
def test_worked_example(cap, abandoned):
    w = adaptive_walk(toy(), 0, WalkPolicy(cap, steps=(1, 3, 5), f=None, abandoned=abandoned))
    assert w.members.tolist() == list(range(7)) and w.phi == 2 / 22
    assert [t["stop"] for t in w.trace] == ["", "", "not_smaller"]


def test_worked_profile():
    g, p = toy(), WalkPolicy(17, abandoned="none")
    mass, act = np.zeros(18, np.int64), np.array([0])
    mass[0] = TOTAL
    seen = {}
    for step in range(1, 6):
        act = spread_all(g, mass, act, (1, 2))
        assert int(sum(map(int, mass))) == TOTAL
        score = mass[act] // g.deg[act]
        order = act[np.lexsort((act, -score))]
        for j in range(1, len(order) + 1):
            inside = set(order[:j].tolist())
            cut = sum((a in inside) != (b in inside) for a, b in TOY)
            vol = int(g.deg[order[:j]].sum())
            seen[step, j] = cut / min(vol, 58 - vol) if cut else 0.0
    assert round(seen[1, 4], 2) == 0.33
    assert [round(seen[3, j], 2) for j in (6, 7, 8)] == [0.2, 0.09, 0.12]
    assert round(seen[5, 9], 2) == 0.14 and abs(seen[5, 10] - 0.185) < 0.001
    assert len(act) == 17 and 12 not in act
    assert sweep(g, mass, act, p, 58).phi == min(v for (s, _), v in seen.items() if s == 5)


@pytest.mark.parametrize("spread", [(1, 1), (1, 2), (1, 4), (3, 4)])
def test_mass_is_conserved(spread):
    rng = np.random.default_rng(5)
    for _ in range(20):
        _, g = random_graph(rng, 12, 0.3)
        mass, act = np.zeros(12, np.int64), np.array([0])
        mass[0] = TOTAL
        for _ in range(6):
            act = spread_all(g, mass, act, spread)
            assert sum(map(int, mass)) == TOTAL and (mass >= 0).all()


def test_sweep_against_brute_force():
    rng = np.random.default_rng(9)
    for trial in range(60):
        e, g = random_graph(rng, 11, 0.25)
        aware = trial % 2 == 0
        p = WalkPolicy(6, abandoned="aware" if aware else "none")
        mass, act = np.zeros(11, np.int64), np.array([int(e[0][0])])
        mass[act] = TOTAL
        for _ in range(3):
            act = spread_all(g, mass, act, (1, 2))
        got = sweep(g, mass, act, p, g.volume)
        order = sorted(act.tolist(), key=lambda x: (-(int(mass[x]) // max(1, int(g.deg[x]))), x))[:6]
        near = {x: {int(b) for a, b in e if a == x} | {int(a) for a, b in e if b == x} for x in range(11)}
        best = None
        for j in range(1, len(order) + 1):
            s = set(order[:j])
            if aware:
                s |= {x for x in range(11) if x not in s and near[x] and near[x] <= s}
                if len(s) > 6:
                    continue
            cut = sum((a in s) != (b in s) for a, b in e.tolist())
            vol = sum(len(near[x]) for x in s)
            phi = Fraction(cut, max(1, min(vol, g.volume - vol))) if cut else Fraction(0)
            if best is None or phi <= best[0]:
                best = (phi, s)
        if best is None:
            assert got.fallback
        else:
            assert abs(got.phi - float(best[0])) < 1e-12 and set(got.members.tolist()) == best[1]


def test_cover_is_a_bounded_partition_with_every_policy():
    rng = np.random.default_rng(2)
    for name, p in WalkPolicy.variants(5).items():
        e, g = random_graph(rng, 24, 0.12)
        number, walks = cover(g, p)
        assert (number >= 0).all() and len(set(number.tolist())) == len(walks), name
        if p.abandoned != "post":
            assert np.bincount(number).max() <= 5, name


def test_star_keeps_its_hub_with_leaves():
    g = LocalGraph(np.arange(31), np.zeros(30, int), np.arange(1, 31))
    number, walks = cover(g, WalkPolicy.final(8))
    assert sorted(np.bincount(number))[-1] == 8 and len(walks) == 1 + 23 and walks[0].fallbacks > 0


def test_adding_abandoned_nodes_never_raises_conductance():
    rng = np.random.default_rng(4)
    for _ in range(100):
        e, g = random_graph(rng, 10, 0.3)
        s = set(rng.choice(10, 4, replace=False).tolist())
        more = set(abandoned_by(g, np.array(sorted(s))).tolist())

        def phi(x):
            cut = sum((a in x) != (b in x) for a, b in e.tolist())
            vol = sum(int(g.deg[v]) for v in x)
            return cut / max(1, min(vol, g.volume - vol)) if cut else 0.0

        if 2 * sum(int(g.deg[v]) for v in s | more) <= g.volume:
            assert phi(s | more) <= phi(s) + 1e-12
        assert not set(abandoned_by(g, np.array(sorted(s | more))).tolist())


def test_weighted_bfs_takes_light_edges_first():
    g = LocalGraph(np.arange(5), np.array([0, 0, 1, 2]), np.array([1, 2, 3, 4]), np.array([5.0, 1.0, 1.0, 1.0]))
    assert weighted_bfs(g, 3).tolist() == [0, 1, 0, 1, 0]


def test_threshold_walk_accepts_the_first_good_prefix():
    own, sorts = threshold_walk(toy(), np.array([0]), 0.1, 10, 1, 0, 1 << 60)
    assert own.tolist() == list(range(7)) and sorts <= 3
    assert threshold_walk(toy(), np.array([0]), 0.01, 3, 1, 0, 50)[0] is None


def test_threshold_partition_walks_once_from_twins_that_fail(monkeypatch):
    """600 pages of three kinds on hubs: at most a walk for each kind and hub after each cluster; clusters as without skipping."""
    rng = np.random.default_rng(2)
    for sets in (((0, 1, 2, 3),) * 3, ((0, 1, 2), (2, 3, 4), (5, 6, 7)), ((0, 1), (1, 2), (2, 3, 4))):
        e = np.array([(t, 10 + k) for k in range(600) for t in sets[k % 3]])
        make = lambda: LocalGraph(e.ravel(), e[:, 0], e[:, 1])  # noqa: B023, E731
        order, made = rng.permutation(len(make().ids)), []
        real = threshold_walk
        monkeypatch.setattr(local, "threshold_walk", lambda *a, **b: made.append(real(*a, **b)[0]) or (made[-1], 0))  # noqa: B023
        got = threshold_taken(make(), order, 0.4, 0.3, 12, 1 << 40)
        found, hubs = sum(x is not None for x in made), len({t for s in sets for t in s})
        assert len(made) <= (found + 1) * (3 + hubs + 1)
        monkeypatch.undo()
        assert got.tolist() == taken_plainly(make(), order, 0.4, 0.3).tolist()


def taken_plainly(g, order, theta, fraction):
    """threshold_taken with a walk from every start."""
    whole, merged, like = g.volume, np.zeros(len(g.ids), bool), local.twins(g)
    for start in order:
        if g.full_deg[merged].sum() >= fraction * whole:
            break
        own = None if merged[start] else threshold_walk(g, np.array([start]), theta, 12, 1 << 40, 0, int(5 * whole / 6), like=like)[0]
        if own is not None:
            merged[own] = True
            g.remove(own)
    return merged


def test_bad_policies_are_refused():
    for bad in ({"start": "x"}, {"spread": (0, 1)}, {"spread": (3, 2)}, {"f": 0}, {"on_cap": "go"}):
        with pytest.raises(ValueError):
            WalkPolicy.final(5, **bad)


def test_query_texts():
    q = parse_query(1, "Author (near Data  mining)")
    assert q.kind == "author" and q.words == ("data", "mining")
    assert parse_query(2, "Red widget, red").words == ("red", "widget")
    with pytest.raises(ValueError):
        parse_query(3, " ,, ")


def test_a_walk_costs_what_it_touches_not_the_graph():
    import tracemalloc

    n = 500_000
    g = LocalGraph(np.arange(n), np.arange(n - 1), np.arange(1, n))
    p = WalkPolicy.final(5, f=10)
    g.pick("max_degree")
    tracemalloc.start()
    for _ in range(3):
        start = g.pick("max_degree")
        g.remove(adaptive_walk(g, start, p).members)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < n and not g.mass.any() and (g.rank == n).all()
    assert g.volume == int(g.deg[g.alive].sum()) and g.remaining == int(g.alive.sum())
