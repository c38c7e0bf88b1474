"""Graphs of many vertices and few edges: orders, reductions and bounds that keep them cheap without changing an answer."""

import itertools
import random
import time

import pytest

from cliquespark.operators import engine, graph as G, kernel as K, ordering as O, partition as P
from cliquespark.plans import experiments as X
from cliquespark.sources import builders as B

from test_kernel import md5_random


def frame_graph(spark, edges, n):
    return G.Graph(spark.range(n).selectExpr("id as v"), spark.createDataFrame(edges, "src long, dst long"))


def test_no_edge_has_no_extenders(spark):
    assert X.extenders_of_first_edge(frame_graph(spark, [], 5)).count() == 0
    some = frame_graph(spark, [(0, 1), (0, 2), (1, 2), (1, 3)], 5)
    assert [r.v for r in X.extenders_of_first_edge(some).collect()] == [2]


def test_order_by_lists_is_the_degree_order(monkeypatch):
    for k in range(12):
        g = md5_random(20 + 5 * k, (0.02, 0.1, 0.5, 0.9)[k % 4])
        cand = K.mask_of(v for v in range(g.n) if v % 7)
        plain = K.degree_order(g.adj, cand)
        monkeypatch.setattr(K, "LISTED", 0)
        monkeypatch.setattr(K, "SPARSE", 1 << 30)
        assert K.degree_order(g.adj, cand) == plain
        monkeypatch.undo()


def test_order_of_thousands_of_vertices_without_edges(spark):
    began = time.perf_counter()
    assert [r.v for r in O.degree_order(frame_graph(spark, [], 6000)).orderBy("pos").collect()] == list(range(6000))[::-1]
    assert time.perf_counter() - began < 60  # before, some minutes
def test_vertices_of_few_neighbours_are_not_searched(spark, monkeypatch):
    for k in range(6):
        g = md5_random(24, (0.1, 0.3, 0.6)[k % 3], k)
        cliques = K.all_maximum(g)
        assert K.all_maximum(engine.beyond(g, len(cliques[0]) - 1)) == cliques
    monkeypatch.setattr(engine, "partition", lambda *a, **k: pytest.fail("nothing is left to cut"))
    alone = frame_graph(spark, [], 3000)
    found = engine.max_clique(alone, spark, leaf=P.order_cap(30))
    assert (found.omega, found.pieces, found.results.count()) == (1, 0, 0) and found.proved


def test_greedy_colours_by_one_order(spark, monkeypatch):
    orders = []
    monkeypatch.setattr(K, "degree_order", lambda adj, cand, f=K.degree_order: orders.append(1) or f(adj, cand))
    g = frame_graph(spark, [(0, 1), (0, 2), (1, 2), (1, 3)], 6)
    got = [(r.v, r.color) for r in O.greedy_coloring(g).orderBy("pos").collect()]
    assert [c for _, c in got] == sorted((c for _, c in got), reverse=True) and len(got) == 6 and len(orders) == 1
def test_correspondence_clique_comes_from_the_factors(spark, monkeypatch):
    rng = random.Random(5)
    graphs = [[p for p in itertools.combinations(range(n), 2) if rng.random() < d] for n, d in ((7, 0.7), (6, 0.9), (5, 0.0))]
    for a, b in itertools.combinations_with_replacement(range(3), 2):
        first, second = (frame_graph(spark, graphs[k], 7 - k) for k in (a, b))
        product = B.correspondence_graph(first, second, 10).bit_graph()
        found = engine.max_correspondence_clique(first, second, 10, spark)
        assert found.omega == len(found.members) == len(K.solve_local(product)) and found.proved
        at = {v: k for k, v in enumerate(product.ids)}
        assert all(product.adj[at[x]] >> at[y] & 1 for x, y in itertools.combinations(found.members, 2))
def test_decisions_without_a_search(spark, monkeypatch):
    monkeypatch.setattr(engine, "partition", lambda *a, **k: pytest.fail("neither question needs pieces"))
    g = frame_graph(spark, [(0, 1), (0, 2), (1, 2)], 3000).bit_graph()
    assert [engine.has_clique(g, k, spark, P.order_cap(30)) for k in (0, 1, 3, 4)] == [True, True, True, False]
def test_all_cliques_of_a_graph_without_edges(spark):
    n = 2000
    began = time.perf_counter()
    g = frame_graph(spark, [], n).bit_graph()
    parts = P.partition(g, spark, "balanced", P.order_cap(30), floor=0).pieces
    assert parts.selectExpr("max(length(cand))").head()[0] <= 4  # bytes up to the last candidate only
    assert sorted(r.members for r in engine.all_maximum_cliques(g, spark, P.order_cap(30)).collect()) == [[v] for v in range(n)]
    assert time.perf_counter() - began < 60
def test_canonical_clique_of_many(spark):
    g = frame_graph(spark, [(3 * k, 3 * k + 1) for k in range(400)], 1200)
    assert engine.canonical_maximum_clique(g, spark, P.order_cap(30)) == [0, 1]
    assert engine.canonical_maximum_clique(frame_graph(spark, [], 2000), spark, P.order_cap(30)) == [0]
def test_orders_agree_on_thousands_of_vertices(spark):
    edges = [(a, b) for k in range(0, 1800, 6) for a, b in itertools.combinations(range(k, k + 3 + k % 4), 2)]
    got = {r.ordering: r.omega for r in X.orders(spark, frame_graph(spark, edges, 2000)).collect()}
    assert got == dict.fromkeys(X.ORDERS, 5)
def test_fault_tolerance_without_edges(spark):
    assert tuple(X.fault_tolerance(spark, frame_graph(spark, [], 1000)).head()) == (1, 1)
def test_near_copies_are_seen_through(spark):
    n = 260  # all joined but a few pairs: each cut takes one vertex off
    missing = {(2 * k, 2 * k + 1) for k in range(60)}
    g = K.BitGraph.from_edges([p for p in itertools.combinations(range(n), 2) if p not in missing])
    parts = P.partition(g, spark, "balanced", P.order_cap(150), floor=n - 60)
    assert parts.pieces.count() == 1 and parts.unfinished == 0
    assert engine.max_clique(g, spark, leaf=P.order_cap(150), warm_start=True).omega == n - 60
    random_ = md5_random(90, 0.5)
    size = len(K.solve_local(random_))
    for floor in (size - 2, size - 1):  # pieces that may hold larger ones stay
        pieces = P.partition(random_, spark, "balanced", P.order_cap(20), floor=floor).pieces.collect()
        assert max(len(r.path) + len(K.colour_bound_search(random_.adj, P.unpack(r.cand)).best or []) for r in pieces) == size
    assert P.partition(random_, spark, "balanced", P.order_cap(20), floor=size).pieces.filter(f"bound > {size} and not is_rest").count() < 30
def test_every_vertex_may_begin_the_clique(spark, monkeypatch):
    n = 700  # a star's many leaves draw the first tries; the clique stands apart
    edges = [(h, k) for h in range(8) for k in range(20, n)] + list(itertools.combinations(range(8, 20), 2))
    g = frame_graph(spark, edges, n).bit_graph()
    assert len(K.greedy_clique(g.adj, g.everything)) == 2
    assert engine.grown(spark, g, [0, 20]) == list(range(8, 20))
    assert engine.max_clique(g, spark, leaf=P.order_cap(60)).members == list(range(8, 20))


def test_facts_of_thousands_of_vertices_without_edges(spark, monkeypatch):
    from cliquespark.plans import queries as Q

    monkeypatch.setattr(K, "colour_bound_search", lambda *a, **k: pytest.fail("nothing is left to search"))
    monkeypatch.setitem(K.SOLVERS, "cbs", K.colour_bound_search)
    assert tuple(Q.coloring_facts(spark, "", frame_graph(spark, [], 3000)).head()) == (0, 1, 1)
def test_colours_by_blocks_are_the_sequential_ones(spark, monkeypatch):
    g = md5_random(60, 0.3)
    edges = [(a, b) for a in range(g.n) for b in K.bits(g.adj[a]) if a < b]
    graph = frame_graph(spark, edges, 62)
    order = O.degree_order(graph)
    want = {r.v: r.color for r in O.greedy_coloring(graph).collect()}
    for block in (7, 4096):
        monkeypatch.setattr(O, "BLOCK", block)
        assert {r.v: r.color for r in O.distributed_coloring(graph, order).collect()} == want


def test_graph_table_with_a_graph_without_edges(spark, sf, monkeypatch):
    peeled = []
    monkeypatch.setattr(K, "peel_order", lambda adj, *a, f=K.peel_order: peeled.append(len(adj)) or f(adj, *a))
    monkeypatch.setattr(B, "supplier_graph", lambda *a: frame_graph(spark, [], 4000))
    rows = {r.graph: r for r in X.graph_table(spark, sf).collect()}
    assert (rows["suppliers 25"].n, rows["suppliers 25"].omega, rows["suppliers 25"].proved) == (4000, 1, True)
    assert rows["coding 7,3"].omega == 16 and all(n < 4000 for n in peeled)


def test_pairs_of_a_group_from_one_list(spark, monkeypatch):
    monkeypatch.setattr(B, "_pairs_of_sides", lambda *a: pytest.fail("no group is crowded"))
    rows = [(k % 40, k % 23) for k in range(500)] * 2 + [(None, 3), (2, None)]
    items, pairs = B._shared(spark.createDataFrame(rows, "g long, v long"), "g", "v")
    groups = [{v for h, v in rows if h == g and v is not None} for g in range(40)]
    want = {p: n for p in itertools.combinations(range(23), 2) if (n := sum(set(p) <= own for own in groups))}
    assert {(r.v, r.w): r.n for r in pairs.collect()} == want and items.count() == 23


def test_all_cliques_are_cut_once(spark, monkeypatch):
    cuts = []
    monkeypatch.setattr(engine, "partition", lambda *a, f=engine.partition, **k: cuts.append(1) or f(*a, **k))
    monkeypatch.setattr(engine, "GROWN", 20)
    for n, d in ((40, 0.5), (60, 0.3), (30, 0.8)):
        g = md5_random(n, d)
        for start in (K.greedy_clique, lambda adj, cand: K.greedy_clique(adj, cand)[:2]):  # also from less than the largest
            with monkeypatch.context() as m:
                m.setattr(engine, "begun", lambda s, x, ties, start=start: (x.named(start(x.adj, x.everything)), x))
                assert sorted(r.members for r in engine.all_maximum_cliques(g, spark, P.order_cap(10)).collect()) == K.all_maximum(g)
        assert engine.canonical_maximum_clique(g, spark, P.order_cap(10)) == K.all_maximum(g)[0]
    assert len(cuts) == 9


def test_colouring_facts_read_the_graph_once(spark, monkeypatch):
    from cliquespark.plans import queries as Q

    orders, reads = [], []
    monkeypatch.setattr(K, "degree_order", lambda adj, cand, f=K.degree_order: orders.append(len(adj)) or f(adj, cand))
    monkeypatch.setattr(G, "BitGraph", lambda *a, f=G.BitGraph: reads.append(1) or f(*a))
    edges = [(a, b) for a in range(30) for b in range(a + 1, 30) if (a * b) % 3]
    assert tuple(Q.coloring_facts(spark, "", frame_graph(spark, edges, 50)).head()) == (0, 1, 1)
    assert len(reads) == 1 and orders.count(50) == 1


def test_decisions_by_halves(spark, monkeypatch):
    asked = []
    monkeypatch.setattr(engine, "has_clique", lambda g, k, *a, f=engine.has_clique, **o: asked.append(k) or f(g, k, *a, **o))
    g = md5_random(40, 0.6)
    omega = len(K.solve_local(g))
    ks = (omega + 4, 1, omega, omega + 1, 2)
    got = [(r.k, r.yes) for r in X.decisions(spark, g, ks).collect()]
    assert got == [(k, int(k <= omega)) for k in ks] and len(asked) <= 3


def test_orders_share_their_start(spark, monkeypatch):
    starts = []
    monkeypatch.setattr(engine, "begun", lambda *a, f=engine.begun: starts.append(1) or f(*a))
    g = md5_random(60, 0.6)
    got = {r.ordering: r.omega for r in X.orders(spark, g).collect()}
    assert got == dict.fromkeys(X.ORDERS, len(K.solve_local(g))) and len(starts) == 1


def test_vertices_of_few_colours_around_them_go(spark, monkeypatch):
    monkeypatch.setattr(engine, "GROWN", 10)
    for n, d in ((40, 0.3), (50, 0.5), (30, 0.8)):
        g = md5_random(n, d)
        cliques = K.all_maximum(g)
        best, bounds = engine.looked(spark, g, [])
        assert all(bounds[v] >= len(c) for c in cliques for v in (g.ids.index(x) for x in c)) and len(best) <= len(cliques[0])
        for ties in (False, True):
            start, left = engine.begun(spark, g, ties)
            if len(start) < len(cliques[0]) or ties:
                assert K.all_maximum(left) == cliques


def test_crowds_with_few_colours_are_not_ordered(spark, monkeypatch):
    n, parts = 600, 12  # complete in twelve parts: as many colours as the clique has vertices
    g = K.BitGraph.from_edges([(a, b) for a in range(n) for b in range(a + 1, n) if a % parts != b % parts])
    monkeypatch.setattr(K, "degree_order", lambda *a: pytest.fail("the colours around each vertex settle it"))
    found = engine.max_clique(g, spark, leaf=P.order_cap(60))
    assert (found.omega, found.proved, found.pieces) == (parts, True, 0)


def test_colours_are_counted_again_in_what_is_left(spark, monkeypatch):
    n = 700  # a chain of overlapping crowds: each that goes takes colours from the next
    edges = [(a, b) for a in range(n) for b in range(a + 1, min(n, a + 6 + a // 100)) if (a + b) % 11]
    g = K.BitGraph.from_edges(edges, range(n))
    counted = []
    monkeypatch.setattr(engine, "looked", lambda s, x, start, f=engine.looked: counted.append(x.n) or f(s, x, start))
    monkeypatch.setattr(K, "induced", lambda adj, cand, f=K.induced: counted.append(cand.bit_count()) or f(adj, cand))
    monkeypatch.setattr(engine, "GROWN", 50)
    start, left = engine.begun(spark, g)
    want = K.all_maximum(g)
    assert counted[-1] < counted[0] and len(start) <= len(want[0])
    assert len(start) == len(want[0]) or K.all_maximum(left) == want
    assert engine.max_clique(g, spark, leaf=P.order_cap(10)).omega == len(want[0])
    assert sorted(r.members for r in engine.all_maximum_cliques(g, spark, P.order_cap(10)).collect()) == want


def brute_shared(rows, least):
    groups = {}
    for g, v in rows:
        if g is not None and v is not None:
            groups.setdefault(g, set()).add(v)
    shared = {}
    for own in groups.values():
        for p in itertools.combinations(sorted(own), 2):
            shared[p] = shared.get(p, 0) + 1
    return [p for p, n in shared.items() if n >= least], groups


@pytest.mark.parametrize("small", [False, True])
def test_groups_are_packed_without_pairs(spark, monkeypatch, small):
    from cliquespark.operators import groups

    if small:  # many blocks, and groups that go as bitmaps
        monkeypatch.setattr(groups, "CELLS", 200)
        monkeypatch.setattr(groups, "LISTED", 8)
    monkeypatch.setattr(B, "_shared", lambda *a: pytest.fail("no pair of items has to be a row"))
    rng = random.Random(7)
    rows = [(rng.randint(0, 25), rng.randint(-20, 40)) for _ in range(500)] * 2 + [(None, 3), (2, None), (99, 41)]
    df = spark.createDataFrame(rows, "g long, v long")
    for column, least in (("g", 1), ("string(g)", 3), ("timestamp_seconds(60 * g)", 1), ("g", 6)):
        edges, own = brute_shared(rows, least)
        g = B.co_occurrence_graph(df.selectExpr(f"{column} as g", "v"), "g", "v", least).bit_graph()
        want = K.BitGraph.from_edges(edges, {v for s in own.values() for v in s})
        assert (g.ids, g.adj) == (want.ids, want.adj)
        assert not g.clique if least > 1 else set(g.clique) in own.values() and len(g.clique) == max(map(len, own.values()))
    assert B.co_occurrence_graph(df.filter("false"), "g", "v").bit_graph().n == 0


def test_edges_of_groups_are_those_packed(spark):
    rows = [(k % 40, k % 23) for k in range(500)]
    for kind in ("g", "double(g)"):  # doubles are not packed: Arrow and Spark compare them in different ways
        g = B.co_occurrence_graph(spark.createDataFrame(rows, "g long, v long").selectExpr(f"{kind} as g", "v"), "g", "v", 2)
        packed = g.bit_graph()
        assert packed.adj == K.BitGraph.from_edges([(r.src, r.dst) for r in g.edges.collect()], packed.ids).adj


def test_ties_of_the_largest_from_any_floor(spark):
    for n, d in ((20, 0.5), (30, 0.3), (25, 0.8)):
        g = md5_random(n, d)
        for floor in range(len(K.all_maximum(g)[0])):
            assert sorted(g.named(q) for q in K.colour_bound_search(g.adj, g.everything, floor, keep_ties=True).ties) == K.all_maximum(g)


def test_all_cliques_of_an_easy_graph_are_not_cut(spark, monkeypatch):
    monkeypatch.setattr(K, "peel_order", lambda *a: pytest.fail("a short search sees through the whole graph"))
    monkeypatch.setattr(engine.solve, "waves", lambda *a, **k: pytest.fail("one search finds size and ties"))
    edges = [(a, b) for k in range(0, 700, 7) for a, b in itertools.combinations(range(k, k + 3 + k % 5), 2)] + [(k, k + 7) for k in range(600)]
    g = K.BitGraph.from_edges(edges, range(800))
    assert sorted(r.members for r in engine.all_maximum_cliques(g, spark, P.order_cap(30)).collect()) == K.all_maximum(g)


def test_one_of_many_with_the_same_neighbours_is_looked_at(spark, monkeypatch):
    looked = []
    monkeypatch.setattr(engine, "_seen", lambda adj, looks, known, f=engine._seen: looked.append(len(looks)) or f(adj, looks, known))
    small = md5_random(30, 0.3)
    n = 6 * small.n  # each vertex six times, joined to its copies
    g = K.BitGraph.from_edges([(a, b) for a, b in itertools.combinations(range(n), 2) if a // 6 == b // 6 or small.adj[a // 6] >> b // 6 & 1], range(n))
    for near in (1 << 18, 0):  # on the driver, in tasks
        monkeypatch.setattr(engine, "NEAR", near)
        best, bounds = engine.looked(spark, g, [])
        assert len(bounds) == n and len(best) == 6 * len(K.solve_local(small))
        assert all(bounds[v] == bounds[v - v % 6] >= 1 + len(K.colour_bound_search(g.adj, g.adj[v]).best or []) for v in range(n))
    assert looked == [small.n]


def test_the_largest_group_begins(spark, monkeypatch):
    monkeypatch.setattr(K, "greedy_clique", lambda *a: [])
    rows = [(g, v) for g in range(90) for v in range(9 * g, 9 * g + 12 + (g == 40))]
    start, left = engine.begun(spark, B.co_occurrence_graph(spark.createDataFrame(rows, "g long, v long"), "g", "v").bit_graph())
    assert start == list(range(360, 373)) and not left.n
