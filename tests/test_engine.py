"""Distributed methods against the local kernel, and the partitions' printed counts."""

import datetime
import itertools
import os
import subprocess
import sys
from collections import Counter

import pytest
from pyspark.sql import functions as F

from cliquespark.functions import sql, timemodel
from cliquespark.operators import byvalue, engine, graph as G, kernel as K, ordering as O, partition as P, solve
from cliquespark.operators.incumbent import FileStore, FixedStore, SocketStore
from cliquespark.plans import experiments as X
from cliquespark.sources import builders as B
from cliquespark.sources import dimacs
from cliquespark.streaming import cliques as S

from test_kernel import NINE, md5_random


@pytest.fixture(scope="module")
def nine(spark):
    return G.Graph.from_edges(spark.createDataFrame(NINE, "src long, dst long")).stored()


@pytest.fixture(scope="module")
def random80():
    return md5_random(80, 0.6)


def test_canonical_graph(spark):
    rows = [(1, 2), (2, 1), (3, 3), (None, 4), (5, None), (2, 3), (2, 3)]
    g = G.Graph.from_edges(spark.createDataFrame(rows, "src long, dst long"))
    assert sorted(map(tuple, g.edges.collect())) == [(1, 2), (2, 3)]
    assert sorted(r[0] for r in g.vertices.collect()) == [1, 2, 3]
    assert list(G.validate_graph(g).head()) == [0, 0, 0, 0, 0]
    empty = G.Graph.from_edges(spark.createDataFrame([], "src long, dst long"))
    assert list(G.graph_stats(empty).head()) == [0, 0, 0.0] and engine.max_clique(empty, spark).omega == 0


def test_primitives(spark, nine):
    assert dict(map(tuple, G.degrees(nine).collect())) == dict(zip(range(1, 10), (4, 3, 3, 5, 3, 3, 3, 2, 2)))
    assert dict(map(tuple, G.extension_degrees(nine).collect())) == dict(zip(range(1, 10), (13, 12, 12, 16, 11, 11, 8, 5, 6)))
    assert G.is_clique(nine, [1, 2, 3, 4]) and not G.is_clique(nine, [1, 2, 5]) and not G.is_clique(nine, [1, 99])
    assert G.is_maximal(nine, [1, 2, 3, 4]) and not G.is_maximal(nine, [1, 2])
    assert G.neighbourhood(nine, 4).edges.count() == 4
    assert G.complement(nine).edges.count() == 36 - len(NINE)
    side = lambda *v: spark.createDataFrame([(x,) for x in v], "v long")
    i = G.inter_graph(nine, side(1, 2, 3), side(4, 5, 6))
    assert sorted(r[0] for r in i.vertices.collect()) == [1, 2, 3, 4]
    assert G.core_filter(nine, 3).vertices.count() == 4
    book = G.index_vertices(spark.createDataFrame([("b", "a"), ("c", "b")], "s string, d string"), "s", "d")
    assert sorted(map(tuple, book[1].collect())) == [(0, "a"), (1, "b"), (2, "c")] and sorted(map(tuple, book[0].edges.collect())) == [(0, 1), (1, 2)]


def test_orders_and_colours(spark, nine):
    order = [r[0] for r in O.degree_order(nine).orderBy("pos").collect()]
    assert order == [4, 3, 2, 1, 6, 5, 7, 9, 8]
    color = {r["v"]: r["color"] for r in O.greedy_coloring(nine).collect()}
    assert color == {r["v"]: r["color"] for r in O.distributed_coloring(nine, O.degree_order(nine)).collect()}
    assert O.monochromatic_edges(nine, O.greedy_coloring(nine)).count() == 0
    assert O.color_bound(O.trivial_coloring(nine)).head()[0] == 9 and O.color_bound(O.optimal_coloring(nine)).head()[0] == 4
    assert O.degeneracy_levels(nine).agg(F.max("core")).head()[0] == 3


def test_pieces_of_nine(spark, nine):
    parts = P.partition(nine, spark, "balanced", P.order_cap(5))
    g = parts.graph
    got = {tuple(g.ids[v] for v in r.path): sorted(g.ids[v] for v in K.bits(P.unpack(r.cand))) for r in parts.pieces.collect()}
    assert got == {(1,): [2, 3, 4, 9], (2,): [3, 4], (5,): [4, 6, 7], (3,): [4], (): [4, 6, 7, 8, 9]}


@pytest.mark.parametrize("strategy,rows", [("balanced", [(1, 351, 150)]), ("bisection", [(1, 3, 500), (2, 9, 500)])])
def test_printed_counts(spark, strategy, rows):
    got = P.partition(B.random_graph(spark, 500, 0.1), spark, strategy, P.order_cap(150), max_depth=2, bound=False).levels
    assert [tuple(r)[1:] for r in got.orderBy("depth").collect()] == rows


def test_every_way_agrees(spark, random80):
    want = len(K.solve_local(random80))
    for options in [{"store": s} for s in X.STORES] + [{"order": o} for o in X.ORDERS] + [o | {"strategy": o.get("strategy", k)} for k, o in X.STRATEGIES.items()] + [{"solver": "recolor_swap"}, {"schedule": "random", "store": "file"}, {"schedule": "est_desc", "store": "file"}, {"schedule": "path", "store": "file"}]:
        r = engine.max_clique(random80, spark, **{"leaf": P.order_cap(30), **options})
        assert r.omega == want and r.proved, options
        assert all(random80.adj[a] >> b & 1 for a, b in itertools.combinations(r.members, 2)), options
    model = timemodel.EXAMPLE_MODEL
    assert engine.max_clique(random80, spark, leaf=P.time_bound(0.5, timemodel.TimeModel(**{**model.__dict__, "domain": (20, 1000)}))).omega == want
    assert engine.has_clique(random80, want) and not engine.has_clique(random80, want + 1)
    assert engine.has_clique(random80, want, spark, P.order_cap(30)) and not engine.has_clique(random80, want + 1, spark, P.order_cap(30))
    assert len(engine.barrier_max(spark, random80, P.partition(random80, spark, leaf=P.order_cap(40)).pieces, 2)) == want


def test_all_maximum_and_scale(spark, nine, random80):
    rows = [(a, b) for a in range(random80.n) for b in K.bits(random80.adj[a]) if a < b]
    g = G.Graph.from_edges(spark.createDataFrame(rows, "src long, dst long"))
    want = K.all_maximum(random80)
    got = sorted(r[0] for r in engine.all_maximum_cliques(random80, spark, P.order_cap(30)).collect())
    assert got == want and engine.canonical_maximum_clique(random80, spark, P.order_cap(30)) == want[0]
    for leaf in (None, P.order_cap(5), P.order_cap(25)):
        found = engine.max_clique_at_scale(g, leaf)
        assert found.omega == len(want[0]) and found.proved and found.members in [sorted(w) for w in want]
    assert engine.max_clique_at_scale(nine).members == [1, 2, 3, 4]
    assert len(engine.max_clique_dense(random80)) == len(want[0])


def test_at_scale_hubs_and_graphs_without_edges(spark):
    rim = 400
    wheel = G.Graph.from_edges(spark.createDataFrame([(0, k) for k in range(1, rim + 1)] + [(k, k % rim + 1) for k in range(1, rim + 1)], "src long, dst long")).stored()
    lists = {r.v: len(r.later) for r in byvalue.later_lists(wheel).collect()}
    assert max(lists.values()) <= 3 and 0 not in lists  # the hub comes last
    found = engine.max_clique_at_scale(wheel)
    assert found.omega == 3 and 0 in found.members
    alone = G.Graph(spark.createDataFrame([(7,), (9,)], "v long"), spark.createDataFrame([], "src long, dst long"))
    assert engine.max_clique_at_scale(alone).members == [7] and engine.max_clique(alone, spark).omega == 1
    assert engine.max_clique_at_scale(G.Graph(alone.vertices.limit(0), alone.edges)).omega == 0
    edge = G.Graph.from_edges(spark.createDataFrame([(4, 2)], "src long, dst long"))
    assert engine.max_clique_at_scale(edge).members == [2, 4]


def test_graphs_beyond_one_executor_go_by_value(spark, nine, monkeypatch):
    monkeypatch.setattr(G, "LOCAL_BYTES", 8)
    assert nine.local_size() is None
    assert engine.max_clique(nine, spark).members == [1, 2, 3, 4]
    assert engine.has_clique(nine, 4, spark) and not engine.has_clique(nine, 5, spark)
    with pytest.raises(ValueError):
        nine.bit_graph()


def test_packed_rows_over_several_bitmaps(spark):
    n = G.BITMAP + 50
    star = G.Graph.from_edges(spark.range(1, n).selectExpr("0L as src", "id as dst").unionAll(spark.createDataFrame([(5, n - 1)], "src long, dst long")))
    g = star.bit_graph()
    assert g.n == n and g.m == n and g.adj[0] == g.everything ^ 1 and g.adj[5] == 1 | 1 << n - 1 and g.adj[n - 1] == 1 | 1 << 5


def test_ranges_of_a_split_make_up_the_split(random80):
    for rule in (P.order_cap(10), P.order_cap(70), P.order_cap(80)):
        whole = list(P.peel(random80.adj, random80.everything, [], rule, "color"))
        for parts in (1, 3, 80, 200):
            assert [c for k in range(parts) for c in P.peel(random80.adj, random80.everything, [], rule, "color", 0, k, parts)] == whole


def test_crowded_groups_are_cut_into_sides(spark, monkeypatch):
    monkeypatch.setattr(B, "SIDE", 7)
    rows = [(0, k) for k in range(40)] + [(g, k) for g in range(1, 6) for k in range(g, 30, 6)] + [(None, 3), (2, None)]
    got = B.co_occurrence_graph(spark.createDataFrame(rows, "g long, v long"), "g", "v", 1)
    assert got.vertices.count() == 40 and sorted(map(tuple, got.edges.collect())) == list(itertools.combinations(range(40), 2))
    pairs = {(r.v, r.w): r.n for r in B._shared(spark.createDataFrame(rows, "g long, v long"), "g", "v")[1].collect()}
    groups = {}
    for g, v in rows:
        if g is not None and v is not None:
            groups.setdefault(g, set()).add(v)
    assert pairs == {p: sum(set(p) <= own for own in groups.values()) for p in itertools.combinations(range(40), 2)}


def test_shingle_graph_by_hand(spark):
    docs = ["the same words begin every text " + " ".join(f"w{k}x{j // 2}" for j in range(40 + k % 2)) for k in range(12)]
    docs += [d + " end" for d in docs[:5]] + ["too short", "", None]
    frame = spark.createDataFrame(list(enumerate(docs)), "doc_id long, text string")
    sets = [{tuple((d or "").split()[i: i + 5]) for i in range(len((d or "").split()) - 4)} for d in docs]
    want = sorted((i, j) for i, j in itertools.combinations(range(len(docs)), 2) if sets[i] and sets[j] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]))
    assert sorted(map(tuple, B.shingle_graph(frame).edges.collect())) == want and len(want) >= 5


def test_swap_takes_the_best_pair():
    import numpy as np

    from cliquespark.operators import splitters

    rng = np.random.default_rng(3)
    a = np.triu((rng.random((24, 24)) < 0.5).astype(np.int64), 1)
    a += a.T
    side = splitters.swap_bisection(a)
    cut = lambda s: int((a * (s[:, None] != s[None, :])).sum()) // 2
    assert sorted(np.bincount(side)) == [12, 12]
    start = np.zeros(24, np.int64)
    start[np.random.default_rng(0).permutation(24)[12:]] = 1
    assert cut(side) < cut(start)
    for x, y in itertools.product(np.flatnonzero(side == 0), np.flatnonzero(side == 1)):  # no single swap does better
        other = side.copy()
        other[[x, y]] = other[[y, x]]
        assert cut(other) >= cut(side)


def test_streams_by_gaps_and_with_users(spark):
    t = lambda m: datetime.datetime(2024, 1, 1, 0, m)
    events = spark.createDataFrame([(t(0), 1), (t(3), 1), (t(20), 1), (t(1), 2)], "ts timestamp, user_id long")
    assert sorted((r.user_id, r.n) for r in S.sessions(events).collect()) == [(1, 1), (1, 2), (2, 1)]
    users = spark.createDataFrame([(1, "a")], "user_id long, name string")
    assert Counter(r.name for r in S.with_users(events, users).collect()) == {"a": 3, None: 1}


def test_files_of_edges_and_pieces(spark, nine, tmp_path):
    where = G.edge_file(nine, str(tmp_path / "edges"))
    assert sorted(map(tuple, spark.read.parquet(where).collect())) == sorted(map(tuple, nine.edges.collect()))
    pieces = P.partition(nine, spark, leaf=P.order_cap(5)).pieces
    dimacs.export_pieces(pieces, str(tmp_path / "pieces"))
    assert spark.read.parquet(str(tmp_path / "pieces")).count() == pieces.count()


def test_recommended_rule(spark):
    rule = P.recommended()
    assert rule.seconds == 60 and rule.leaf(100, 4900) and not rule.leaf(5000, 10)  # the model says nothing of 5000 vertices
    assert rule.leaf(200, 100) and not rule.leaf(1000, 400_000)
    model = timemodel.RECOMMENDED_MODEL
    grid = [(n, r / 20) for n in (100, 130, 250, 500, 777, 1000, 1500) for r in range(4, 20)]
    times = [float(model.predict(n, r)) for n, r in grid]
    for n in (250, 500, 777, 1000):  # denser takes longer, also beyond what was fitted
        own = [t for (k, _), t in zip(grid, times) if k == n]
        assert own == sorted(own), n
    assert model.predict(1000, 0.9) > 1e5 and model.dof > 50 and model.chi2 < 1.5 * model.dof
    got = spark.createDataFrame(grid, "n int, density double").select(model.predict_col(F.col("n"), F.col("density"))).collect()
    assert [r[0] for r in got] == pytest.approx(times, rel=1e-9)
    assert 0.01 < timemodel.calibrate(model, 150, 0.5) < 100
    assert P.recommended(60, 1000.0).estimate(300, 20_000) == pytest.approx(1000 * rule.estimate(300, 20_000))


def test_failed_tasks_change_nothing(tmp_path):
    """Every solving task fails at its first attempt, in a session that lets tasks be tried twice."""
    code = """
import sys
sys.path[:0] = [{root!r}, {tests!r}]
from pyspark.sql import SparkSession
from cliquespark.operators import engine, kernel as K, partition as P
from cliquespark.session import ship
from test_kernel import md5_random
spark = ship(SparkSession.builder.master("local[4,2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "4").getOrCreate())
g = md5_random(80, 0.6)
want, runs = len(K.solve_local(g)), [engine.max_clique(g, spark, leaf=P.order_cap(30), store="file", fail_once=f) for f in (False, True)]
assert [r.omega for r in runs] == [want, want] and runs[0].pieces == runs[1].pieces and all(r.proved for r in runs)
print("same")
"""
    here = os.path.dirname(os.path.abspath(__file__))
    out = subprocess.run([sys.executable, "-c", code.format(root=os.path.dirname(here), tests=here)], capture_output=True, text=True, timeout=300)
    assert out.stdout.strip().endswith("same"), out.stderr[-2000:]


def test_stores(spark, tmp_path, random80):
    files = FileStore(str(tmp_path / "max"), 0)
    files.offer([1, 2, 3])
    files.offer([4, 5])
    assert files.get() == 3 and files.best() == [1, 2, 3]
    (tmp_path / "max" / "max-000009-dead").write_text("[1, 2")
    assert files.best() == [1, 2, 3]
    sock = SocketStore(FileStore(str(tmp_path / "sock"), 0))
    sock.offer([7, 8])
    sock.offer([1])
    assert sock.get() == 2 and sock.best() == [7, 8]
    sock.close()
    sock._link = None
    assert sock.get() == 2  # from the file
    # a retried task must not lose the clique that its first attempt offered and died with
    pieces = P.partition(random80, spark, leaf=P.order_cap(40)).pieces
    store = FileStore(str(tmp_path / "retry"), 0)
    size = len(K.solve_local(random80))
    found = solve.run(spark, random80, solve.scheduled(pieces, tasks=2), store).collect()
    again = solve.run(spark, random80, solve.scheduled(pieces, tasks=2), store).collect()
    assert max(r["size"] for r in found) == size == len(store.best()) and max(r["size"] for r in again) == 0
    assert solve.run(spark, random80, pieces, FixedStore(size)).agg(F.max("size")).head()[0] == 0


def test_builders(spark):
    for (n, d), (m, omega) in {(5, 3): (256, 4), (6, 3): (1344, 8), (6, 4): (704, 4)}.items():
        g = B.coding_graph(spark, n, d)
        assert g.edges.count() == m and engine.max_clique(g, spark, strategy="local").omega == omega
        assert engine.max_clique(B.coding_graph(spark, n, d, fix_zero=True), spark, strategy="local").omega == omega - 1
    ring = B.quantum_coding_graph(spark, B.ring(5), 5, 2)
    assert tuple(G.graph_stats(ring).head())[:2] == (16, 60) and engine.max_clique(ring, spark, strategy="local").omega == 5
    hops = spark.createDataFrame([("p", 1, 1), ("p", 2, 2), ("p", 3, 3), ("q", 1, 3), ("q", 2, 1)], "path string, pos int, hop long")
    assert sorted(map(tuple, B.path_conflict_graph(hops).edges.collect())) == [(1002, 3001), (2003, 3001)]
    kinds = spark.createDataFrame([("a", 1, "up"), ("a", 2, "peer"), ("a", 3, "down"), ("b", 1, "down"), ("b", 2, "up"), ("c", 1, "peer"), ("c", 2, "sibling"), ("c", 3, "peer")], "path string, pos int, kind string")
    assert dict(map(tuple, B.valley_free(kinds).collect())) == {"a": 1, "b": 0, "c": 0}
    tri = G.Graph.from_edges(spark.createDataFrame([(0, 1), (1, 2), (0, 2)], "src long, dst long"))
    edge = G.Graph.from_edges(spark.createDataFrame([(0, 1)], "src long, dst long"))
    assert engine.max_clique(B.correspondence_graph(tri, edge, 10), spark, strategy="local").omega == 2


def test_files(spark, tmp_path, nine):
    path = tmp_path / "g.col"
    path.write_text("c text\np edge 11 14\n" + "".join(f"e {a} {b}\n" for a, b in NINE))
    g = dimacs.read_dimacs(spark, str(path))
    assert g.vertices.count() == 11 and engine.max_clique(g, spark, strategy="local").members == [1, 2, 3, 4]
    split = spark.read.format("dimacs").option("split_bytes", 7).load(str(path))
    assert sorted(map(tuple, split.collect())) == sorted(NINE)
    dimacs.write_dimacs(nine, str(tmp_path / "out"))
    assert sum(line.startswith("e ") for p in os.listdir(tmp_path / "out") if p.startswith("part") for line in open(tmp_path / "out" / p)) == 14
    (tmp_path / "adj.txt").write_text("1: 2 3\n2: 3\n4:\n")
    assert dimacs.read_adjacency_list(spark, str(tmp_path / "adj.txt")).edges.count() == 3
    (tmp_path / "e.csv").write_text("src,dst\n1,2\n2,3\n")
    assert dimacs.read_edge_list(spark, str(tmp_path / "e.csv")).edges.count() == 2


def test_sql_functions(spark, nine):
    sql.register(spark)
    nine.edges.select(F.lit(1).cast("long").alias("g"), "src", "dst").createOrReplaceTempView("e")
    assert spark.sql("SELECT clique_omega(src, dst) FROM e GROUP BY g").head()[0] == 4
    row = spark.sql("SELECT * FROM max_clique_tvf(TABLE(e) PARTITION BY g)").head()
    assert (row.g, row.omega, row.members) == (1, 4, [1, 2, 3, 4])
    assert spark.sql("SELECT edges_color_bound(collect_list(struct(src, dst))) FROM e").head()[0] >= 4


def test_model_column(spark):
    grid = [(n, d / 10) for n in (50, 100, 400, 1000) for d in range(0, 11)]
    m = timemodel.EXAMPLE_MODEL
    for r in spark.createDataFrame(grid, "n int, d double").select("n", "d", m.predict_col(F.col("n"), F.col("d")).alias("s")).collect():
        assert r.s == pytest.approx(float(m.predict(r.n, r.d)), rel=1e-9)


def test_streams(spark, tmp_path):
    base = datetime.datetime(2024, 1, 1)
    rows = [(base + datetime.timedelta(seconds=s), u) for s, u in ((1, 1), (2, 2), (3, 3), (70, 1), (71, 2), (3000, 9))]
    late = [(base + datetime.timedelta(seconds=5), 4), (base + datetime.timedelta(seconds=6000), 9)]
    source = str(tmp_path / "events")
    spark.createDataFrame(rows, "ts timestamp, user_id long").coalesce(1).write.parquet(source)
    linked = spark.createDataFrame([(1, 2), (1, 3), (2, 3), (1, 4), (2, 4), (3, 4)], "src long, dst long")
    got: dict = {}

    def sink(df, _):
        for r in df.collect():
            got[r["window"]["start"]] = r["omega"]

    stream = spark.readStream.schema("ts timestamp, user_id long").option("maxFilesPerTrigger", 1).parquet(source)
    q = S.on_closed_windows(S.windowed_users(stream), linked, sink).start()
    q.processAllAvailable()
    spark.createDataFrame(late, "ts timestamp, user_id long").coalesce(1).write.mode("append").parquet(source)
    q.processAllAvailable()
    q.stop()
    assert sorted(got.values()) == [2, 3]  # user 4 came too late to make it 4

    edges = str(tmp_path / "edges")
    for k in range(0, len(NINE), 5):
        spark.createDataFrame([(1, a, b) for a, b in NINE[::-1][k: k + 5]], "g long, src long, dst long").coalesce(1).write.mode("append").parquet(edges)
    stream = spark.readStream.schema("g long, src long, dst long").option("maxFilesPerTrigger", 1).parquet(edges)
    q = S.incumbent_of_stream(stream).writeStream.outputMode("update").format("memory").queryName("rising").start()
    q.processAllAvailable()
    q.stop()
    sizes = [r[0] for r in spark.sql("SELECT omega FROM rising").collect()]
    assert max(sizes) == 4 and len(sizes) >= 2


def test_scaled_co_occurrence(spark, sf):
    # pairs of 7 items share 1, 2, ... orders: the least count that leaves two pairs in five, or half an edge a vertex, is taken
    pairs = list(itertools.combinations(range(7), 2))
    rows = [(1000 * k + i, v) for k, p in enumerate(pairs) for i in range(k + 1) for v in p]
    df = spark.createDataFrame(rows, "g long, v long")
    count = lambda **o: B.co_occurrence_graph_scaled(df, "g", "v", **o).edges.count()
    assert (count(), count(per_vertex=0.5), count(density=1.0), count(per_vertex=0)) == (8, 3, 21, 1)
    assert B.co_occurrence_graph_scaled(df.filter("v = 0"), "g", "v").edges.count() == 0
    duckdb = pytest.importorskip("duckdb")
    from cliquespark.plans import queries as Q

    scales = [sf] + [d for d in ("/root/testdata/sf0.1",) if os.path.isdir(d)]
    for d in scales:
        n, m, density = Q.QUERIES["graph_stats_supplier_scaled"](spark, d).head()
        db = duckdb.connect()
        db.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{d}/lineitem.parquet'")
        assert db.execute(Q.SQL["graph_stats_supplier_scaled"]).fetchall() == [(n, m, density)]
        assert n < m < 0.4 * n * (n - 1) / 2 + 1


def test_sweep_keeps_censored_runs(spark):
    runs = timemodel.training_sweep(spark, (40, 100, 150), (0.1, 0.6), (0,), max_nodes=300).cache()
    found = {(r.n, r.density): r for r in runs.collect()}
    assert len(found) == 6 and not found[40, 0.1].censored and found[100, 0.6].censored and found[150, 0.6].censored
    report = {r.split: r for r in timemodel.error_report(timemodel.EXAMPLE_MODEL, runs).collect()}
    for split in ("train", "test"):
        own = [r for r in found.values() if r.split == split]
        assert (report[split].runs, report[split].censored) == (sum(not r.censored for r in own), sum(r.censored for r in own))
    assert timemodel.evaluate_model(timemodel.EXAMPLE_MODEL, runs).filter("censored = (log_err is not null)").count() == 0
