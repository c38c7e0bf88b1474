"""The experiments, as functions that return tables; sizes fit a few cores, each has its paper-size parameters as arguments."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import timemodel
from ..operators import engine, graph as G, kernel, partition as P, solve
from ..operators.graph import Graph
from ..operators.incumbent import FixedStore
from ..operators.kernel import BitGraph
from ..sources import builders as B
from .storage import stored

CAP = 30
STRATEGIES = {
    "balanced": {}, "one_depth": {}, "bisection": {"max_depth": 3}, "bisection_spectral": {"strategy": "bisection", "splitter": "spectral", "max_depth": 2}, "kway_prefix": {"strategy": "kway", "k": 4, "max_depth": 2},
    "kway_tree": {"strategy": "kway", "k": 4, "interior": "tree", "max_depth": 2}, "kway_multilevel": {"strategy": "kway", "k": 4, "splitter": "multilevel", "max_depth": 2}, "clusters": {"max_depth": 2}, "master_worker": {"store": "file"}, "local": {},
}
ORDERS = ("color", "color_reverse_ties", "degree", "min_degree", "static", "random", "id")
STORES = ("waves", "socket", "file", "barrier", "none")
SOLVER_NAMES = ("cbs", "brute", "recolor_swap", "suffix_table")
REPORT = "omega int, proved boolean, pieces long, nodes long, prunes long, wall_sec double, solve_sec double, balance double"


def _table(spark: SparkSession, name: str, runs: list[tuple[str, engine.CliqueResult]]) -> DataFrame:
    rows = [(key, *(r.report()[c.split()[0]] for c in REPORT.split(", "))) for key, r in runs]
    return spark.createDataFrame(rows, f"{name} string, {REPORT}")


def strategies(spark: SparkSession, graph: Graph) -> DataFrame:
    g = engine.local_graph(graph)
    return _table(spark, "strategy", [(k, engine.max_clique(g, spark, **{"strategy": k, "leaf": P.order_cap(CAP), **o})) for k, o in STRATEGIES.items()])


def orders(spark: SparkSession, graph: Graph) -> DataFrame:
    """One answer from every order; all of them begin with the same clique and are cut from what may beat it."""
    g = engine.local_graph(graph)
    start, g = engine.begun(spark, g)
    return _table(spark, "ordering", [(k, engine.max_clique(g, spark, leaf=P.order_cap(CAP), order=k, warm_start=start)) for k in ORDERS])


def stores(spark: SparkSession, graph: Graph) -> DataFrame:
    g = engine.local_graph(graph)
    return _table(spark, "store", [(k, engine.max_clique(g, spark, leaf=P.order_cap(CAP), store=k)) for k in STORES])


def solvers(spark: SparkSession, graph: Graph) -> DataFrame:
    g = engine.local_graph(graph)
    return _table(spark, "solver", [(k, engine.max_clique(g, spark, leaf=P.order_cap(CAP), solver=k)) for k in SOLVER_NAMES])


def levels_of(spark: SparkSession, graphs: dict[float, Graph], strategy: str, leaf: P.LeafRule, max_depth: int | None = None, **options) -> DataFrame:
    out = None
    for density, g in graphs.items():
        one = P.partition(g, spark, strategy, leaf, max_depth=max_depth, bound=False, **options).levels.select(F.lit(density).alias("density"), "depth", "n_pieces", "max_order")
        out = one if out is None else out.unionByName(one)
    return out


def piece_counts_by_order(spark: SparkSession, graph: Graph, cap: int) -> DataFrame:
    """Number of final pieces and of the largest one, per order of peeling."""
    g, rows = engine.local_graph(graph), []
    for order in ("color", "degree", "min_degree", "static", "random"):
        last = P.partition(g, spark, "balanced", P.order_cap(cap), order, bound=False).levels.orderBy(F.desc("depth")).head()
        rows.append((order, last["depth"], last["n_pieces"], last["max_order"]))
    return spark.createDataFrame(rows, "ordering string, depth int, n_pieces long, max_order int")


def piece_nodes_by_order(spark: SparkSession, graph: Graph, cap: int = 100) -> DataFrame:
    """Work per piece, for each order used to cut."""
    g, out = engine.local_graph(graph), None
    for order in ("color", "random", "min_degree"):
        parts = P.partition(g, spark, "balanced", P.order_cap(cap), order)
        one = solve.run(spark, g, solve.scheduled(parts.pieces), FixedStore(0)).agg(F.count("*").alias("pieces"), F.percentile_approx("nodes", 0.5).alias("median_nodes"), F.percentile_approx("nodes", 0.9).alias("p90_nodes"), F.max("nodes").alias("max_nodes")).select(F.lit(order).alias("ordering"), "*")
        out = one if out is None else out.unionByName(one)
    return out


def inter_ratios(spark: SparkSession, densities, n: int) -> DataFrame:
    """Largest inter-graph over the whole graph, for bisection and both k-way forms."""
    rows = []
    for r in densities:
        g = engine.local_graph(B.random_graph(spark, n, r))
        for name, strategy, options, parts in (("bisection", "bisection", {}, 2), ("kway_prefix", "kway", {"k": 16}, 16), ("kway_tree", "kway", {"k": 16, "interior": "tree"}, 16)):
            children = list(P.cut(g.adj, g.everything, [], strategy, options))
            rows.append((name, float(r), max(c.bit_count() for _, c, _ in children[parts:]) / g.n, len(children)))
    return spark.createDataFrame(rows, "strategy string, density double, inter_ratio double, children int")


def uncovered_edges(spark: SparkSession, graph: Graph) -> DataFrame:
    """Edges that lie in no piece together with its path: none."""
    g = engine.local_graph(graph)
    pieces = P.partition(g, spark, "balanced", P.order_cap(CAP)).pieces.select("path", "cand").collect()
    covered: set[tuple[int, int]] = set()
    for p in pieces:
        whole = list(p.path) + list(kernel.bits(P.unpack(p.cand)))
        covered |= {(min(a, b), max(a, b)) for i, a in enumerate(whole) for b in whole[i + 1:] if g.adj[a] >> b & 1}
    missing = g.m - len(covered)
    return spark.createDataFrame([(missing,)], "uncovered_edges long")


def decisions(spark: SparkSession, graph: Graph, ks) -> DataFrame:
    """Is there a clique of k vertices, for each k?  Asked by halves: a yes holds for all below it, a no for all above."""
    g = engine.local_graph(graph)
    asked, low, high = sorted(set(ks)), 0, len(set(ks))
    while low < high:
        middle = (low + high) // 2
        if engine.has_clique(g, asked[middle], spark, P.order_cap(CAP)):
            low = middle + 1
        else:
            high = middle
    return spark.createDataFrame([(k, int(k in asked[:low])) for k in ks], "k int, yes int")


def extenders_of_first_edge(graph: Graph) -> DataFrame:
    """Vertices adjacent to both ends of the first edge; none where there is no edge (every vertex extends the empty clique)."""
    first = stored(graph.edges.orderBy("src", "dst").limit(1).select(F.explode(F.array("src", "dst")).alias("v")), "first")
    return G.extenders(graph, first) if first.head(1) else graph.vertices.limit(0)


def clique_per_group(spark: SparkSession, graph: Graph, groups: DataFrame) -> DataFrame:
    """(g, omega) of the subgraph inside each group, by the table function."""
    a = groups.toDF("src", "g").select("src", F.col("g").cast("long").alias("g"))
    b = groups.toDF("dst", "h").select("dst", F.col("h").cast("long").alias("h"))
    graph.edges.join(a, "src").join(b, "dst").filter("g = h").select("g", "src", "dst").createOrReplaceTempView("grouped_edges")
    return spark.sql("SELECT g, omega FROM max_clique_tvf(TABLE(grouped_edges) PARTITION BY g)")


def graph_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order, size, density and clique number of the workload graphs."""
    graphs = {
        "coding 7,3": B.coding_graph(spark, 7, 3), "quantum ring 9,3": B.quantum_coding_graph(spark, B.ring(9), 9, 3), "random 100/.9": B.random_graph(spark, 100, 0.9), "random 200/.5": B.random_graph(spark, 200, 0.5),
        "near .2": B.similarity_graph(B.read_table(spark, sf_dir, "embeddings", "vec_id", "embedding"), 0.2), "suppliers 25": B.supplier_graph(spark, sf_dir, 25),
        "suppliers scaled": B.supplier_graph_scaled(spark, sf_dir),
    }
    rows = []
    for name, g in graphs.items():
        b = engine.local_graph(g)
        r = engine.max_clique(b, spark, leaf=P.order_cap(150))
        rows.append((name, b.n, b.m, kernel.density(b.n, b.m), r.omega, r.proved))
    return spark.createDataFrame(rows, "graph string, n int, m long, density double, omega int, proved boolean")


def fitted_model(spark: SparkSession, sizes=(50, 100, 150, 200, 250, 300), densities=(0.1, 0.2, 0.3, 0.4, 0.5, 0.6), k: int = 2, seeds=(0, 1), split: bool = True):
    """(model, runs): fitted to the proved runs of multiples of 100, unless split is off; runs holds the censored ones too.  The paper-size
    sweep is sizes 100..1000 by 50, densities up to 0.93 - 0.0003 n and k = 4."""
    runs = stored(timemodel.training_sweep(spark, sizes, densities, seeds), "runs")
    train = (runs.filter("split = 'train'") if split else runs).filter("not censored").toPandas()
    return timemodel.fit_time_model(train["n"], train["density"], train["seconds"], k), runs


def time_model(spark: SparkSession) -> DataFrame:
    """Fit quality and held-out error of the running-time model, per degree, over proved runs; with the number of censored runs."""
    runs = stored(timemodel.training_sweep(spark, (100, 150, 200, 250, 300), (0.1, 0.2, 0.3, 0.4, 0.5, 0.6), (0, 1)), "runs")
    train = runs.filter("split = 'train' and not censored").toPandas()
    out = None
    for k, chi2, dof in timemodel.select_degree(train["n"], train["density"], train["seconds"], (1, 2, 3, 4)):
        model = timemodel.fit_time_model(train["n"], train["density"], train["seconds"], k)
        one = timemodel.error_report(model, runs)
        one = one.select(F.lit(k).alias("k"), F.lit((k + 1) ** 2 + 2).alias("parameters"), F.lit(chi2).alias("chi2"), F.lit(dof).alias("dof"), "*")
        out = one if out is None else out.unionByName(one)
    return out


def _fitted_on(runs: DataFrame, table: DataFrame) -> DataFrame:
    """table + how many runs its model was fitted to, and how many were censored."""
    return table.crossJoin(runs.agg(F.count_if(~F.col("censored")).alias("fit_runs"), F.count_if("censored").alias("fit_censored")))


def bound_sweep(spark: SparkSession, graph: Graph, bounds=(0.001, 0.01, 0.1, 1.0)) -> DataFrame:
    """Wall time, pieces and balance against the bound on a piece's predicted seconds."""
    g = engine.local_graph(graph)
    model, runs = fitted_model(spark, split=False)
    model.domain = (40, 1000)
    return _fitted_on(runs, _table(spark, "bound_sec", [(str(b), engine.max_clique(g, spark, leaf=P.time_bound(b, model), store="file")) for b in bounds]))


def ablations(spark: SparkSession, graph: Graph, cap: int = 120) -> DataFrame:
    """The recommended method, random order, no shared maximum; slowdown of each in nodes and in wall time."""
    g = engine.local_graph(graph)
    runs = [(name, engine.max_clique(g, spark, leaf=P.order_cap(cap), warm_start=False, **o)) for name, o in (("recommended", {"store": "file"}), ("random_order", {"store": "file", "order": "random"}), ("no_shared_max", {"store": "none"}))]
    base = runs[0][1]
    extra = spark.createDataFrame([(n, 100.0 * (r.wall_sec - base.wall_sec) / base.wall_sec, 100.0 * (r.nodes - base.nodes) / max(base.nodes, 1)) for n, r in runs], "variant string, slowdown_pct double, nodes_pct double")
    return _table(spark, "variant", runs).join(extra, "variant")


def dense_variants(spark: SparkSession, graph: Graph, cap: int = 90) -> DataFrame:
    """On a dense graph, without a warm start: the recommended method, random order, no shared maximum, one depth, master and worker; each
    one's search nodes and balance, and how many per cent more nodes than the recommended method it takes."""
    g = engine.local_graph(graph)
    variants = {"recommended": {}, "random_order": {"order": "random"}, "no_shared_max": {"store": "none"}, "one_depth": {"strategy": "one_depth"}, "master_worker": {"strategy": "master_worker"}}
    runs = [(name, engine.max_clique(g, spark, leaf=P.order_cap(cap), warm_start=False, **{"store": "file", **o})) for name, o in variants.items()]
    base = runs[0][1]
    extra = spark.createDataFrame([(n, 100.0 * (r.nodes - base.nodes) / max(base.nodes, 1)) for n, r in runs], "variant string, nodes_pct double")
    return _table(spark, "variant", runs).join(extra, "variant")


def depth_comparison(spark: SparkSession, graph: Graph, cap: int = 60) -> DataFrame:
    """One-depth, recommended and master/worker: nodes, balance, wall time."""
    g = engine.local_graph(graph)
    runs = [(n, engine.max_clique(g, spark, leaf=P.order_cap(cap), **o)) for n, o in (("one_depth", {"strategy": "one_depth", "store": "file"}), ("recommended", {"store": "file"}), ("master_worker", {"strategy": "master_worker", "store": "file"}))]
    return _table(spark, "variant", runs)


def solver_table(spark: SparkSession, graphs: list[Graph]) -> DataFrame:
    rows = []
    for k, graph in enumerate(graphs):
        g = engine.local_graph(graph)
        for name in ("cbs", "recolor_swap", "suffix_table"):
            f = kernel.SOLVERS[name](g.adj, g.everything, 0, budget=2_000_000)
            rows.append((k, g.n, kernel.density(g.n, g.m), name, len(f.best or []), f.nodes, f.prunes, f.seconds, f.proved))
    return spark.createDataFrame(rows, "graph int, n int, density double, solver string, omega int, nodes long, prunes long, seconds double, proved boolean")


def wrong_model(spark: SparkSession, graph: Graph) -> DataFrame:
    """Predictions off by a tenth or ten times change pieces and time, not the answer."""
    g = engine.local_graph(graph)
    model, runs = fitted_model(spark, split=False)
    model.domain = (40, 1000)
    return _fitted_on(runs, _table(spark, "factor", [(str(f), engine.max_clique(g, spark, leaf=P.time_bound(0.02, model.calibrated(f)), store="file")) for f in (0.1, 1.0, 10.0)]))


def resplit(spark: SparkSession, graph: Graph) -> DataFrame:
    """Uncut graph, small node budget: overrunning pieces are cut until all are proved; the answer is the local one."""
    g = engine.local_graph(graph)
    whole = P.partition(g, spark, "balanced", P.order_cap(g.n)).pieces
    found, best = solve.run_with_resplit(spark, g, whole, node_budget=50)
    left = found.groupBy("piece_id").agg(F.min("proved").alias("p")).filter("not p").count()
    return spark.createDataFrame([(len(best), int(left > 0))], "omega int, overran int")


def fault_tolerance(spark: SparkSession, graph: Graph) -> DataFrame:
    """A socket that dies before the run, with the file as the way out, changes neither the answer nor the pieces."""
    from ..operators.incumbent import FileStore, SocketStore
    from .storage import fresh_path

    g = engine.local_graph(graph)
    whole = engine.max_clique(g, spark, leaf=P.order_cap(CAP), store="socket", warm_start=False)
    parts = P.partition(g, spark, "balanced", P.order_cap(CAP))
    broken = SocketStore(FileStore(fresh_path(spark, "incumbent")))
    broken.close()
    found = stored(solve.run(spark, g, solve.scheduled(parts.pieces), broken), "solved")
    best = max((list(found.agg(F.max_by("members", "size")).head()[0] or []), broken.best()), key=len)
    return spark.createDataFrame([(int(len(best) == whole.omega), int(found.select("piece_id").distinct().count() == whole.pieces))], "same_omega int, same_pieces int")


def search_report(spark: SparkSession, graph: Graph) -> DataFrame:
    r = engine.max_clique(graph, spark, leaf=P.order_cap(CAP))
    return r.results.groupBy((F.col("size") > 0).alias("improved")).agg(F.count("*").alias("pieces"), F.sum("nodes").alias("nodes"), F.sum("prunes").alias("prunes"), F.min("proved").alias("proved"))


def piece_rollup(spark: SparkSession, graph: Graph) -> DataFrame:
    """Pieces by order of peeling and depth, with totals."""
    g, out = engine.local_graph(graph), None
    for order in ("color", "random"):
        one = P.partition(g, spark, "balanced", P.order_cap(CAP), order).pieces.select(F.lit(order).alias("ordering"), "depth", "n", "est_sec")
        out = one if out is None else out.unionByName(one)
    return out.rollup("ordering", "depth").agg(F.count("*").alias("n_pieces"), F.max("n").alias("max_order"))


def scalability(make_session, cores=(1, 2, 4), n: int = 200, density: float = 0.75, cap: int = 110) -> list[tuple[int, float]]:
    """(cores, seconds) of the recommended method, by cutting and solving alone; make_session(cores) gives a session of that many cores.  The
    first run of a session starts its workers and is not counted."""
    out = []
    for c in cores:
        spark = make_session(c)
        engine.max_clique(BitGraph.from_edges([(0, 1)] * 1, range(60)), spark, leaf=P.order_cap(5))
        g = engine.local_graph(B.random_graph(spark, n, density))
        began = time.perf_counter()
        engine.max_clique(g, spark, leaf=P.order_cap(cap), store="file")
        out.append((c, round(time.perf_counter() - began, 2)))
        spark.stop()
    return out


__all__ = ["BitGraph"]
