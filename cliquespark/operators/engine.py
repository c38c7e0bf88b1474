"""End-to-end methods: one call from a graph to its maximum cliques and a report."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.storage import fresh_path, stored
from . import byvalue, kernel, solve
from .graph import Graph
from .incumbent import FileStore, NoStore, SocketStore
from .kernel import BitGraph
from .partition import LeafRule, PartitionResult, pack, partition, piece_row, recommended


@dataclass
class CliqueResult:
    omega: int
    members: list[int]
    proved: bool
    pieces: int = 0
    nodes: int = 0
    prunes: int = 0
    wall_sec: float = 0.0
    solve_sec: float = 0.0
    balance: float = 1.0  # largest over mean work of a piece
    results: DataFrame | None = field(default=None, repr=False)
    partition: PartitionResult | None = field(default=None, repr=False)

    def report(self) -> dict:
        return {k: getattr(self, k) for k in ("omega", "proved", "pieces", "nodes", "prunes", "wall_sec", "solve_sec", "balance")}


def _store(spark: SparkSession, kind: str):
    if kind == "none":
        return NoStore()
    files = FileStore(fresh_path(spark, "incumbent"))
    if kind == "file":
        return files
    if kind == "socket":
        return SocketStore(files, spark.conf.get("spark.driver.host", "127.0.0.1"))
    raise ValueError(f"unknown store {kind!r}")


def local_graph(graph: Graph | BitGraph) -> BitGraph:
    return graph if isinstance(graph, BitGraph) else graph.bit_graph()


def beyond(g: BitGraph, size: int) -> BitGraph:
    """The part of a graph in which every clique of more than size vertices lies: who has too few neighbours goes, again and again."""
    cand = byvalue.dense_enough(g.adj, size)
    if cand == g.everything:
        return g
    kept, adj = kernel.induced(g.adj, cand)
    return BitGraph([g.ids[v] for v in kept], adj)


def grown(spark: SparkSession, g: BitGraph, start: list[int]) -> list[int]:
    """The best clique grown from any vertex, each in turn by most common neighbours, or start: where graphs that are going to be cut begin."""
    return looked(spark, g, start)[0]


def looked(spark: SparkSession, g: BitGraph, start: list[int]) -> tuple[list[int], list[int]]:
    """grown(), and of every vertex the most vertices that a clique with it can have, by the colours of its neighbours.  A task grows from
    the vertices of the largest bounds first, so most bounds are beaten before it is their turn.  Of vertices that are joined to each other
    and have the same neighbours, one stands for all."""
    stands: dict[int, int] = {}
    of = [stands.setdefault(a | 1 << v, v) for v, a in enumerate(g.adj)]
    looks = list(stands.values())
    if 2 * g.m <= NEAR:
        bounds, best = _seen(g.adj, looks, len(start))
        return max(start, g.named(best), key=len), [bounds[v] for v in of]
    shared = spark.sparkContext.broadcast((g.adj, looks))

    def work(batches):
        import pandas as pd

        (adj, looks), best = shared.value, []
        for b in batches:
            bounds, grown_ = _seen(adj, [looks[int(k)] for k in b["id"]], max(len(start), len(best)))
            best = max(best, grown_, key=len)
            yield pd.DataFrame({"id": list(bounds), "bound": list(bounds.values()), "members": [best] * bool(bounds) + [[]] * (len(bounds) - 1)})

    found = spark.range(0, len(looks), 1, 4 * spark.sparkContext.defaultParallelism).select(F.col("id")).mapInPandas(work, "id long, bound long, members array<long>").toArrow()
    best = max(found.column("members").to_pylist(), key=lambda m: (len(m), m), default=[])
    bounds = dict(zip(found.column("id").to_pylist(), found.column("bound").to_pylist()))
    return max(start, g.named(best), key=len), [bounds[v] for v in of]


def _seen(adj: list[int], looks: list[int], known: int) -> tuple[dict[int, int], list[int]]:
    bounds, best = {v: 1 + kernel.color_bound(adj, adj[v]) for v in looks}, []
    for v in sorted(bounds, key=lambda v: (-bounds[v], v)):
        if bounds[v] <= max(known, len(best)):
            break
        best = max(best, kernel.grown_clique(adj, adj[v], v, max(known, len(best))), key=len)
    return bounds, best


def begun(spark: SparkSession | None, g: BitGraph, ties: bool = False) -> tuple[list[int], BitGraph]:
    """The warm start: the best clique that came with the graph or is grown from a few vertices and, where more than GROWN may be in a larger
    one, from each of them; and the part of the graph in which every larger clique lies (with ties: also every one as large)."""
    start = max(g.named(kernel.greedy_clique(g.adj, g.everything)), g.clique, key=len)
    left = beyond(g, len(start) - ties)
    if spark is None or left.n <= GROWN:
        return start, left
    start, bounds = looked(spark, left, start)
    floor = len(start) - ties
    while True:
        kept, adj = kernel.induced(left.adj, kernel.mask_of(v for v, b in enumerate(bounds) if b > floor))
        before, left = left.n, beyond(BitGraph([left.ids[v] for v in kept], adj), floor)
        if left.n > AGAIN or left.n > 0.9 * before or not left.n:
            break
        bounds = [1 + kernel.color_bound(left.adj, a) for a in left.adj]  # fewer neighbours, fewer colours
    return start, BitGraph([], []) if kernel.color_bound(left.adj, left.everything) <= floor else left


def max_clique(
    graph: Graph | BitGraph, spark: SparkSession, strategy: str = "balanced", leaf: LeafRule | None = None, store: str = "waves", solver: str = "cbs", order: str = "color", schedule: str = "bound_desc",
    warm_start: bool | list[int] = True, seed: int = 0, max_depth: int | None = None, solver_options: dict | None = None, fail_once: bool = False, **options,
) -> CliqueResult:
    """The maximum clique of a graph.

    Without further arguments: pieces cut by colours until the time model predicts a minute at most for each (recommended()).  A graph whose
    packed adjacency no executor can hold goes to max_clique_at_scale.

    strategy: 'balanced', 'one_depth', 'bisection', 'kway', 'clusters', 'master_worker', 'local'.
    store: 'waves' (default), 'socket', 'file', 'barrier' (a gang of tasks, all of which have to run at once) or 'none'.
    warm_start: False begins with nothing; a clique, as ids, is taken as found and none is grown.
    """
    began = time.perf_counter()
    if isinstance(graph, Graph) and graph.local_size() is None:
        return max_clique_at_scale(graph, leaf, solver, order)
    g = local_graph(graph)
    if not g.n and not isinstance(warm_start, list):
        return CliqueResult(0, [], True)
    if warm_start is True:
        start, g = begun(spark if strategy != "local" else None, g)
    else:
        start = sorted(warm_start or [])
        g = beyond(g, len(start))
    if not g.n:
        return CliqueResult(len(start), start, True, wall_sec=time.perf_counter() - began, results=spark.createDataFrame([], solve.RESULT))
    options_ = solver_options or {}
    if strategy == "local":
        found = kernel.SOLVERS[solver](g.adj, g.everything, len(start), **options_)
        members = g.named(found.best) if found.best is not None else start
        return CliqueResult(len(members), members, found.proved, 1, found.nodes, found.prunes, time.perf_counter() - began, found.seconds)
    if strategy == "master_worker":
        parts, pieces = None, master_worker_pieces(g, spark)
    else:
        parts = partition(g, spark, strategy, leaf, order, max_depth, seed, floor=len(start), **options)
        pieces = parts.pieces
    if store == "barrier":
        found = barrier_max(spark, g, pieces, max(1, min(GANG, spark.sparkContext.defaultParallelism)), start)
        return CliqueResult(len(found), found, True, pieces.count(), wall_sec=time.perf_counter() - began, partition=parts)
    if store == "waves" and strategy != "master_worker":
        found, members = solve.waves(spark, g, pieces, start, solver=solver, **options_)
        results = found[0]
        for f in found[1:]:
            results = results.unionByName(f)
    else:
        shared = _store(spark, "none" if store == "none" else "file" if store == "waves" else store)
        try:
            if start:
                shared.offer(start)
            dealt = pieces if strategy == "master_worker" else solve.scheduled(pieces, schedule)
            results = stored(solve.run(spark, g, dealt, shared, solver, fail_once=fail_once, **options_), "solved")
            top = results.agg(F.max_by("members", F.struct("size", "piece_id"))).head()[0] or []
            members = max(start, [int(v) for v in top], shared.best(), key=len)
        finally:
            shared.close()
    n, nodes, prunes, seconds, most, proved = results.agg(F.count("*"), F.sum("nodes"), F.sum("prunes"), F.sum("seconds"), F.max("nodes"), F.min("proved")).head()
    members = sorted(int(v) for v in members)
    balance = (most or 0) * n / nodes if nodes else 1.0
    return CliqueResult(len(members), members, bool(proved if proved is not None else True), n, int(nodes or 0), int(prunes or 0), time.perf_counter() - began, float(seconds or 0), balance, results, parts)


#: Graphs of more vertices grow a clique from every vertex before they are cut.
GROWN = 512
#: Search nodes times vertices that a graph may take before it is cut for all its cliques.
SEEN = 20_000_000
#: Entries of an adjacency up to which the driver counts the colours around each vertex itself.
NEAR = 1 << 18
#: Up to this many vertices left, the colours around each are counted anew, as long as a tenth of them goes.
AGAIN = 1024


def master_worker_pieces(g: BitGraph, spark: SparkSession) -> DataFrame:
    """The master/worker baseline: the graph goes to all workers, then one vertex after the other; a task per vertex, dealt out by Spark's own
    scheduler as executors come free.  A vertex's piece is its later neighbourhood by id."""
    shared = spark.sparkContext.broadcast(g.adj)

    def work(batches):
        import pandas as pd

        from .partition import COLUMNS

        adj = shared.value
        for b in batches:
            rows = [piece_row(adj, [int(v)], adj[int(v)] & ~((2 << int(v)) - 1), False, 1, None) for v in b["id"]]
            yield pd.DataFrame(rows, columns=COLUMNS)

    from .partition import PIECE

    return spark.range(0, g.n, 1, g.n).mapInPandas(work, PIECE)


def has_clique(graph: Graph | BitGraph, k: int, spark: SparkSession | None = None, leaf: LeafRule | None = None) -> bool:
    """Is there a clique of k vertices?  Pieces are searched from k - 1 up; the first success ends all searches and passes over the other pieces.
    Without a session, the search is local."""
    if k <= 0:
        return True
    if spark is not None and isinstance(graph, Graph) and graph.local_size() is None:
        return max_clique_at_scale(graph, leaf).omega >= k
    g = beyond(local_graph(graph), k - 1)
    if not g.n or len(kernel.greedy_clique(g.adj, g.everything)) >= k:
        return bool(g.n)
    if spark is None:
        return kernel.colour_bound_search(g.adj, g.everything, k - 1).best is not None
    pieces = solve.prune_pieces(partition(g, spark, "balanced", leaf, floor=k - 1).pieces, k - 1)
    if not pieces.head(1):
        return False
    store = FileStore(fresh_path(spark, "incumbent"))
    found = solve.run(spark, g, solve.scheduled(pieces), store, enough=k, floor=k - 1)
    return bool(found.agg(F.max("size")).head()[0] or 0) and len(store.best()) >= k


def all_maximum_cliques(graph: Graph | BitGraph, spark: SparkSession, leaf: LeafRule | None = None, strategy: str = "balanced") -> DataFrame:
    """(members): every maximum clique once, sorted.  Pieces of all cliques as large as the warm start are searched once, with ties: each for
    its largest ones, from one less than the largest found so far in any; of those, the largest stay."""
    g = local_graph(graph)
    if not g.m:
        return _cliques(spark, [[v] for v in g.ids])
    start, g = begun(spark, g, ties=True)
    floor = len(start) - 1
    pieces = partition(g, spark, strategy, leaf, floor=floor, short=SEEN // g.n if g.n <= AGAIN else 0).pieces
    store = FileStore(fresh_path(spark, "incumbent"))
    found = stored(solve.run(spark, g, solve.scheduled(solve.prune_pieces(pieces, floor)), store, keep_ties=True, floor=floor), "tied")
    omega = found.agg(F.max("size")).head()[0]
    return found.filter(F.col("size") == omega).select(F.array_sort("members").alias("members")).distinct()


def _cliques(spark: SparkSession, cliques: list[list[int]]) -> DataFrame:
    return spark.createDataFrame(pa.table({"members": pa.array(cliques, pa.list_(pa.int64()))}))


def canonical_maximum_clique(graph: Graph | BitGraph, spark: SparkSession, leaf: LeafRule | None = None) -> list[int]:
    """The lexicographically least maximum clique: the same whatever the order of the search."""
    row = all_maximum_cliques(graph, spark, leaf).agg(F.min("members")).head()
    return [int(v) for v in row[0] or []]


def max_correspondence_clique(first: Graph, second: Graph, width: int, spark: SparkSession, leaf: LeafRule | None = None) -> CliqueResult:
    """The maximum clique of sources.builders.correspondence_graph(first, second, width) with keep='edges', from its two factors.

    Two vertices (x, m) and (y, n) are joined when x-y and m-n both are edges, so a clique's first parts are different vertices and a clique
    of the first graph, its second parts one of the second: it has no more vertices than either's largest.  Largest cliques of both, paired
    off in any way, make one of that many.
    """
    began = time.perf_counter()
    found = [max_clique(g, spark, leaf=leaf) for g in (first, second)]
    members = sorted(x * width + m for x, m in zip(found[0].members, found[1].members))
    return CliqueResult(len(members), members, all(f.proved for f in found), *(sum(getattr(f, k) for f in found) for k in ("pieces", "nodes", "prunes")), wall_sec=time.perf_counter() - began, solve_sec=sum(f.solve_sec for f in found))


def max_clique_at_scale(graph: Graph, leaf: LeafRule | None = None, solver: str = "cbs", order: str = "color") -> CliqueResult:
    """The recommended method for graphs that fit no executor: pieces by value, cut again by colours until the leaf rule holds, solved in two
    waves by their bounds."""
    began = time.perf_counter()
    graph = graph.stored()
    one = [int(r[0]) for r in graph.vertices.agg(F.min("v")).collect() if r[0] is not None]  # a vertex is a clique, with edges or without
    pieces, best = byvalue.pieces_of(graph, leaf or recommended(), 1, order)
    best, results = max(one, best, key=len), None
    cut = pieces.agg(F.percentile_approx("bound", 0.98, 1000)).head()[0]
    for wave in () if cut is None else (F.col("bound") >= cut, F.col("bound") < cut):
        found = stored(byvalue.solved(pieces.filter(wave & (F.col("bound") > len(best))), len(best), solver), "solved")
        best = byvalue.best_of(found, "members", best)
        results = found if results is None else results.unionByName(found)
    if results is None:
        return CliqueResult(len(best), sorted(best), True, wall_sec=time.perf_counter() - began)
    n, nodes, prunes, seconds, most, proved = results.agg(F.count("*"), F.sum("nodes"), F.sum("prunes"), F.sum("seconds"), F.max("nodes"), F.min("proved")).head()
    return CliqueResult(len(best), sorted(best), bool(proved is None or proved), n, int(nodes or 0), int(prunes or 0), time.perf_counter() - began, float(seconds or 0), (most or 0) * n / nodes if nodes else 1.0, results)


#: Tasks of a barrier gang.
GANG = 2


def barrier_max(spark: SparkSession, g: BitGraph, pieces: DataFrame, gang: int = GANG, start: list[int] = ()) -> list[int]:
    """A gang of tasks that exchange their best after 1, 2, 4, ... pieces (an exchange takes Spark about a second); for clusters that can start
    the whole gang at once."""
    shared = spark.sparkContext.broadcast((g.ids, g.adj))
    start = list(start)

    def work(batches):
        import json

        import pandas as pd
        from pyspark import BarrierTaskContext

        from .partition import unpack

        ids, adj = shared.value
        gang_ = BarrierTaskContext.get()
        queue = [(list(map(int, p)), unpack(c), int(b)) for t in batches for p, c, b in zip(t["path"], t["cand"], t["bound"])]
        best = start
        rounds = max(int(x) for x in gang_.allGather(str(len(queue))))
        done, share = 0, 1
        while done < rounds:
            for path, cand, bound in queue[done: done + share]:
                if bound > len(best):
                    found = kernel.colour_bound_search(adj, cand, len(best), len(path))
                    if found.best is not None:
                        best = [ids[v] for v in [*path, *found.best]]
            best = max((json.loads(x) for x in gang_.allGather(json.dumps(best))), key=len)
            done, share = done + share, 2 * share
        yield pd.DataFrame({"members": [best]})

    found = pieces.select("path", "cand", "bound").repartition(gang).mapInPandas(work, "members array<long>", barrier=True)
    return sorted(int(v) for v in found.agg(F.max_by("members", F.size("members"))).head()[0] or [])


def complement_components(graph: BitGraph) -> list[int]:
    """Candidate sets of the complement's components: a maximum clique is one of each, joined; decisive for dense graphs."""
    left, out = graph.everything, []
    while left:
        seed = left & -left
        part, edge = seed, seed
        while edge:
            reach = 0
            for v in kernel.bits(edge):
                reach |= ~graph.adj[v] & left
            edge = reach & ~part
            part |= edge
        out.append(part)
        left &= ~part
    return out


def max_clique_dense(graph: Graph | BitGraph) -> list[int]:
    """Local: sum of the maximum cliques of the complement's components."""
    g = local_graph(graph)
    chosen: list[int] = []
    for part in complement_components(g):
        chosen += kernel.colour_bound_search(g.adj, part, 0).best or []
    return g.named(chosen)


__all__ = ["CliqueResult", "all_maximum_cliques", "barrier_max", "canonical_maximum_clique", "has_clique", "max_clique", "max_clique_at_scale", "max_clique_dense", "max_correspondence_clique", "pack"]
