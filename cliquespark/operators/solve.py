"""The solve stage: pieces in, one result row per piece out, with a shared incumbent."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import kernel
from .incumbent import FixedStore, NoStore
from .partition import unpack

NOTHING_BEATS = 1 << 40
RESULT = "piece_id long, size int, members array<long>, nodes long, prunes long, seconds double, proved boolean"
#: Results that a task holds before it hands them over.
RESULT_ROWS = 32
RESULT_COLUMNS = [c.split()[0] for c in RESULT.split(", ")]


def scheduled(pieces: DataFrame, schedule: str = "bound_desc", tasks: int | None = None) -> DataFrame:
    """Deal pieces out evenly by number (a hash partition would be merged by bytes, which say nothing of the work) and order each task's own."""
    tasks = tasks or 4 * pieces.sparkSession.sparkContext.defaultParallelism
    dealt = pieces.repartition(tasks)
    by = {"bound_desc": [F.desc("bound"), F.desc("est_sec"), "piece_id"], "est_desc": [F.desc("est_sec"), F.desc("n"), "piece_id"], "path": ["path"], "random": [F.xxhash64("piece_id")]}[schedule]
    return dealt.sortWithinPartitions(*by)


def prune_pieces(pieces: DataFrame, size: int) -> DataFrame:
    """Pieces that can still hold a clique of more than size vertices; the predicate reaches the scan of a stored piece table."""
    return pieces.filter(F.col("bound") > size)


def run(spark: SparkSession, graph: kernel.BitGraph, pieces: DataFrame, store=None, solver: str = "cbs", refresh_nodes: int = 5000, keep_ties: bool = False, fail_once: bool = False, enough: int | None = None, floor: int = 0, **options) -> DataFrame:
    """Solve every piece.  A row of size 0 says: nothing above the incumbent in here.

    floor: size to beat even while the store holds less.  enough: once the store holds a clique of so many vertices, searches end and pieces are passed over.

    keep_ties: one row per clique of the most vertices in a piece, where they are as many at least as those of the largest in the store.  fail_once: every task fails at its first attempt after its
    first piece, to show that retries change nothing.
    """
    store = store or NoStore()
    shared = spark.sparkContext.broadcast((graph.ids, graph.adj))
    search = kernel.SOLVERS[solver]

    def work(batches):
        from pyspark import TaskContext

        ids, adj = shared.value
        solved = 0
        sofar = (lambda: max(store.get() - 1, floor)) if keep_ties else (lambda: max(store.get(), floor))
        for b in batches:
            rows = []
            for key, path, raw, bound in zip(b["piece_id"], b["path"], b["cand"], b["bound"]):
                path = [int(v) for v in path]
                known = sofar()
                if bound <= known or enough is not None and known >= enough:
                    rows.append((key, 0, [], 0, 1, 0.0, True))
                    continue
                extra = dict(options)
                if solver in ("cbs", "recolor_swap"):
                    extra |= {"keep_ties": keep_ties, "refresh_nodes": refresh_nodes}
                    if keep_ties:
                        extra |= {"refresh": sofar}
                    else:
                        extra |= {"refresh": store.get if enough is None else lambda: NOTHING_BEATS if store.get() >= enough else 0, "improve": lambda q: store.offer([ids[v] for v in [*path, *q]])}
                found = search(adj, unpack(raw), known, len(path), **extra)
                cliques = found.ties if keep_ties else [found.best] if found.best is not None else []
                named = [sorted(ids[v] for v in [*path, *q]) for q in cliques]
                if named:
                    store.offer(named[0])
                for k, q in enumerate(named or [[]]):
                    rows.append((key, len(q), q, 0 if k else found.nodes, 0 if k else found.prunes, 0.0 if k else found.seconds, found.proved))
                solved += 1
                if len(rows) >= RESULT_ROWS:
                    yield pd.DataFrame(rows, columns=RESULT_COLUMNS)
                    rows = []
                if fail_once and TaskContext.get().attemptNumber() == 0:
                    raise RuntimeError("first attempt fails on purpose")
            yield pd.DataFrame(rows, columns=RESULT_COLUMNS)

    return pieces.select("piece_id", "path", "cand", "bound").mapInPandas(work, RESULT)


def waves(spark: SparkSession, graph: kernel.BitGraph, pieces: DataFrame, start: list[int], shares=(0.02, 0.2), solver: str = "cbs", **options) -> tuple[list[DataFrame], list[int]]:
    """Most promising pieces first: each wave is one job, the next one starts from its best and drops, relationally, what cannot beat it.

    Deterministic, and needs no connection between tasks.  Waves are cut by quantiles of the bound.
    """
    from ..plans.storage import stored

    best, out = list(start), []
    cuts = pieces.agg(F.percentile_approx("bound", [1 - s for s in shares], 1000)).head()[0]
    if cuts is None:  # no piece at all
        return [spark.createDataFrame([], RESULT)], best
    high = None
    for low in [*sorted(set(cuts), reverse=True), None]:
        part = prune_pieces(pieces, len(best))
        if high is not None:
            part = part.filter(F.col("bound") < high)
        if low is not None:
            part = part.filter(F.col("bound") >= low)
        high = low
        found = stored(run(spark, graph, scheduled(part), FixedStore(len(best)), solver, **options), "solved")
        out.append(found)
        top = found.agg(F.max_by("members", F.struct("size", "piece_id"))).head()[0]
        if top and len(top) > len(best):
            best = [int(v) for v in top]
    return out, best


def run_with_resplit(spark: SparkSession, graph: kernel.BitGraph, pieces: DataFrame, incumbent: int = 0, node_budget: int = 20_000, order: str = "color", rounds: int = 8) -> tuple[DataFrame, list[int]]:
    """Solve under a budget of search nodes; a piece that overruns it is peeled once more and its children go into the next round.

    Recovers from a time model that was wrong about a piece.  Returns all result rows and the best clique; the last round has no budget.
    """
    from ..plans.storage import stored
    from .partition import COLUMNS, PIECE, order_cap, peel, piece_row

    shared = spark.sparkContext.broadcast(graph.adj)
    out, best = None, []
    for k in range(rounds):
        size = max(incumbent, len(best))
        todo = prune_pieces(pieces, size)
        found = stored(run(spark, graph, scheduled(todo), FixedStore(size), budget=node_budget if k < rounds - 1 else None), "solved")
        top = found.agg(F.max_by("members", F.struct("size", "piece_id"))).head()[0] or []
        best = max(best, [int(v) for v in top], key=len)
        out = found if out is None else out.unionByName(found)
        late = found.filter(~F.col("proved")).select("piece_id").distinct()
        if not late.head(1):
            break

        def again(batches):
            for b in batches:
                rows = []
                for path, raw, n, depth in zip(b["path"], b["cand"], b["n"], b["depth"]):
                    for p, c, rest in peel(shared.value, unpack(raw), [int(v) for v in path], order_cap(max(1, int(n) // 2)), order):
                        rows.append(piece_row(shared.value, p, c, rest, depth + 1, None))
                yield pd.DataFrame(rows, columns=COLUMNS)

        pieces = stored(pieces.join(late, "piece_id", "left_semi").select("path", "cand", "n", "depth").mapInPandas(again, PIECE), "resplit")
    return out, best
