"""Pieces that bring their own adjacency: the recommended method for graphs that no executor can hold.

The first cut is relational: a vertex's piece is what comes after it by rising degree, so no piece has more than sqrt(2 m) vertices, and a
hub, which comes late, has a small one.  A piece's edges are the intersections of its members' own later lists with its own; no pair of
neighbours is ever a row.  From there a piece is one row with a packed adjacency, and cutting goes on as for broadcast graphs: by colours, until the
leaf rule holds.  Every row carries its number of colours as a bound and a greedy clique as a start, so most rows are never read again.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import hinted, stored
from . import kernel
from .graph import Graph
from .ordering import rank_keys
from .partition import CHUNK, LeafRule, peel
from .solve import RESULT_ROWS

PIECE = "path array<long>, ids array<long>, adj binary, is_rest boolean, n int, m long, est_sec double, bound int, clique array<long>"
COLUMNS = [c.split()[0] for c in PIECE.split(", ")]
RESULT = "path array<long>, size int, members array<long>, nodes long, prunes long, seconds double, proved boolean"


def packed(adj: list[int]) -> bytes:
    width = (len(adj) + 7) // 8
    return b"".join(a.to_bytes(width, "little") for a in adj)


def unpacked(n: int, raw: bytes) -> list[int]:
    width = (n + 7) // 8
    return [int.from_bytes(raw[k * width: (k + 1) * width], "little") for k in range(n)]


def piece(path: list[int], ids: list[int], adj: list[int], rest: bool, rule: LeafRule) -> tuple:
    everything = (1 << len(adj)) - 1
    n, m = kernel.size_of(adj, everything)
    found = [*path, *(ids[v] for v in kernel.greedy_clique(adj, everything, 1))]
    return path, ids, packed(adj), rest, n, m, rule.estimate(n, m), len(path) + kernel.color_bound(adj, everything), sorted(found)


def dense_enough(adj: list[int], least: int) -> int:
    """The vertices that are left when those of fewer than `least` neighbours go, again and again."""
    cand = (1 << len(adj)) - 1
    while True:
        low = kernel.mask_of(v for v in kernel.bits(cand) if (adj[v] & cand).bit_count() < least)
        if not low:
            return cand
        cand &= ~low


def later_lists(graph: Graph) -> DataFrame:
    """(v, later array<long>): the neighbours that come after v by rising degree, sorted; for vertices that have any."""
    rank = rank_keys(graph, "min_degree")
    both = graph.both.join(rank.select(F.col("v").alias("src"), F.col("rank").alias("p")), "src").join(rank.select(F.col("v").alias("dst"), F.col("rank").alias("q")), "dst")
    return both.filter("p < q").groupBy(F.col("src").alias("v")).agg(F.array_sort(F.collect_list("dst")).alias("later"))


def first_pieces(graph: Graph, rule: LeafRule, start: int = 1) -> DataFrame:
    """One piece per vertex that may begin a clique of more than `start` vertices."""
    lists = stored(later_lists(graph), "later")
    able = lists.filter(F.size("later") >= start)
    width = 16 + 8 * int(lists.agg(F.coalesce(F.avg(F.size("later")), F.lit(0))).head()[0])
    other = hinted(lists.select(F.col("v").alias("w"), F.col("later").alias("after")), width)
    ends = able.select("v", "later", F.explode("later").alias("w")).join(other, "w").select("v", "w", F.array_intersect("later", "after").alias("ends"))
    links = ends.filter(F.size("ends") > 0).groupBy("v").agg(F.collect_list(F.struct("w", "ends")).alias("links"))

    def pack(batches):
        for b in batches:
            rows = []
            for v, later, links in zip(b["v"], b["later"], b["links"]):
                ids = [int(w) for w in later]
                at = {w: k for k, w in enumerate(ids)}
                adj = [0] * len(ids)
                for link in links if links is not None else ():
                    a = at[int(link["w"])]
                    for w in link["ends"]:
                        adj[a] |= 1 << at[int(w)]
                        adj[at[int(w)]] |= 1 << a
                kept, inner = kernel.induced(adj, dense_enough(adj, start - 1))
                if len(kept) >= start:
                    rows.append(piece([int(v)], [ids[k] for k in kept], inner, False, rule))
                if len(rows) == CHUNK:
                    yield pd.DataFrame(rows, columns=COLUMNS)
                    rows = []
            yield pd.DataFrame(rows, columns=COLUMNS)

    tasks = 4 * graph.edges.sparkSession.sparkContext.defaultParallelism
    return able.join(links, "v", "left").repartition(tasks).mapInPandas(pack, PIECE)


def recut(pieces: DataFrame, rule: LeafRule, order: str = "color") -> DataFrame:
    """The children of every piece, cut by the order of its colours."""

    def work(batches):
        for b in batches:
            for path, ids, raw, n in zip(b["path"], b["ids"], b["adj"], b["n"]):
                path, ids, adj, rows = [int(v) for v in path], [int(v) for v in ids], unpacked(int(n), raw), []
                for p, own, rest in peel(adj, (1 << int(n)) - 1, [], rule, order):
                    kept, inner = kernel.induced(adj, own)
                    rows.append(piece([*path, *(ids[v] for v in p)], [ids[v] for v in kept], inner, rest, rule))
                    if len(rows) == CHUNK:
                        yield pd.DataFrame(rows, columns=COLUMNS)
                        rows = []
                yield pd.DataFrame(rows, columns=COLUMNS)

    return pieces.repartition(4 * pieces.sparkSession.sparkContext.defaultParallelism).mapInPandas(work, PIECE)


def best_of(pieces: DataFrame, column: str, best: list[int]) -> list[int]:
    """The longest of a column of cliques, or best."""
    top = pieces.agg(F.max_by(column, F.struct(F.size(column), F.col(column)))).head()[0] or []
    return max(best, [int(v) for v in top], key=len)


def pieces_of(graph: Graph, rule: LeafRule, start: int = 1, order: str = "color") -> tuple[DataFrame, list[int]]:
    """(pieces that the leaf rule leaves whole and that may beat the best clique seen on the way, that clique)."""
    front = stored(first_pieces(graph, rule, start), "by-value")
    leaves, best = None, best_of(front, "clique", [])
    while True:
        hopeful = front.filter(F.col("bound") > len(best))
        done = hopeful.filter(rule.leaf_col() | F.col("is_rest"))
        leaves = done if leaves is None else leaves.unionByName(done)
        open_ = hopeful.filter(~(rule.leaf_col() | F.col("is_rest")))
        if not open_.head(1):
            return leaves.filter(F.col("bound") > len(best)), best
        front = stored(recut(open_, rule, order), "by-value")
        best = best_of(front, "clique", best)


def solved(pieces: DataFrame, incumbent: int, solver: str = "cbs") -> DataFrame:
    """One row per piece; size 0: nothing above the incumbent in it."""

    def work(batches):
        for b in batches:
            rows = []
            for path, ids, raw, n in zip(b["path"], b["ids"], b["adj"], b["n"]):
                path, adj = [int(v) for v in path], unpacked(int(n), raw)
                found = kernel.SOLVERS[solver](adj, (1 << int(n)) - 1, incumbent, len(path))
                members = sorted([*path, *(int(ids[v]) for v in found.best)]) if found.best is not None else []
                rows.append((path, len(members), members, found.nodes, found.prunes, found.seconds, found.proved))
                if len(rows) == RESULT_ROWS:
                    yield pd.DataFrame(rows, columns=[c.split()[0] for c in RESULT.split(", ")])
                    rows = []
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in RESULT.split(", ")])

    dealt = pieces.repartition(4 * pieces.sparkSession.sparkContext.defaultParallelism).sortWithinPartitions(F.desc("bound"), F.desc("est_sec"), "path")
    return dealt.select("path", "ids", "adj", "n").mapInPandas(work, RESULT)
