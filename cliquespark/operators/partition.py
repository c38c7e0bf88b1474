"""Partitioners: a graph's cliques are those of its pieces, each prefixed by the piece's path.

A piece is a path of peeled vertices and a set of candidates (a bit set over the dense numbering of a broadcast adjacency), so a round ships
n / 8 bytes per piece, not its edges.  Rounds run as one job each over the pieces that are still too large, hand over as Parquet, and stop
when none is left, at max_depth, or when nothing shrinks.  For graphs that no executor can hold, one_depth_by_value peels with joins and
ships each neighbourhood with its own edges.
"""

from __future__ import annotations

from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.timemodel import RECOMMENDED_MODEL, TimeModel
from ..plans.storage import stored
from . import kernel, splitters
from .graph import Graph
from .kernel import BitGraph
from .ordering import rank_keys

PIECE = "piece_id long, path array<long>, cand binary, is_rest boolean, depth int, n int, m long, density double, est_sec double, bound int, stuck boolean"
COLUMNS = [c.split()[0] for c in PIECE.split(", ")]
#: Pieces that a task hands over at a time.
CHUNK = 256
#: Search nodes that a piece above the leaf rule may take before it is cut.
SHORT = 200


@dataclass(frozen=True)
class LeafRule:
    """A piece is a leaf when its order is at most `cap`, its predicted seconds at most `seconds`, whichever is set (both: either suffices)."""

    cap: int | None = None
    seconds: float | None = None
    model: TimeModel | None = None

    def __post_init__(self):
        if self.cap is None and (self.seconds is None or self.model is None):
            raise ValueError("a leaf rule needs a cap, or seconds with a model")

    def estimate(self, n: int, m: int) -> float:
        return float(self.model.predict(n, kernel.density(n, m))) if self.model else 0.0

    def leaf(self, n: int, m: int) -> bool:
        if n <= 1 or self.cap is not None and n <= self.cap:
            return True
        # below the model's domain a piece is never worth cutting; above it the model says nothing, and a piece is cut
        return self.seconds is not None and (n < self.model.domain[0] or n <= self.model.domain[1] and self.estimate(n, m) <= self.seconds)

    def leaf_col(self) -> Column:
        """The same over the columns n and est_sec of a piece table."""
        fits = F.col("n") <= max(1, self.cap or 1)
        if self.seconds is not None:
            fits = fits | (F.col("n") < self.model.domain[0]) | (~self.model.extrapolates(F.col("n")) & (F.col("est_sec") <= self.seconds))
        return fits


def time_bound(seconds: float, model: TimeModel) -> LeafRule:
    return LeafRule(seconds=seconds, model=model)


def node_bound(nodes: float, model: TimeModel) -> LeafRule:
    """As time_bound with a model fitted to search nodes instead of seconds: the same pieces on every machine."""
    return LeafRule(seconds=nodes, model=model)


def order_cap(cap: int) -> LeafRule:
    return LeafRule(cap=cap)


def recommended(seconds: float = 60.0, factor: float = 1.0) -> LeafRule:
    """A piece is cut until it is predicted to take a minute at most; factor: this machine's time over the reference machine's (calibrate)."""
    return time_bound(seconds, RECOMMENDED_MODEL.calibrated(factor))


@dataclass
class PartitionResult:
    pieces: DataFrame
    levels: DataFrame
    graph: BitGraph
    unfinished: int = 0


def pack(cand: int, n: int) -> bytes:
    """The bytes up to the last candidate, of n bits at most."""
    return cand.to_bytes((min(n, cand.bit_length()) + 7) // 8 or 1, "little")


def unpack(raw) -> int:
    return int.from_bytes(bytes(raw), "little")


def piece_row(adj: list[int], path: list[int], cand: int, rest: bool, depth: int, rule: LeafRule | None, bound: bool = True, stuck: bool = False) -> tuple:
    n, m = kernel.size_of(adj, cand)
    key = hash((tuple(path), cand, rest)) & ((1 << 63) - 1)
    colors = kernel.color_bound(adj, cand) if bound else n
    return (key, path, pack(cand, len(adj)), rest, depth, n, m, kernel.density(n, m), rule.estimate(n, m) if rule else 0.0, len(path) + colors, stuck)


def peel(adj: list[int], cand: int, path: list[int], rule: LeafRule, order: str, seed: int = 0, part: int = 0, parts: int = 1, listed: list[int] | None = None):
    """One split: neighbourhoods of peeled vertices in the graph that is left, until that graph is a leaf, and then that graph.

    Of `parts` ranges of the peel list, only the children of range `part` are made (what is left comes with the last): ranges of one split
    are work for as many tasks.  listed: the peel list, where it is known.
    """
    n, m = kernel.size_of(adj, cand)
    listed = listed if listed is not None else kernel.peel_order(adj, cand, order, seed)
    low, high = part * len(listed) // parts, (part + 1) * len(listed) // parts
    for k, v in enumerate(listed):
        if rule.leaf(n, m) or k >= high and part < parts - 1:
            break
        cand &= ~(1 << v)
        own = adj[v] & cand
        n, m = n - 1, m - own.bit_count()
        if k >= low:
            yield [*path, v], own, False
    if part == parts - 1:
        yield path, cand, True


def crossing(adj: list[int], left: int, right: int) -> int:
    """Vertices of both sides with a neighbour on the other."""
    out = 0
    for v in kernel.bits(left):
        if hit := adj[v] & right:
            out |= hit | 1 << v
    return out


def interior(adj: list[int], parts: list[int], how: str):
    """Inter-graphs that, with the parts, hold every clique: by a tree of pairwise unions, or each part against all before it."""
    if how == "prefix":
        before = parts[0]
        for p in parts[1:]:
            yield crossing(adj, before, p)
            before |= p
    elif how == "tree":
        while len(parts) > 1:
            for k in range(0, len(parts) - 1, 2):
                yield crossing(adj, parts[k], parts[k + 1])
            parts = [parts[k] | (parts[k + 1] if k + 1 < len(parts) else 0) for k in range(0, len(parts), 2)]
    else:
        raise ValueError(f"unknown interior {how!r}")


def cut(adj: list[int], cand: int, path: list[int], strategy: str, options: dict):
    """Children of one split by vertex sets; a strategy that finds a single part yields the piece itself, stuck."""
    vertices = list(kernel.bits(cand))
    a = kernel.matrix(adj, vertices)
    seed = options.get("seed", 0)
    if strategy == "bisection":
        label = splitters.BISECTORS[options.get("splitter", "swap")](a, seed=seed)
    elif strategy == "kway":
        label = splitters.KWAY[options.get("splitter", "spectral")](a, options.get("k", 16), seed)
    else:
        label = splitters.description_clusters(a, seed)
    groups: dict[int, int] = {}
    for v, g in zip(vertices, label):
        groups[int(g)] = groups.get(int(g), 0) | 1 << v
    parts = [groups[g] for g in sorted(groups)]
    if len(parts) < 2:
        yield path, cand, True
        return
    for p in parts:
        yield path, p, False
    how = "prefix" if strategy == "bisection" else options.get("interior", "prefix")
    for i in interior(adj, parts, how):
        yield path, i, False


def partition(
    graph: Graph | BitGraph, spark: SparkSession, strategy: str = "balanced", leaf: LeafRule | None = None, order: str = "color", max_depth: int | None = None, seed: int = 0, bound: bool = True, floor: int = 0, short: int = 0, **options,
) -> PartitionResult:
    """Pieces of a graph that executors can hold.

    strategy: 'balanced' peels again whatever is above the leaf rule; 'one_depth' peels once; 'bisection', 'kway' and 'clusters' split vertex
    sets and add inter-graphs.  order: 'color' (of each piece anew), 'degree', 'min_degree', 'static', 'random' or 'id'.  floor: pieces whose
    bound, or a search of SHORT nodes, says that they hold no clique of more vertices are dropped as they arise, and so never cut (0: all stay).  short: the
    whole graph is one piece if a search of so many nodes sees through it.
    """
    g = graph if isinstance(graph, BitGraph) else graph.bit_graph()
    rule = leaf or recommended()
    if strategy == "one_depth":
        max_depth = 1
    if max_depth is None:
        max_depth = 64 if strategy == "balanced" else 6
    shared = spark.sparkContext.broadcast(g.adj)
    peeling = strategy in ("balanced", "one_depth")

    whole = rule.leaf(g.n, g.m) or floor > 0 and bound and kernel.color_bound(g.adj, g.everything) <= floor
    whole = whole or short > 0 and peeling and kernel.colour_bound_search(g.adj, g.everything, floor, budget=short).proved
    # the first peel list is the longest to find and is every task's: found once
    first = spark.sparkContext.broadcast(kernel.peel_order(g.adj, g.everything, order, seed) if peeling and not whole else [])

    def look(path: list[int], cand: int) -> bool | None:
        """True: worth cutting or solving; None: nothing above the floor in it; False: not worth cutting, a short search sees through it."""
        if not bound or floor < 1:
            return True
        if len(path) + cand.bit_count() <= floor or len(path) + kernel.color_bound(shared.value, cand) <= floor:
            return None
        if rule.leaf(*kernel.size_of(shared.value, cand)):
            return True
        found = kernel.colour_bound_search(shared.value, cand, floor, len(path), budget=SHORT)
        return True if not found.proved else None if found.best is None else False

    def work(batches):
        adj = shared.value
        for b in batches:
            for path, raw, depth, part, parts in zip(b["path"], b["cand"], b["depth"], b["part"], b["parts"]):
                cand, path = unpack(raw), [int(v) for v in path]
                children = peel(adj, cand, path, rule, order, seed, int(part), int(parts), None if depth else first.value) if peeling else cut(adj, cand, path, strategy, {**options, "seed": seed})
                rows = []
                for p, c, rest in children:
                    worth = look(p, c)
                    if worth is None:
                        continue
                    closed = rest or worth is False
                    rows.append(piece_row(adj, p, c, closed, depth + 1, rule, bound, not peeling and closed))
                    if len(rows) == CHUNK:
                        yield pd.DataFrame(rows, columns=COLUMNS)
                        rows = []
                yield pd.DataFrame(rows, columns=COLUMNS)

    def open_(df: DataFrame) -> DataFrame:
        return df.withColumn("open", ~(F.col("is_rest" if peeling else "stuck") | rule.leaf_col()))

    root = piece_row(g.adj, [], g.everything, False, 0, rule, bound)
    front = spark.createDataFrame([root], PIECE)
    opened = int(not (whole if peeling else rule.leaf(g.n, g.m)))
    leaves = None if opened else front
    front = front.withColumn("open", F.lit(bool(opened)))
    tasks = 2 * spark.sparkContext.defaultParallelism
    levels, depth, done, unfinished = [], 0, 1 - opened, 0
    largest_leaf = g.n if done else 0
    while depth < max_depth and opened:
        # few pieces are peeled by several tasks each
        parts = -(-tasks // opened) if peeling else 1
        ranges = front.filter("open").select("path", "cand", "depth", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part"), F.lit(parts).alias("parts"))
        front = stored(open_(ranges.repartition(max(1, min(tasks, opened * parts))).mapInPandas(work, PIECE)), "pieces")
        depth += 1
        closed_now = front.filter("not open").drop("open")
        leaves = closed_now if leaves is None else leaves.unionByName(closed_now)
        closed, opened, a, b = front.agg(F.count(F.when(~F.col("open"), 1)), F.count(F.when(F.col("open"), 1)), F.coalesce(F.max(F.when(~F.col("open"), F.col("n"))), F.lit(0)), F.coalesce(F.max(F.when(F.col("open"), F.col("n"))), F.lit(0))).head()
        done, largest_leaf = done + closed, max(largest_leaf, a)
        levels.append((strategy, depth, done + opened, max(largest_leaf, b)))
        unfinished = opened
    if unfinished or leaves is None:
        rest = front.filter("open").drop("open")
        leaves = rest if leaves is None else leaves.unionByName(rest)
    if not levels:
        levels.append((strategy, 0, 1, g.n))
    return PartitionResult(leaves, spark.createDataFrame(levels, "strategy string, depth int, n_pieces long, max_order int"), g, unfinished)


def level_table(result: PartitionResult) -> DataFrame:
    return result.levels


# -- relational one-depth peel -------------------------------------------------------------------------------------------

def one_depth_by_value(graph: Graph, order: str = "static", seed: int = 0) -> DataFrame:
    """(v, n, m, later array<long>, links array<struct<a,b>>): the later neighbourhood of every vertex, shipped with its own edges.

    Later means after v in the order.  Edges inside a neighbourhood come from closing wedges with a join on both ends, so no vertex's
    neighbours are ever compared in one task; a hub's wedges are dealt out by their ends.
    """
    rank = rank_keys(graph, order, seed)
    both = graph.both.join(rank.select(F.col("v").alias("src"), F.col("rank").alias("p")), "src").join(rank.select(F.col("v").alias("dst"), F.col("rank").alias("q")), "dst")
    forward = stored(both.filter("p < q").select(F.col("src").alias("v"), F.col("dst").alias("w")), "forward")
    pairs = forward.withColumnRenamed("w", "a").join(forward.withColumnRenamed("w", "b"), "v").filter("a < b")
    links = pairs.join(graph.edges.select(F.col("src").alias("a"), F.col("dst").alias("b")), ["a", "b"], "left_semi")
    links = links.groupBy("v").agg(F.collect_list(F.struct("a", "b")).alias("links"), F.count("*").alias("m"))
    later = forward.groupBy("v").agg(F.array_sort(F.collect_list("w")).alias("later"))
    return (graph.vertices.join(later, "v", "left").join(links, "v", "left")
            .select("v", F.coalesce(F.size("later"), F.lit(0)).alias("n"), F.coalesce("m", F.lit(0)).cast("long").alias("m"), F.coalesce("later", F.array().cast("array<long>")).alias("later"), F.coalesce("links", F.array().cast("array<struct<a:long,b:long>>")).alias("links")))


def one_depth_counts(graph: Graph, cap: int, order: str = "static") -> DataFrame:
    """One row (n_pieces, max_order) of a one-depth peel with an order cap: neighbourhoods of all but the last `cap` vertices, and the rest."""
    rank = rank_keys(graph, order).orderBy("rank")
    n = graph.vertices.count()
    peeled = rank.limit(max(0, n - cap))
    both = graph.both.join(rank.select(F.col("v").alias("src"), F.col("rank").alias("p")), "src").join(rank.select(F.col("v").alias("dst"), F.col("rank").alias("q")), "dst").filter("p < q")
    sizes = peeled.select(F.col("v").alias("src")).join(both, "src", "left").groupBy("src").agg(F.count("dst").alias("n"))
    return sizes.agg((F.count("*") + 1).alias("n_pieces"), F.greatest(F.coalesce(F.max("n"), F.lit(0)), F.lit(min(n, cap))).alias("max_order"))
