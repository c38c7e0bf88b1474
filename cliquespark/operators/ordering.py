"""Vertex orders and colourings as tables, local (through the kernels) and distributed."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.storage import stored
from . import kernel
from .graph import Graph, degrees


#: Vertices that one task colours in a round, one after the other.
BLOCK = 4096


def _frame(graph: Graph, rows: list, ddl: str) -> DataFrame:
    return graph.edges.sparkSession.createDataFrame(rows, ddl)


def degree_order(graph: Graph) -> DataFrame:
    """(v, pos): each vertex has least degree among those up to it; ties by extension degree, then id.  Local graphs only."""
    g = graph.bit_graph()
    return _frame(graph, [(g.ids[v], k) for k, v in enumerate(graph.degree_ordered)], "v long, pos int")


def static_degree_order(graph: Graph) -> DataFrame:
    """(v, pos) by falling degree, ties by id.  A global rank of a vertex table; one row per vertex goes through one task."""
    return degrees(graph).select("v", (F.row_number().over(Window.orderBy(F.desc("degree"), "v")) - 1).alias("pos"))


def random_order(graph: Graph, seed: int = 0) -> DataFrame:
    """(v, pos) by md5('seed:v')."""
    key = F.md5(F.concat(F.lit(f"{seed}:"), F.col("v").cast("string")))
    return graph.vertices.select("v", (F.row_number().over(Window.orderBy(key, "v")) - 1).alias("pos"))


def id_order(graph: Graph) -> DataFrame:
    return graph.vertices.select("v", (F.row_number().over(Window.orderBy("v")) - 1).alias("pos"))


def rank_keys(graph: Graph, order: str = "static", seed: int = 0) -> DataFrame:
    """(v, rank): struct values that sort like the order, without any global sort; what distributed peeling needs."""
    if order == "static":
        return degrees(graph).select("v", F.struct((-F.col("degree")).alias("k"), F.col("v").alias("t")).alias("rank"))
    if order == "min_degree":
        return degrees(graph).select("v", F.struct(F.col("degree").alias("k"), F.col("v").alias("t")).alias("rank"))
    if order == "random":
        return graph.vertices.select("v", F.struct(F.xxhash64(F.lit(seed), "v").alias("k"), F.col("v").alias("t")).alias("rank"))
    if order == "id":
        return graph.vertices.select("v", F.struct(F.lit(0).cast("long").alias("k"), F.col("v").alias("t")).alias("rank"))
    raise ValueError(f"no distributed order {order!r}")


def degeneracy_levels(graph: Graph) -> DataFrame:
    """(v, level): rounds of removing all vertices of the least remaining degree; the distributed peel behind sparse inputs."""
    left, out, round_, core = graph.stored(), None, 0, 0
    while True:
        degree = stored(degrees(left), "degree")
        least = degree.agg(F.min("degree")).head()[0]
        if least is None:
            break
        core = max(core, least)
        gone = stored(degree.filter(F.col("degree") <= core).select("v", F.lit(round_).alias("level"), F.lit(core).alias("core")), "peeled")
        out = gone if out is None else out.unionByName(gone)
        edges = left.edges
        for end in ("src", "dst"):
            edges = edges.join(gone.select(F.col("v").alias(end)), end, "left_anti")
        left = Graph(left.vertices.join(gone, "v", "left_anti"), edges.select("src", "dst")).stored()
        round_ += 1
    return out if out is not None else _frame(graph, [], "v long, level int, core long")


def greedy_coloring(graph: Graph, tie: str = "pos") -> DataFrame:
    """(v, color, pos): greedy colours along the degree order, listed by falling colour."""
    g = graph.bit_graph()
    order = graph.degree_ordered
    color = kernel.greedy_colors(g.adj, order)
    listed = kernel.by_color(order, color, tie == "reverse_pos")
    return _frame(graph, [(g.ids[v], color[v], k) for k, v in enumerate(listed)], "v long, color int, pos int")


def trivial_coloring(graph: Graph) -> DataFrame:
    """Every vertex its own colour: no pruning power."""
    return id_order(graph).select("v", (F.col("pos") + 1).alias("color"), "pos")


def optimal_coloring(graph: Graph) -> DataFrame:
    """The fewest colours, for tiny graphs."""
    g = graph.bit_graph()
    color = kernel.optimal_colors(g.adj, kernel.degree_order(g.adj, g.everything))
    return _frame(graph, [(g.ids[v], c, k) for k, (v, c) in enumerate(sorted(color.items(), key=lambda x: (-x[1], x[0])))], "v long, color int, pos int")


def distributed_coloring(graph: Graph, order: DataFrame) -> DataFrame:
    """(v, color): the greedy colouring along order(v, pos), found by rounds.

    In a round all vertices take their colours that have none without colour before them, and one task goes through the first BLOCK of those
    left.  The result is that of the sequential procedure; rounds are the longest chain of falling positions at most, and n / BLOCK at most.
    """
    pos = stored(order.select("v", "pos"), "order")
    before = graph.both.join(pos.select(F.col("v").alias("src"), F.col("pos").alias("p")), "src").join(pos.select(F.col("v").alias("dst"), F.col("pos").alias("q")), "dst")
    before = stored(before.filter("q < p").select(F.col("src").alias("v"), F.col("dst").alias("u")), "before")
    done = stored(pos.join(before, "v", "left_anti").select("v", F.lit(1).alias("color")), "colored")
    total = pos.count()

    def paint(batches):
        import pandas as pd

        color: dict[int, int] = {}
        for b in batches:
            for v, used, waits in zip(b["v"], b["used"], b["waits"]):
                taken, c = {*map(int, used), *(color[int(u)] for u in waits)}, 1
                while c in taken:
                    c += 1
                color[int(v)] = c
            yield pd.DataFrame({"v": b["v"], "color": [color[int(v)] for v in b["v"]]})

    while done.count() < total:
        known = before.join(done.withColumnRenamed("v", "u"), "u", "left").groupBy("v").agg(F.collect_set("color").alias("used"), F.collect_list(F.when(F.col("color").isNull(), F.col("u"))).alias("waits"))
        known = stored(known.join(done, "v", "left_anti").join(pos, "v"), "uncolored")
        # what the first ones wait for comes before them, and is among them
        first = stored(known.orderBy("pos").limit(BLOCK).coalesce(1).sortWithinPartitions("pos").select("v", "used", "waits").mapInPandas(paint, "v long, color int"), "painted")
        ready = known.filter(F.size("waits") == 0).join(first, "v", "left_anti")
        free = F.array_min(F.array_except(F.sequence(F.lit(1), F.size("used") + 1), "used"))
        done = stored(done.unionByName(first).unionByName(ready.select("v", free.cast("int").alias("color"))), "colored")
    return done


def color_bound(coloring: DataFrame) -> DataFrame:
    return coloring.agg(F.coalesce(F.max("color"), F.lit(0)).alias("colors"))


def monochromatic_edges(graph: Graph, coloring: DataFrame) -> DataFrame:
    """Edges whose ends share a colour; empty for a valid colouring."""
    c = coloring.select("v", "color")
    return graph.edges.join(c.select(F.col("v").alias("src"), F.col("color").alias("a")), "src").join(c.select(F.col("v").alias("dst"), F.col("color").alias("b")), "dst").filter("a = b").select("src", "dst")
