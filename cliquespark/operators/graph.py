"""Graph primitives over two DataFrames: vertices(v) and edges(src, dst) with src < dst, distinct, no loops."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.storage import fresh_path, hinted, stored
from . import kernel
from .kernel import BitGraph

#: Bits of one of Spark's bitmaps.
BITMAP = 32768
#: A packed adjacency matrix of n vertices has n * n / 8 bytes; up to this size it is held by every executor.
LOCAL_BYTES = 512 << 20


@dataclass
class Graph:
    vertices: DataFrame
    edges: DataFrame

    @classmethod
    def from_edges(cls, df: DataFrame, src: str = "src", dst: str = "dst", vertices: DataFrame | None = None) -> Graph:
        """The canonical graph of an edge table: nulls and loops go (a loop's vertex stays), directions and repeats are merged."""
        a, b = F.col(src).cast("long"), F.col(dst).cast("long")
        pairs = df.select(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst"), a.isNotNull().alias("ok_a"), b.isNotNull().alias("ok_b"))
        edges = pairs.filter("ok_a and ok_b and src < dst").select("src", "dst").distinct()
        ends = pairs.filter("ok_a and ok_b").select(F.explode(F.array("src", "dst")).alias("v"))
        if vertices is not None:
            ends = ends.unionByName(vertices.select(F.col(vertices.columns[0]).cast("long").alias("v")).filter("v is not null"))
        return cls(ends.distinct(), edges)

    def stored(self) -> Graph:
        return Graph(stored(self.vertices, "vertices"), stored(self.edges, "edges"))

    @property
    def both(self) -> DataFrame:
        """Every edge in both directions."""
        return self.edges.select(F.explode(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))).alias("e")).select("e.src", "e.dst")

    @cached_property
    def degree_ordered(self) -> list[int]:
        """kernel.degree_order of the packed adjacency, found once."""
        g = self.bit_graph()
        return kernel.degree_order(g.adj, g.everything)

    def local_size(self) -> int | None:
        """The number of vertices, if a packed adjacency of them fits LOCAL_BYTES; they are read once and kept."""
        most = math.isqrt(8 * LOCAL_BYTES)
        if "ids" not in self.__dict__:
            ids = np.asarray(self.vertices.select("v").distinct().limit(most + 1).toArrow().column("v"))
            if len(ids) > most:
                return None
            self.ids = np.sort(ids)
        return len(self.ids) if len(self.ids) <= most else None

    def bit_graph(self) -> BitGraph:
        """The packed adjacency on the driver, for graphs that fit LOCAL_BYTES; larger ones have to be cut first.  It is read once and kept.

        Rows are packed where the edges are: the driver gets bitmaps, of n * n / 8 bytes in all (4 kB a vertex at least), and never an edge.
        """
        if self.local_size() is None:
            raise ValueError(f"too many vertices for a packed adjacency of {LOCAL_BYTES} bytes; cut it with one_depth_by_value")
        return self._packed

    @cached_property
    def _packed(self) -> BitGraph:
        ids = self.ids
        index = self.edges.sparkSession.createDataFrame(pa.table({"v": pa.array(ids, pa.int64()), "at": pa.array(np.arange(1, len(ids) + 1))}))
        row, column = (F.broadcast(index.select(F.col("v").alias(end), F.col("at").alias(at))) for end, at in (("src", "row"), ("dst", "column")))
        packed = self.both.join(row, "src").join(column, "dst").groupBy("row", F.bitmap_bucket_number("column").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("column")).alias("bits"))
        adj = [0] * len(ids)
        for b in packed.toArrow().to_batches():
            for v, bucket, raw in zip(b.column("row").to_pylist(), b.column("bucket").to_pylist(), b.column("bits")):
                adj[v - 1] |= int.from_bytes(raw.as_py(), "little") << BITMAP * (bucket - 1)
        return BitGraph(ids.tolist(), adj)


def index_vertices(df: DataFrame, src: str, dst: str) -> tuple[Graph, DataFrame]:
    """A graph over dense ids 0..n-1 and the dictionary (v, name), for outside ids of any type; ids follow the order of the names.

    Ranks are found without a global window: names are range-partitioned and sorted, each partition numbers its own, and the partitions'
    counts (one row each) shift them.
    """
    spark = df.sparkSession
    pairs = df.select(F.col(src).alias("a"), F.col(dst).alias("b")).filter("a is not null and b is not null")
    names = pairs.select(F.explode(F.array("a", "b")).alias("name")).distinct()
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    ranked = names.repartitionByRange(parts, "name").sortWithinPartitions("name").select("name", F.monotonically_increasing_id().alias("g"))
    ranked = stored(ranked.select("name", F.shiftright("g", 33).alias("part"), F.col("g").bitwiseAND((1 << 33) - 1).alias("nth")), "names")
    counts = sorted(ranked.groupBy("part").count().collect())
    shift, total = [], 0
    for part, n in counts:
        shift.append((part, total))
        total += n
    shift = spark.createDataFrame(shift, "part long, shift long")
    book = ranked.join(F.broadcast(shift), "part").select((F.col("nth") + F.col("shift")).alias("v"), "name")
    a, b = book.select(F.col("v").alias("src"), F.col("name").alias("a")), book.select(F.col("v").alias("dst"), F.col("name").alias("b"))
    return Graph.from_edges(pairs.join(a, "a").join(b, "b").select("src", "dst"), vertices=book.select("v")), book


def validate_graph(graph: Graph) -> DataFrame:
    """Counts of what a canonical graph must not have: nulls, loops, wrong directions, repeats, ends that are no vertices."""
    e = graph.edges
    ends = e.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    repeats = e.groupBy("src", "dst").count().filter("count > 1")
    return e.agg(
        F.count(F.when(F.col("src").isNull() | F.col("dst").isNull(), 1)).alias("nulls"), F.count(F.when(F.col("src") == F.col("dst"), 1)).alias("loops"), F.count(F.when(F.col("src") > F.col("dst"), 1)).alias("turned"),
    ).crossJoin(repeats.agg(F.count("*").alias("repeats"))).crossJoin(ends.join(graph.vertices, "v", "left_anti").agg(F.count("*").alias("strays")))


def graph_stats(graph: Graph) -> DataFrame:
    """One row: n, m, density (0 for fewer than two vertices)."""
    n, m = F.col("n").cast("double"), F.col("m").cast("double")
    return (graph.vertices.agg(F.count("*").alias("n")).crossJoin(graph.edges.agg(F.count("*").alias("m")))
            .withColumn("density", F.when(F.col("n") > 1, 2 * m / (n * (n - 1))).otherwise(0.0)))


def degrees(graph: Graph) -> DataFrame:
    """(v, degree), zeros included."""
    found = graph.edges.select(F.explode(F.array("src", "dst")).alias("v")).groupBy("v").agg(F.count("*").alias("degree"))
    return graph.vertices.join(found, "v", "left").select("v", F.coalesce("degree", F.lit(0)).cast("long").alias("degree"))


def extension_degrees(graph: Graph) -> DataFrame:
    """(v, ext_degree): the sum of the neighbours' degrees."""
    degree = degrees(graph)
    found = graph.both.join(degree.withColumnRenamed("v", "dst"), "dst").groupBy(F.col("src").alias("v")).agg(F.sum("degree").alias("ext_degree"))
    return graph.vertices.join(found, "v", "left").select("v", F.coalesce("ext_degree", F.lit(0)).cast("long").alias("ext_degree"))


def induced(graph: Graph, verts: DataFrame) -> Graph:
    """The subgraph on the vertices of graph that are in verts(v)."""
    keep = graph.vertices.join(verts.select("v").distinct(), "v", "left_semi")
    return Graph(keep, _inside(graph.edges, keep))


def _inside(edges: DataFrame, keep: DataFrame) -> DataFrame:
    for end in ("src", "dst"):
        edges = edges.join(keep.withColumnRenamed("v", end), end, "left_semi")
    return edges.select("src", "dst")


def neighbourhood(graph: Graph, v: int) -> Graph:
    """The graph induced by the neighbours of v (v itself is not in it)."""
    return induced(graph, graph.both.filter(F.col("src") == v).select(F.col("dst").alias("v")))


def without(graph: Graph, verts: DataFrame) -> Graph:
    gone = verts.select("v").distinct()
    edges = graph.edges
    for end in ("src", "dst"):
        edges = edges.join(gone.withColumnRenamed("v", end), end, "left_anti")
    return Graph(graph.vertices.join(gone, "v", "left_anti"), edges.select("src", "dst"))


def inter_graph(graph: Graph, first: DataFrame, second: DataFrame) -> Graph:
    """Vertices of either side that have a neighbour on the other, with all edges of graph among them; the sides must not overlap."""
    side = first.select("v", F.lit(0).alias("side")).unionByName(second.select("v", F.lit(1).alias("side")))
    ends = graph.edges.join(side.select(F.col("v").alias("src"), F.col("side").alias("a")), "src").join(side.select(F.col("v").alias("dst"), F.col("side").alias("b")), "dst")
    crossing = ends.filter("a <> b").select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    return induced(graph, crossing)


def add_vertex(graph: Graph, verts: DataFrame, v: int) -> Graph:
    """The subgraph on verts and v."""
    return induced(graph, verts.select("v").unionByName(verts.sparkSession.createDataFrame([(v,)], "v long")))


def complement(graph: Graph) -> Graph:
    """Edges where there are none.  Its size is quadratic by definition, so the vertices must fit a checked broadcast."""
    v = graph.vertices
    pairs = v.select(F.col("v").alias("src")).join(hinted(v.select(F.col("v").alias("dst")), 8), F.col("src") < F.col("dst"))
    return Graph(v, pairs.join(graph.edges, ["src", "dst"], "left_anti"))


def missing_pairs(graph: Graph, members: DataFrame) -> DataFrame:
    """Pairs of members(v) that are not adjacent; empty for a clique.  Quadratic in the members, of which a clique has few."""
    m = members.select("v").distinct()
    pairs = m.select(F.col("v").alias("src")).join(hinted(m.select(F.col("v").alias("dst")), 8), F.col("src") < F.col("dst"))
    return pairs.join(graph.edges, ["src", "dst"], "left_anti")


def members_frame(spark: SparkSession, members) -> DataFrame:
    return spark.createDataFrame([(int(v),) for v in members], "v long")


def is_clique(graph: Graph, members) -> bool:
    frame = members_frame(graph.edges.sparkSession, members)
    return not frame.join(graph.vertices, "v", "left_anti").head(1) and not missing_pairs(graph, frame).head(1)


def extenders(graph: Graph, members: DataFrame) -> DataFrame:
    """Vertices adjacent to all members: what a maximal clique has none of."""
    size = members.select("v").distinct().count()
    near = graph.both.join(hinted(members.select(F.col("v").alias("src")).distinct(), 8), "src").groupBy(F.col("dst").alias("v")).agg(F.count("*").alias("n"))
    return (near.filter(F.col("n") == size).select("v") if size else graph.vertices).join(members.select("v"), "v", "left_anti")


def is_maximal(graph: Graph, members) -> bool:
    return is_clique(graph, members) and not extenders(graph, members_frame(graph.edges.sparkSession, members)).head(1)


def core_filter(graph: Graph, k: int) -> Graph:
    """The k-core: drops vertices of degree below k until none is left; a clique of k + 1 vertices survives it."""
    graph = graph.stored()
    while True:
        low = stored(degrees(graph).filter(F.col("degree") < k).select("v"), "low")
        if not low.head(1):
            return graph
        graph = without(graph, low).stored()


def edge_file(graph: Graph, path: str | None = None, buckets: int = 0, table: str | None = None) -> str:
    """Edges as a durable table; with buckets, sorted and bucketed by src so that joins on it need no shuffle."""
    if buckets and table:
        graph.edges.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").saveAsTable(table)
        return table
    path = path or fresh_path(graph.edges.sparkSession, "edges")
    graph.edges.write.mode("overwrite").parquet(path)
    return path


def local_column(c: Column) -> Column:
    """Members as sorted text, for results that are compared by value."""
    return F.array_join(F.array_sort(c), ",")
