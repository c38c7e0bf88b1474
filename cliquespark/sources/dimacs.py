"""Edge files: DIMACS text as a Python data source (read and write), delimited edge lists, adjacency lists, in-memory matrices."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..operators.graph import Graph


class DimacsSource(DataSource):
    """spark.read.format('dimacs').load(path): rows (src, dst) of the `e u v` lines of one file, in splits of whole lines.

    `p edge n m` is checked against n only by read_dimacs; `c` lines are skipped.
    """

    @classmethod
    def name(cls) -> str:
        return "dimacs"

    def schema(self) -> str:
        return "src long, dst long"

    def reader(self, schema) -> DataSourceReader:
        return DimacsReader(self.options)


class DimacsReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.split = options["path"], int(options.get("split_bytes", 32 << 20))

    def _open(self):
        from pyarrow import fs

        system, path = fs.FileSystem.from_uri(self.path if "://" in self.path else f"file://{self.path}")
        return system, path

    def partitions(self) -> list[InputPartition]:
        system, path = self._open()
        size = system.get_file_info(path).size or 0
        return [InputPartition((low, min(size, low + self.split))) for low in range(0, max(size, 1), self.split)]

    def read(self, partition: InputPartition) -> Iterator[tuple[int, int]]:
        low, high = partition.value
        system, path = self._open()
        with system.open_input_file(path) as f:
            f.seek(max(0, low - 1))
            data = f.read(high - max(0, low - 1))
            while data and not data.endswith(b"\n"):  # the line that crosses the end is this split's
                more = f.read(4096)
                if not more:
                    break
                cut = more.find(b"\n")
                data += more if cut < 0 else more[: cut + 1]
        if low:
            data = data[data.find(b"\n") + 1:] if b"\n" in data else b""
        for line in data.split(b"\n"):
            if line[:2] == b"e ":
                _, a, b = line.split()[:3]
                yield int(a), int(b)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(DimacsSource)


def read_dimacs(spark: SparkSession, path: str) -> Graph:
    """The graph of a DIMACS file, isolated vertices included."""
    register(spark)
    head = spark.read.text(path).filter(F.col("value").startswith("p ")).head()
    n = int(head[0].split()[2]) if head else 0
    return Graph.from_edges(spark.read.format("dimacs").load(path), vertices=spark.range(1, n + 1))


def write_dimacs(graph: Graph, path: str) -> None:
    """A folder of DIMACS parts; the problem line is in the first one.  Ids are written as they are."""
    n, m = graph.vertices.agg(F.coalesce(F.max("v"), F.lit(0))).head()[0], graph.edges.count()
    head = graph.edges.sparkSession.createDataFrame([(f"p edge {n} {m}",)], "value string").coalesce(1)
    head.unionByName(graph.edges.select(F.concat_ws(" ", F.lit("e"), "src", "dst").alias("value"))).write.mode("overwrite").text(path)


def read_edge_list(spark: SparkSession, path: str, sep: str = ",", header: bool = True) -> Graph:
    df = spark.read.csv(path, sep=sep, header=header, schema="src long, dst long")
    return Graph.from_edges(df)


def read_json_edges(spark: SparkSession, path: str) -> Graph:
    return Graph.from_edges(spark.read.schema("src long, dst long").json(path))


def read_adjacency_list(spark: SparkSession, path: str) -> Graph:
    """Lines 'v: a b c'."""
    line = spark.read.text(path).select(F.split("value", r":\s*").alias("p")).filter(F.size("p") == 2)
    rows = line.select(F.col("p")[0].cast("long").alias("src"), F.explode_outer(F.transform(F.filter(F.split(F.col("p")[1], r"\s+"), lambda x: x != ""), lambda x: x.cast("long"))).alias("dst"))
    return Graph.from_edges(rows.filter("dst is not null"), vertices=rows.select("src"))


def from_matrix(spark: SparkSession, matrix: np.ndarray) -> Graph:
    i, j = np.nonzero(np.triu(matrix | matrix.T, 1))
    rows = list(zip(i.tolist(), j.tolist()))
    return Graph(spark.range(len(matrix)).select(F.col("id").alias("v")), spark.createDataFrame(rows, "src long, dst long"))


def export_pieces(pieces: DataFrame, path: str) -> None:
    """Pieces partitioned by depth."""
    pieces.write.mode("overwrite").partitionBy("depth").parquet(path)
