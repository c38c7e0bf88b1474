"""Functions for SQL: clique_omega (grouped aggregate), color_bound (scalar) and max_clique_tvf (table function)."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import IntegerType

from ..operators.kernel import BitGraph, color_bound, solve_local


def _omega(src: pd.Series, dst: pd.Series) -> int:
    edges = [(a, b) for a, b in zip(src, dst) if a is not None and b is not None and a == a and b == b]
    return len(solve_local(BitGraph.from_edges(edges)))


def _colors(edges: pd.Series) -> pd.Series:
    def one(rows) -> int:
        g = BitGraph.from_edges([(e["src"], e["dst"]) for e in rows])
        return color_bound(g.adj, g.everything)

    return edges.map(lambda rows: one(rows) if rows is not None else 0)


#: Grouped aggregate over edges (src, dst): the order of the group's maximum clique, 0 without edges.
clique_omega = pandas_udf(_omega, IntegerType())
#: Scalar over array<struct<src,dst>>: number of greedy colours.
edges_color_bound = pandas_udf(_colors, IntegerType())


class MaxClique:
    """SELECT * FROM max_clique_tvf(TABLE(edges) PARTITION BY g): one row (g, omega, members) for each group of edges (g, src, dst)."""

    def __init__(self):
        self.group, self.edges = None, []

    def eval(self, row):
        self.group = row["g"]
        if row["src"] is not None and row["dst"] is not None:
            self.edges.append((row["src"], row["dst"]))

    def terminate(self):
        members = solve_local(BitGraph.from_edges(self.edges))
        yield self.group, len(members), members


def register(spark: SparkSession) -> None:
    spark.udf.register("clique_omega", clique_omega)
    spark.udf.register("edges_color_bound", edges_color_bound)
    spark.udtf.register("max_clique_tvf", udtf(MaxClique, returnType="g bigint, omega int, members array<bigint>"))


def best_of(size: str = "size", members: str = "members"):
    return F.max_by(members, size)
