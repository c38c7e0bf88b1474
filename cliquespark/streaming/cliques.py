"""Streams: co-activity graphs per closed window, and the rising incumbent of an insert-only stream of edges."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.sql import clique_omega
from ..operators.kernel import BitGraph, colour_bound_search


def windowed_users(events: DataFrame, width: str = "1 minute", late: str = "10 minutes", slide: str | None = None) -> DataFrame:
    """(window, user_id, n): who was active in which window; rows later than the watermark are dropped, closed windows are final."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(w.alias("window"), "user_id").agg(F.count("*").alias("n"))


def sessions(events: DataFrame, gap: str = "5 minutes", late: str = "10 minutes") -> DataFrame:
    """(window, user_id, n) by gaps of inactivity."""
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("window"), "user_id").agg(F.count("*").alias("n"))


def with_users(events: DataFrame, users: DataFrame) -> DataFrame:
    """Stream-static join: events with what a table knows of their users."""
    return events.join(users, "user_id", "left")


def cliques_of_windows(active: DataFrame, linked: DataFrame) -> DataFrame:
    """For each window of a batch of (window, user_id): the largest group of its users that are pairwise in linked(src, dst)."""
    a = active.select("window", F.col("user_id").alias("src"))
    b = active.select("window", F.col("user_id").alias("dst"))
    edges = a.join(b, "window").filter("src < dst").join(linked, ["src", "dst"], "left_semi")
    return edges.groupBy("window").agg(clique_omega("src", "dst").alias("omega"))


def on_closed_windows(stream: DataFrame, linked: DataFrame, sink: Callable[[DataFrame, int], None]):
    """Starts the query: append mode gives a window once it is closed, the batch then solves it."""
    return stream.writeStream.outputMode("append").foreachBatch(lambda df, epoch: sink(cliques_of_windows(df, linked), epoch))


def incumbent_of_stream(edges: DataFrame) -> DataFrame:
    """(g, omega, members) after each batch of edges(g, src, dst), in update mode: a new edge can only make cliques inside the common
    neighbourhood of its ends, so that alone is built and searched, from the incumbent less two.  A key's state is its edges, each once: they
    are the graph, so they grow with it."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        flat, best = (list(x) for x in state.get) if state.exists else ([], [])
        near: dict[int, set[int]] = {}
        for a, b in zip(flat[::2], flat[1::2]):
            near.setdefault(a, set()).add(b)
            near.setdefault(b, set()).add(a)
        rose = not best
        for pdf in batches:
            for a, b in zip(pdf["src"], pdf["dst"]):
                if pd.isna(a) or pd.isna(b) or a == b or int(b) in near.get(int(a), ()):
                    continue
                a, b = int(a), int(b)
                near.setdefault(a, set()).add(b)
                near.setdefault(b, set()).add(a)
                flat += [a, b]
                common = near[a] & near[b]
                if len(common) + 2 <= len(best):
                    continue
                g = BitGraph.from_edges([(u, w) for u in common for w in near[u] & common if u < w], common)
                found = colour_bound_search(g.adj, g.everything, len(best), 2)
                if found.best is not None:
                    best, rose = sorted([a, b, *g.named(found.best)]), True
        state.update((flat, best))
        if rose and best:
            yield pd.DataFrame({"g": [key[0]], "omega": [len(best)], "members": [best]})

    return edges.groupBy("g").applyInPandasWithState(step, "g long, omega int, members array<long>", "edges array<long>, best array<long>", "update", GroupStateTimeout.NoTimeout)
