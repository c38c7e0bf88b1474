"""Co-occurrence graphs: vertices joined when they share groups.  Packed from the groups' lists, without a row for a pair or an edge."""

from __future__ import annotations

from collections.abc import Callable
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .graph import Graph
from .kernel import BitGraph

#: Pairs of vertices that a block of rows of the adjacency has at most (one row at least).
CELLS = 1 << 22
#: Items of a group whose pairs are listed; a larger group goes as a bitmap to each block that it has items in.
LISTED = 1024
#: Pairs that a task lists at a time, and pairs that it hands over in a row.
PAIRS, HANDED = 1 << 20, 1 << 12
#: Types of groups that Arrow compares as Spark does.
PLAIN = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.DateType, T.TimestampType, T.TimestampNTZType, T.StringType, T.BinaryType)


class GroupGraph(Graph):
    """Vertices v of rows (g, v), neither null, joined when they are together in `least` groups; edges are found when they are asked for."""

    def __init__(self, rows: DataFrame, least: int, edges: Callable[[], DataFrame]):
        self.rows, self.least, self.find_edges = rows, least, edges
        self.vertices = rows.select("v").distinct()

    @cached_property
    def edges(self) -> DataFrame:
        return self.find_edges()

    @cached_property
    def _packed(self) -> BitGraph:
        kind = self.rows.schema["g"].dataType
        if not len(self.ids):
            return BitGraph([], [])
        if self.least < 1 or not isinstance(kind, PLAIN) or isinstance(kind, T.StringType) and kind != T.StringType():
            return super()._packed
        adj, clique = packed(self.rows, self.ids, self.least)
        return BitGraph(self.ids.tolist(), adj, clique)


def packed(rows: DataFrame, ids: np.ndarray, least: int, tasks: int | None = None) -> tuple[list[int], list[int]]:
    """The adjacency of the vertices ids, ascending; and, where one shared group joins, the largest group, a clique.

    One shuffle by group, one by block of the adjacency's rows: tasks hand over numbers of pairs, some thousand in a row, and a block counts
    its own.  The largest group of each task goes to a block of its own.
    """
    sc = rows.sparkSession.sparkContext
    n, tasks = len(ids), tasks or 2 * sc.defaultParallelism
    high = max(1, min(-(-n // tasks), CELLS // n))
    blocks = -(-n // high)
    known = sc.broadcast(ids)

    def deal(batches):
        out, waiting, largest = [], 0, np.zeros(0, np.int64)
        for at, size in _lists(batches, known.value):
            if least == 1 and len(size) and size.max() > len(largest):
                k = int(size.argmax())
                largest = at[size[:k].sum():][:size[k]]
            for k in np.flatnonzero(size > LISTED):
                own = at[size[:k].sum():][:size[k]]
                yield from _handed((int(b), True, _bitmap(own, n)) for b in np.unique(own // high))
            small = np.repeat(size <= LISTED, size)
            for codes in _codes(at[small], size[size <= LISTED], n):
                out, waiting = [*out, codes], waiting + len(codes)
                if waiting >= PAIRS:
                    yield from _handed(_by_block(np.concatenate(out), n * high))
                    out, waiting = [], 0
        if out:
            yield from _handed(_by_block(np.concatenate(out), n * high))
        if len(largest):
            yield from _handed([(blocks, True, _bitmap(largest, n))])

    def count(batches):
        block, cells = None, None
        for b in batches:
            for key, crowd, raw in zip(b.column("block").to_pylist(), b.column("crowd").to_pylist(), b.column("pairs")):
                if key != block:
                    yield from _rows_of(block, cells, high)
                    block, cells = key, _Largest() if key == blocks else _Cells(min(high, n - key * high), n, key * high, least)
                (cells.add_group if crowd else cells.add)(raw.as_buffer())
        yield from _rows_of(block, cells, high)

    dealt = rows.repartition("g").sortWithinPartitions("g").mapInArrow(deal, "block int, crowd boolean, pairs binary")
    found = dealt.repartitionById(tasks, F.col("block")).sortWithinPartitions("block").mapInArrow(count, "v long, bits binary").toArrow()
    adj, clique = [0] * n, 0
    for b in found.to_batches():
        for v, raw in zip(b.column("v").to_pylist(), b.column("bits")):
            mask = int.from_bytes(raw.as_buffer(), "little")
            if v >= 0:
                adj[v] = mask
            elif mask.bit_count() > clique.bit_count():
                clique = mask
    return adj, [int(ids[k]) for k in np.flatnonzero(np.unpackbits(np.frombuffer(clique.to_bytes(n // 8 + 1, "little"), np.uint8), bitorder="little"))]


def _lists(batches, ids: np.ndarray):
    """(items, sizes) of whole groups, from rows that come in the order of their groups: places in ids, ascending, each once in a group."""
    n, held, last = len(ids), np.zeros(0, np.int64), None
    for b in batches:
        if not b.num_rows:
            continue
        g = b.column("g")
        at = np.searchsorted(ids, b.column("v").to_numpy(zero_copy_only=False))
        run = np.zeros(len(at), np.int64)
        run[1:] = np.cumsum(pc.not_equal(g[1:], g[:-1]).to_numpy(zero_copy_only=False))
        if len(held):
            run += g[0] != last
        key = np.unique(np.concatenate([held, run * n + at]))
        group, at, last = key // n, key % n, g[-1]
        whole = np.searchsorted(group, group[-1])
        held = at[whole:]
        if whole:
            yield at[:whole], np.unique(group[:whole], return_counts=True)[1]
    if len(held):
        yield held, np.array([len(held)])


def _codes(at: np.ndarray, size: np.ndarray, n: int):
    """v * n + w for v and w of one list, v <> w, both ways; about PAIRS at a time."""
    ends, total = np.cumsum(size), np.cumsum(size * size)
    k = 0
    while k < len(size):
        upto = max(k + 1, int(np.searchsorted(total, (total[k - 1] if k else 0) + PAIRS, "right")))
        own, few = at[ends[k] - size[k]: ends[upto - 1]], size[k:upto]
        each = np.repeat(few, few)  # for each item, how many stand with it
        first = np.repeat(np.cumsum(few) - few, few)
        left = np.repeat(own, each)
        right = own[np.arange(len(left)) - np.repeat(np.cumsum(each) - each - first, each)]
        yield (left * n + right)[left != right]
        k = upto


def _by_block(codes: np.ndarray, cells: int):
    block = codes // cells
    order = np.argsort(block.astype(np.uint16) if len(block) and block.max() < 1 << 16 else block, kind="stable")
    codes, block = (codes - block * cells).astype(np.uint32)[order], block[order]
    starts = np.flatnonzero(np.diff(block, prepend=-1))
    for a, b in zip(starts, [*starts[1:], len(codes)]):
        for k in range(a, b, HANDED):
            yield int(block[a]), False, codes[k: min(b, k + HANDED)].tobytes()


def _bitmap(at: np.ndarray, n: int) -> bytes:
    full = np.zeros(n, bool)
    full[at] = True
    return np.packbits(full, bitorder="little").tobytes()


def _handed(rows):
    rows = list(rows)
    for k in range(0, len(rows), HANDED):
        some = rows[k: k + HANDED]
        yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in some], pa.int32()), pa.array([r[1] for r in some], pa.bool_()), pa.array([r[2] for r in some], pa.binary())], names=["block", "crowd", "pairs"])


class _Cells:
    """How often each pair of a block of rows came: listed while they are few, in a table of all pairs then."""

    def __init__(self, rows: int, n: int, first: int, least: int):
        self.rows, self.n, self.first, self.least = rows, n, first, least
        self.table, self.codes, self.waiting = None, [], 0

    def add(self, raw) -> None:
        self.codes.append(np.frombuffer(raw, np.uint32))
        self.waiting += len(self.codes[-1])
        if self.waiting >= self.rows * self.n // (8 if self.table is None else 1):
            self.settle()

    def settle(self) -> None:
        if self.table is None:
            self.table = np.zeros(self.rows * self.n, bool if self.least == 1 else np.int64)
        if self.codes:
            codes = np.concatenate(self.codes)
            if self.least == 1:
                self.table[codes] = True
            else:
                self.table += np.bincount(codes, minlength=len(self.table))
        self.codes, self.waiting = [], 0

    def add_group(self, raw) -> None:
        self.settle()
        at = np.flatnonzero(np.unpackbits(np.frombuffer(raw, np.uint8), bitorder="little"))
        table, own = self.table.reshape(self.rows, self.n), at[(at >= self.first) & (at < self.first + self.rows)] - self.first
        for v in own:
            table[v, at] += self.table.dtype.type(1)
            table[v, v + self.first] = 0

    def bits(self):
        """(row, bitmap) of the rows with a pair that came often enough."""
        if self.table is None and self.least > 1:
            found, times = np.unique(np.concatenate(self.codes), return_counts=True)
            hit = np.zeros(self.rows * self.n, bool)
            hit[found[times >= self.least]] = True
        else:
            self.settle()
            hit = self.table >= self.least
        hit = hit.reshape(self.rows, self.n)
        for k in np.flatnonzero(hit.any(axis=1)):
            yield self.first + int(k), np.packbits(hit[k], bitorder="little").tobytes()


class _Largest:
    """The largest of some groups, under the row -1."""

    best = b""

    def add_group(self, raw) -> None:
        self.best = max(self.best, bytes(raw), key=lambda x: int.from_bytes(x, "little").bit_count())

    def bits(self):
        yield -1, self.best


def _rows_of(block: int | None, cells, high: int):
    rows = list(cells.bits()) if cells is not None else []
    for k in range(0, len(rows), HANDED):
        yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows[k: k + HANDED]], pa.int64()), pa.array([r[1] for r in rows[k: k + HANDED]], pa.binary())], names=["v", "bits"])
