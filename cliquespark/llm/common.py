"""What the corpus operators share: inputs, scratch tables, components, hashed substrings and keyed blob shuffles."""

from __future__ import annotations

import ctypes
import sys
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A table is broadcast only when its counted rows times their width stay under this many bytes.
BROADCAST_BYTES = 32 << 20


#: Limits of an Arrow batch on its way to Python: whole long texts pass, but few at a time.
ARROW_ROWS, ARROW_BYTES = 1000, 4 << 20


def small_batches(spark: SparkSession) -> SparkSession:
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(ARROW_ROWS))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(ARROW_BYTES))
    return spark


def read_table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    small_batches(spark)
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def scratch_root(spark: SparkSession) -> str:
    """The shared folder of the session; a temporary one of this machine only where none is set, as in tests."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not root:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("spark.checkpoint.dir has to name a folder that all executors share")
        root = getattr(scratch_root, "local", None) or tempfile.mkdtemp(prefix="scratch-")
        scratch_root.local = root
    return root.rstrip("/")


def stored(df: DataFrame, what: str) -> DataFrame:
    """Write df as Parquet in the shared folder and read it again: cuts the lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/{what}-{uuid.uuid4().hex[:12]}"
    df.write.parquet(path)
    WRITTEN.append(path)
    return spark.read.schema(df.schema).parquet(path)


#: Scratch tables of this driver, for drop_scratch.
WRITTEN: list[str] = []


def drop_scratch(spark: SparkSession, paths: list[str] | None = None) -> None:
    """Delete scratch tables: the given ones, or all that this driver has written, once no result that reads them is still needed."""
    for path in list(WRITTEN) if paths is None else paths:
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
        if path in WRITTEN:
            WRITTEN.remove(path)


def small_frame(spark: SparkSession, rows: list[tuple], **columns: pa.DataType) -> DataFrame:
    """A table from a few rows of the driver, by way of Arrow: rows that are pickled would start Python workers of another kind."""
    data = list(zip(*rows)) if rows else [[] for _ in columns]
    return spark.createDataFrame(pa.table({name: pa.array(list(c), kind) for c, (name, kind) in zip(data, columns.items())}))


def bounded(df: DataFrame, row_bytes: int) -> DataFrame:
    """df with a broadcast hint if it is small (counted, not guessed); else df, and the join shuffles."""
    return F.broadcast(df) if df.count() * row_bytes <= BROADCAST_BYTES else df


def shuffle_parts(spark: SparkSession) -> int:
    """Partitions for rows that Python works through: twice the session's."""
    return 2 * int(spark.conf.get("spark.sql.shuffle.partitions"))


def row_key(*cols: str) -> Column:
    """64-bit identity of a row by the given columns: repeated rows share it and get equal results."""
    return F.xxhash64(*cols)


def unused(df: DataFrame, name: str) -> str:
    """A column name that df does not have."""
    taken = {c.lower() for c in df.columns}
    while name in taken:
        name = "_" + name
    return name


# -- batches ---------------------------------------------------------------------------------------------------------

def chunks(texts: Iterable, most: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Ranges [i, j) of rows whose texts total about `most` characters; a longer text is alone."""
    start = total = 0
    n = 0
    for n, t in enumerate(texts, 1):
        size = len(t) if t else 0
        if total and total + size > most:
            yield start, n - 1
            start, total = n - 1, 0
        total += size
    if n > start:
        yield start, n


def tidy() -> None:
    """Give freed memory back to the system: workers live on from stage to stage, and what they keep counts against the executor."""
    pa.default_memory_pool().release_unused()
    if sys.platform == "linux":
        ctypes.CDLL(None).malloc_trim(0)


#: What an operator keeps in a worker from task to task, and how to drop it when another operator's task comes.
WARM: dict[str, Callable[[], None]] = {}


def lean(work: Callable, keeps: str | None = None) -> Callable:
    """work for mapInArrow, tidying up before, as it goes and at its end; `keeps` names what of WARM it uses."""

    def run(batches):
        for name, drop in WARM.items():
            if name != keeps:
                drop()
        tidy()
        try:
            for k, b in enumerate(work(batches)):
                yield b
                if k % 16 == 15:
                    tidy()
        finally:
            tidy()

    return run


def batch_of(schema: pa.Schema, **cols) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(cols[f.name], type=f.type) for f in schema], schema=schema)


# -- hashing ---------------------------------------------------------------------------------------------------------

ODD = np.uint64(0x9E3779B97F4A7C15)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of unsigned 64-bit values."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


class Rolling:
    """Hashes of any substrings of a symbol array from one prefix sum: sum of value(symbol) * ODD**position, scaled back."""

    _pow = np.ones(1, np.uint64)
    _inv = np.ones(1, np.uint64)

    #: Powers are kept from text to text up to this length.
    KEPT = 1 << 21

    @classmethod
    def _powers(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls._pow) >= n:
            return cls._pow, cls._inv
        n = 1 << (n - 1).bit_length() if n <= cls.KEPT else n
        inverse = np.uint64(pow(int(ODD), -1, 1 << 64))
        with np.errstate(over="ignore"):
            found = tuple(np.cumprod(np.append(np.uint64(1), np.full(n - 1, x))) for x in (ODD, inverse))
        if n <= cls.KEPT:
            cls._pow, cls._inv = found
        return found

    def __init__(self, values: np.ndarray):
        n = len(values)
        power, self.inverse = self._powers(n + 1)
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum(values * power[:n], out=self.sums[1:])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (self.sums[end] - self.sums[start]) * self.inverse[start]


# -- graphs ----------------------------------------------------------------------------------------------------------

def local_forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(root, node) for every node of the given links but the roots; the root is the component's smallest node."""
    if not len(a):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a):]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[x], label[y])
        new = label.copy()
        np.minimum.at(new, label[x], low)
        np.minimum.at(new, label[y], low)
        while (jump := new[new]).tobytes() != new.tobytes():
            new = jump
        if (new == label).all():
            break
        label = new
    out = label != np.arange(len(nodes))
    return nodes[label[out]], nodes[out]


def _halves(edges: DataFrame, larger: bool) -> DataFrame:
    """One star step over edges (a > b): link what hangs at a node to the least of its neighbourhood."""
    if larger:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        out = both.join(least, "a").filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    else:
        least = edges.groupBy("a").agg(F.min("b").alias("m"))
        out = edges.join(least, "a").select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.a", "e.b")
    return out.filter("a > b").distinct()


def components(edges: DataFrame, what: str = "components") -> DataFrame:
    """(node, root): the least node of each node's component, for all nodes of edges(a, b) but the roots themselves.

    Alternating star contraction; every round is an aggregation with map-side combine and a join that AQE can split, written to the
    shared folder.  Rounds grow with the logarithm of the longest path, and the edges never outnumber the input's.
    """
    edges = stored(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a > b").distinct(), what)
    print_of = lambda df: df.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).head()
    seen = print_of(edges)
    while seen[0]:
        before = WRITTEN[-1]
        edges = stored(_halves(_halves(edges, True), False), what)
        drop_scratch(edges.sparkSession, [before])
        now = print_of(edges)
        if now == seen:
            break
        seen = now
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root"))


# -- keyed blobs -----------------------------------------------------------------------------------------------------

#: Bytes of entries that a bucket of blobs should hold: what Python sorts at once.
BUCKET_BYTES = 4 << 20


def text_bytes(docs: DataFrame) -> int:
    """UTF-8 bytes of all texts, counted."""
    return int(docs.agg(F.sum(F.octet_length("text").cast("long"))).head()[0] or 0)


def buckets_for(spark: SparkSession, n_bytes: int) -> int:
    """How many buckets entries of so many bytes are dealt into: their number grows with the data, their size does not."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-n_bytes // BUCKET_BYTES))


class Blobs:
    """Collects columns of 8-byte entries and deals them out by key into one binary row per bucket and flush.

    Many tiny shuffle rows become a few large ones; what an entry costs is its own bytes.
    """

    schema = pa.schema([("bucket", pa.int64()), ("blob", pa.binary())])
    ddl = "bucket long, blob binary"

    def __init__(self, buckets: int, most: int = 1 << 17):
        self.buckets, self.most, self.held, self.n = buckets, most, [], 0

    def hold(self, *cols: np.ndarray) -> None:
        self.held.append(np.stack([c.view(np.uint64) for c in cols], axis=1))
        self.n += len(cols[0])

    @property
    def full(self) -> bool:
        return self.n >= self.most

    def add(self, *cols: np.ndarray) -> Iterator[pa.RecordBatch]:
        self.hold(*cols)
        if self.full:
            yield from self.flush()

    def taken(self) -> np.ndarray | None:
        """The entries held so far, which are held no longer."""
        rows = np.concatenate(self.held) if self.n else None
        self.held, self.n = [], 0
        return rows

    def flush(self) -> Iterator[pa.RecordBatch]:
        if (rows := self.taken()) is not None:
            yield self.dealt(rows)

    def dealt(self, rows: np.ndarray) -> pa.RecordBatch:
        bucket = (rows[:, 0] % np.uint64(self.buckets)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        rows, bucket = rows[order], bucket[order]
        cuts = np.flatnonzero(np.diff(bucket, prepend=-1))
        ends = np.append(cuts[1:], len(rows))
        return pa.RecordBatch.from_arrays([pa.array(bucket[cuts]), pa.array([rows[s:e].tobytes() for s, e in zip(cuts, ends)], pa.binary())], schema=self.schema)


def deal(df: DataFrame) -> DataFrame:
    """Buckets to tasks, each task's in order: Spark's sort may spill, and a task streams bucket after bucket."""
    return df.repartition("bucket").sortWithinPartitions("bucket")


def bucket_entries(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[np.ndarray]:
    """The entries of each bucket in turn, sorted by their first column."""
    held, last = [], None

    def rows():
        out = np.frombuffer(b"".join(held), np.uint64).reshape(-1, width)
        return out[np.argsort(out[:, 0], kind="stable")]

    for b in batches:
        for bucket, blob in zip(b.column("bucket").to_pylist(), b.column("blob")):
            if held and bucket != last:
                yield rows()
                held = []
            held.append(blob.as_py())
            last = bucket
    if held:
        yield rows()


# -- exact work inside coarse clusters ---------------------------------------------------------------------------------

def block_pairs(members: DataFrame, rows: int, weight: int | None = None) -> DataFrame:
    """members(cluster, id, ...) laid out for pairwise work: + x, y (the pair of blocks) and side (block of the row).

    A cluster is cut by hash into blocks of about `rows` rows (and `weight` of the column weight at most); every pair of blocks is a group of
    its own, so no group is larger than two blocks, whatever the cluster's size, and no pair of rows is ever made a row.  A cluster's rows
    are sent once for each of its blocks; most clusters have one.
    """
    blocks = F.ceil(F.count("*") / rows)
    if weight:
        blocks = F.greatest(blocks, F.ceil(F.sum("weight") / weight))
    sizes = members.groupBy("cluster").agg(blocks.cast("int").alias("blocks")).filter("blocks > 1")
    sizes = bounded(stored(sizes, "cluster-sizes"), 16)
    laid = members.join(sizes, "cluster", "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    side = F.pmod(F.xxhash64("id", F.lit(7)), F.col("blocks").cast("long")).cast("int")
    return (laid.withColumn("side", side).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
            .withColumn("x", F.least("side", "other")).withColumn("y", F.greatest("side", "other")).drop("other", "blocks"))


def whole_runs(batches: Iterator[pa.RecordBatch], *keys: str, rows: int = 1 << 14, most: int | None = None) -> Iterator[pa.Table]:
    """Tables of about `rows` rows (or `most` bytes) of a stream sorted by keys, cut between keys."""
    held: list[pa.RecordBatch] = []
    for b in batches:
        if b.num_rows:
            held.append(b)
        if sum(h.num_rows for h in held) >= rows or most and sum(h.nbytes for h in held) >= most:
            t = pa.Table.from_batches(held)
            k = np.stack([np.asarray(t.column(c)) for c in keys], axis=1)
            cut = int((k != k[-1]).any(axis=1).sum())
            if cut:
                yield t.slice(0, cut).combine_chunks()
                held = t.slice(cut).combine_chunks().to_batches()
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def runs_of(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[pa.Table]:
    """Tables of consecutive rows with equal keys, of a stream sorted by them."""
    held: list[pa.Table] = []
    last = None
    for b in batches:
        if not b.num_rows:
            continue
        t = pa.Table.from_batches([b])
        k = np.stack([np.asarray(t.column(c)) for c in keys], axis=1)
        cuts = [0, *(np.flatnonzero((k[1:] != k[:-1]).any(axis=1)) + 1), len(k)]
        for s, e in zip(cuts, cuts[1:]):
            now = tuple(k[s])
            if last is not None and now != last:
                yield pa.concat_tables(held).combine_chunks()
                held = []
            held.append(t.slice(s, e - s))
            last = now
    if held:
        yield pa.concat_tables(held).combine_chunks()


EDGES = pa.schema([("a", pa.int64()), ("b", pa.int64())])


def edge_batch(a: np.ndarray, b: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.asarray(a).view(np.int64)), pa.array(np.asarray(b).view(np.int64))], schema=EDGES)


def linked(groups: DataFrame, judge: Callable[[pa.Table], tuple[np.ndarray, np.ndarray]]) -> DataFrame:
    """Forest edges (a, b) of the links that judge finds in the groups (cluster, x, y) of block_pairs, of which it gets many at a time, whole."""
    keys = ["cluster", "x", "y"]

    def work(batches):
        for t in whole_runs(batches, *keys, rows=1 << 11, most=4 << 20):
            if t.num_rows > 1:
                yield edge_batch(*local_forest(*judge(t)))

    return grouped(groups, keys).mapInArrow(lean(work), "a long, b long")


def grouped(df: DataFrame, keys: list[str]) -> DataFrame:
    """df dealt by keys, each task's rows in their order.  The number of tasks is set: small rows that cost much work are not to be merged."""
    return df.repartition(shuffle_parts(df.sparkSession), *keys).sortWithinPartitions(*keys)


def link_components(mask: np.ndarray, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The pairs (left id, right id) where mask holds, thinned so that no component falls apart."""
    i, j = np.nonzero(mask)
    return left[i], right[j]
