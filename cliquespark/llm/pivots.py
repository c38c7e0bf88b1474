"""Embedding near-duplicates by a pivot-permutation index.

Reference points (pivots) are drawn from a bounded sample, for each length of vectors its own.  Every vector is described by the ordered list
of its nearest pivots and stands in the inverted list of each of them, one list for each label, length and pivot.  Two vectors are candidates
when their descriptions share enough pivots; the shared counts come from the product of the lists' membership matrices, and the pair belongs
to the list of the least pivot that both share, so it is judged once.  Candidates are verified by cosine in double precision: a link is never
below the threshold.

Equal vectors are one row, with their number, throughout.  The number of pivots follows the number of vectors, so lists stay short; a long
list all the same is cut into blocks, and each pair of blocks is a group of its own.  A group reports its links as counts per vector and as
a spanning forest: as many rows as it has vectors, whatever the number of links.

Defined results: vectors that are null, zero, or hold null or non-finite components link with nothing, nor do those with a null label: no
links, component of their own; vectors of different lengths never link; labels may be of any type that has a text form and are equal when
their texts are; repeated vectors of a label link with each other; repeated vec_ids are rows of their own that share the component's least id; an
empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

COSINE, NEAREST, SHARED = 0.93, 12, 2
#: No pivot is nearer than this to another, so that a crowd of near vectors shares its nearest pivots instead of holding them.
APART = 0.8
#: Of each length, about this many vectors (more if they are needed to choose from), drawn by hash, are what the index is fitted on.
SAMPLE, SAMPLE_PER_PIVOT = 4096, 4
#: Pivots grow with the vectors: one for VECTORS_PER_PIVOT of them, above 4096 with the square root of their number; bounded by what all
#: executors can hold.
LEAST_PIVOTS, VECTORS_PER_PIVOT, MOST_PIVOTS, PIVOT_BYTES = 64, 64, 1 << 14, 64 << 20
BLOCK = 1024


def usable(rows: DataFrame) -> DataFrame:
    """vec_id, label, vector (array<double>, null where the row cannot link)."""
    v = F.col("embedding").cast("array<double>")
    fine = F.forall(v, lambda x: F.coalesce(F.abs(x) < float("inf"), F.lit(False)) & ~F.isnan(F.coalesce(x, F.lit(0.0)))) & F.exists(v, lambda x: x != 0)
    return rows.select("vec_id", F.col("label").cast("string").alias("label"), F.when(F.col("label").isNotNull() & F.coalesce(fine, F.lit(False)), v).alias("vector"))


def distinct_vectors(rows: DataFrame) -> DataFrame:
    """One row per (label, vector) that can link: id (least vec_id), copies, vector; id is a hash where vec_ids may repeat."""
    return (rows.filter("vector is not null").groupBy("label", "vector").agg(F.count("*").alias("copies"))
            .withColumn("id", F.xxhash64("label", "vector")))


def pivots_for(total: int, width: int) -> int:
    """How many pivots `total` vectors of `width` components get."""
    want = total // VECTORS_PER_PIVOT
    if want > 4096:
        want = min(want, max(4096, round(8 * total**0.5)))
    return max(1, min(max(LEAST_PIVOTS, want), MOST_PIVOTS, PIVOT_BYTES // (8 * width)))


def fitted(distinct: DataFrame, seed: int = 3) -> dict[int, np.ndarray]:
    """Unit pivots for each length of vectors, spread over a bounded sample: each next one is far from those before."""
    counts = {r[0]: r[1] for r in distinct.groupBy(F.size("vector").alias("width")).count().collect()}
    wanted = {w: pivots_for(n, w) for w, n in counts.items()}
    share = [(w, min(1.0, max(SAMPLE, SAMPLE_PER_PIVOT * wanted[w]) / n)) for w, n in counts.items()]
    share = C.small_frame(distinct.sparkSession, share, width=pa.int32(), share=pa.float64())
    place = F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(1 << 30)) / float(1 << 30)
    sample = distinct.withColumn("width", F.size("vector")).join(F.broadcast(share), "width").filter(place < F.col("share")).select("id", "width", "vector").toArrow()
    sample = sample.take(np.argsort(C.mix(np.asarray(sample.column("id")).view(np.uint64)), kind="stable"))
    widths, out = np.asarray(sample.column("width")), {}
    for w in sorted(counts):
        some = sample.column("vector").filter(pa.array(widths == w)).combine_chunks()
        some = some.combine_chunks() if isinstance(some, pa.ChunkedArray) else some
        if len(some):
            out[int(w)] = spread(unit(np.asarray(some.flatten()).reshape(len(some), w)), wanted[w])
    return out


def spread(x: np.ndarray, want: int) -> np.ndarray:
    """Up to `want` rows of x, none nearer than APART to another; of four at a time, the one farthest from those before."""
    chosen, near, left = [], np.full(len(x), -2.0), np.arange(len(x))
    while len(left) and len(chosen) < want:
        left = left[near[left] <= APART]
        if len(left):
            best = left[:4][near[left[:4]].argmin()]
            chosen.append(best)
            near = np.maximum(near, x @ x[best])
            near[best] = 2.0
    return x[chosen]


def unit(x: np.ndarray) -> np.ndarray:
    """Rows of length 1; scaled first, so that neither squares of huge nor of tiny components are lost."""
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


_LISTED = "list long, tag long, pivot int, id long, weight long, copies long, pivots binary, vector binary"


def described(distinct: DataFrame, pivots: dict[int, np.ndarray], nearest: int = NEAREST) -> DataFrame:
    """A row for each inverted list that a vector stands in.  A list's name is a hash of label, length and pivot; tag is a second one of the
    label, so that lists whose names meet by chance are still told apart."""
    shared = distinct.sparkSession.sparkContext.broadcast(pivots)

    def work(batches):
        for b in batches:
            ids, label, tag, copies = (np.asarray(b.column(c)) for c in ("id", "label_hash", "tag", "copies"))
            lists = b.column("vector")
            sizes = np.diff(np.asarray(lists.offsets))
            values = np.asarray(lists.flatten())
            starts = np.asarray(lists.offsets)[:-1] - lists.offsets[0].as_py()
            for width, p in shared.value.items():
                fits = np.flatnonzero(sizes == width)
                for low in range(0, len(fits), step := max(64, (1 << 21) // len(p))):
                    at = fits[low: low + step]
                    raw = values[starts[at][:, None] + np.arange(width)]
                    k = min(nearest, len(p))
                    close = unit(raw) @ p.T
                    top = np.argpartition(-close, k - 1, axis=1)[:, :k]
                    top = np.take_along_axis(top, np.argsort(-np.take_along_axis(close, top, axis=1), axis=1), axis=1).astype(np.int32)
                    with np.errstate(over="ignore"):
                        name = C.mix(label[at].view(np.uint64)[:, None] ^ C.mix(top.astype(np.uint64) + np.uint64(width << 32) + C.ODD)).reshape(-1)
                    row = np.repeat(np.arange(len(at)), k)
                    bins = [t.tobytes() for t in top]
                    short = raw.astype(np.float32)
                    vecs = [v.tobytes() for v in (short if (short == raw).all() else raw)]  # as many bytes as the values need
                    yield pa.RecordBatch.from_arrays([
                        pa.array(name.view(np.int64)), pa.array(tag[at][row]), pa.array(top.reshape(-1)), pa.array(ids[at][row]), pa.array(np.full(len(row), width, np.int64)), pa.array(copies[at][row]),
                        pa.array([bins[r] for r in row], pa.binary()), pa.array([vecs[r] for r in row], pa.binary())], names=["list", "tag", "pivot", "id", "weight", "copies", "pivots", "vector"])

    named = distinct.select("id", F.xxhash64("label").alias("label_hash"), F.xxhash64(F.lit("tag"), "label").alias("tag"), "copies", "vector")
    return named.mapInArrow(C.lean(work), _LISTED)


def found_links(listed: DataFrame, cosine: float, shared_least: int) -> DataFrame:
    """Rows (id, n, root): links counted for id (n), or a forest edge (root not null)."""
    keys = ["cluster", "x", "y"]
    schema = pa.schema([("id", pa.int64()), ("n", pa.int64()), ("root", pa.int64())])

    def judge(t):
        names = np.stack([np.asarray(t.column(c)).astype(np.int64) for c in ("tag", "pivot", "weight")], axis=1)
        if (names != names[0]).any():  # lists that only share a hash
            for one in np.unique(names, axis=0):
                yield from judge(t.filter(pa.array((names == one).all(axis=1))))
            return
        pivot = t.column("pivot")[0].as_py()
        side, ids, copies = (np.asarray(t.column(c)) for c in ("side", "id", "copies"))
        x, y = t.column("x")[0].as_py(), t.column("y")[0].as_py()
        left, right = np.flatnonzero(side == x), np.flatnonzero(side == y)
        if not len(left) or not len(right):
            return
        width = t.column("weight")[0].as_py()
        vectors = unit(np.stack([np.frombuffer(v, np.float32 if len(v) == 4 * width else np.float64).astype(np.float64) for v in t.column("vector").to_pylist()]))
        perms = np.stack([np.frombuffer(v, np.int32) for v in t.column("pivots").to_pylist()])
        names, at = np.unique(perms, return_inverse=True)
        member = np.zeros((len(perms), len(names)), np.float32)
        member[np.arange(len(perms))[:, None], at.reshape(perms.shape)] = 1
        counts = member[left] @ member[right].T
        lower = member[:, names < pivot]
        mine = (counts >= min(shared_least, perms.shape[1])) & (lower[left] @ lower[right].T == 0)
        links = mine & (vectors[left] @ vectors[right].T >= cosine)
        if x == y:
            links = np.triu(links, 1)
        i, j = np.nonzero(links)
        n = np.zeros(len(ids), np.int64)
        np.add.at(n, left[i], copies[right[j]])
        np.add.at(n, right[j], copies[left[i]])
        some = np.flatnonzero(n)
        if len(some):
            roots, nodes = C.local_forest(ids[left[i]], ids[right[j]])
            yield pa.RecordBatch.from_arrays([
                pa.array(np.concatenate([ids[some], nodes])), pa.array(np.concatenate([n[some], np.zeros(len(nodes), np.int64)])),
                pa.concat_arrays([pa.nulls(len(some), pa.int64()), pa.array(roots)])], schema=schema)

    def work(batches):
        for t in C.runs_of(batches, keys):
            if t.num_rows > 1:
                yield from judge(t)

    groups = C.block_pairs(listed.withColumnRenamed("list", "cluster"), BLOCK, 1 << 24)
    return C.grouped(groups, keys).mapInArrow(C.lean(work), "id long, n long, root long")


def near_duplicates(vectors: DataFrame, cosine: float = COSINE, nearest: int = NEAREST, shared: int = SHARED) -> DataFrame:
    """vec_id, n_links, component_id, kept for every row of vectors(vec_id, embedding, label)."""
    rows = usable(vectors).withColumn("id", F.when(F.col("vector").isNotNull(), F.xxhash64("label", "vector")))
    distinct = C.stored(distinct_vectors(rows), "vectors")
    pivots = fitted(distinct)
    keyed = C.stored(rows.select("vec_id", "id"), "vec-ids")
    alone, able = keyed.filter("id is null"), keyed.filter("id is not null")
    if not pivots:
        return alone.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    found = C.stored(found_links(described(distinct, pivots, nearest), cosine, shared), "vector-links")
    counts = found.filter("root is null").groupBy("id").agg(F.sum("n").alias("n"))
    joined = C.components(found.filter("root is not null").select(F.col("root").alias("a"), F.col("id").alias("b")), "vector-components")
    per = (distinct.select("id", "copies").join(counts, "id", "left").join(joined.withColumnRenamed("node", "id"), "id", "left")
           .select("id", (F.col("copies") - 1 + F.coalesce("n", F.lit(0))).alias("n_links"), F.coalesce("root", "id").alias("class")))
    named = able.join(per, "id")
    least = C.stored(named.groupBy("class").agg(F.min("vec_id").alias("component_id")), "least-vectors")
    out = named.join(C.bounded(least, 16), "class").select("vec_id", "n_links", "component_id", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)).alias("kept"))
    return out.unionByName(alone.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept")))


def op5_pivot_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(C.read_table(spark, sf_dir, "embeddings", "vec_id", "embedding", "label"))
