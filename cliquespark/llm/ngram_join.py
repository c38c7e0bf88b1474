"""N-gram Jaccard join by vertical partitioning.

The global order of the n-grams is the order of their 64-bit hashes.  It is cut into fragments; a document's part in a fragment is its
segment.  The join has two halves, and both work fragment by fragment:

* candidates: two sets of sizes x <= y with 100*|x & y| >= p*|x | y| differ in at most (x + y)*(100 - p)/(100 + p) n-grams, so of any
  larger number of fragments at least one has equal segments.  Sets of like size share a number of fragments; one hash per segment is dealt out.  Sets
  that agree in one, and whose counts of n-grams per class of hashes differ by no more than links allow, are put into one coarse cluster.
  No set is compared because of a frequent n-gram alone, and nothing is capped.
* counts: a coarse cluster (cut into pairs of blocks when large) is dealt out once for each of FRAGMENTS fragments of the order: a group
  holds the sets' segments of one fragment and counts the partial overlap of each of its pairs.  The partial counts of a pair of blocks, a
  matrix for each fragment, meet in a second exchange, are summed per pair, and the sums decide exactly.

Equal sets are one row throughout.  Links leave a task as a spanning forest; components come from star contraction.

Defined results: nulls and texts without words have an empty set and link with nothing; fewer words than n make one n-gram of the whole
sequence; repeated rows are equal sets; a null doc_id keeps its row and its links, its component is the least doc_id that is not null (null
if there is none); columns other than doc_id and text are not read.  Words are hashed to 64 bits and sets to 64 bits beside their size.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

#: Byte to byte: A-Z to a-z.
LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, 9, 10, 11, 12, 13]] = True
#: Bytes that are hashed at once.
BLOCK = 1 << 20
_VALUES = C.mix(np.arange(1, 257, dtype=np.uint64) * C.ODD)


def _words(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and hashes of all words; data ends with a gap, and goes through in blocks that end with one."""
    gaps = np.flatnonzero(_SPACE[data])
    cuts = np.unique(gaps[np.searchsorted(gaps, np.append(np.arange(BLOCK, len(data), BLOCK), len(data) - 1))] + 1)
    starts, words, low = [], [], 0
    for high in cuts.tolist():
        part = data[low:high]
        edge = np.diff(_SPACE[part].view(np.int8), prepend=np.int8(1))
        at, ends = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
        words.append(C.mix(C.Rolling(_VALUES[part]).of(at, ends) + (ends - at).astype(np.uint64)))
        starts.append(at + low)
        low = high
    return np.concatenate(starts), np.concatenate(words)


def gram_sets(texts: list[bytes], n: int) -> list[np.ndarray]:
    """For each text the sorted distinct hashes of its word n-grams.  One pass over the bytes of all texts."""
    data = np.frombuffer(b"\n".join(texts).translate(LOWER) + b"\n", np.uint8)
    starts, words = _words(data)
    bounds = np.searchsorted(starts, np.cumsum([0, *(len(t) + 1 for t in texts)]))
    if len(words) >= n:
        grams = words[: len(words) - n + 1].copy()
        for k in range(1, n):
            grams = C.mix(grams * C.ODD + words[k: len(words) - n + 1 + k])
    else:
        grams = words[:0]
    out = []
    for s, e in zip(bounds, bounds[1:]):
        if e - s >= n:
            out.append(np.unique(grams[s: e - n + 1]))
        elif e > s:
            short = words[s: s + 1].copy()
            for w in words[s + 1: e]:
                short = C.mix(short * C.ODD + w)
            out.append(C.mix(short + np.uint64(e - s)))
        else:
            out.append(words[:0])
    return out


def set_id(grams: np.ndarray) -> np.uint64:
    with np.errstate(over="ignore"):
        return C.mix(np.array([grams.sum(dtype=np.uint64) ^ np.uint64(len(grams))]))[0] ^ C.mix(grams ^ C.ODD).sum(dtype=np.uint64)


class Classes:
    """Size classes: sets that can link are in one class or in neighbouring ones; a pair of neighbours shares its fragment count."""

    def __init__(self, percent: int):
        self.percent, self.starts, self.counts = percent, [1], {}

    def of(self, size: int) -> int:
        while self.starts[-1] <= size:
            # the least size that no set of a size below starts[-1]'s class can link with
            self.starts.append(max(self.starts[-1] + 1, (100 * (self.starts[-1] + 1)) // self.percent))
        return int(np.searchsorted(self.starts, size, side="right")) - 1

    def fragments(self, joint: int) -> tuple[int, int]:
        """For sets of class `joint` or joint + 1: how many n-grams two linked ones can differ in, and the number of fragments.

        There are more fragments than differences by one and by some for those that come out empty.
        """
        if joint not in self.counts:
            self.of(self.starts[joint])
            while len(self.starts) < joint + 3:
                self.of(self.starts[-1])
            differ = 2 * (self.starts[joint + 2] - 1) * (100 - self.percent) // (100 + self.percent)
            count = differ + 1
            for _ in range(4):
                empty = count * np.exp(-self.starts[joint] / count)
                count = differ + 1 + int(1.6 * empty)
            self.counts[joint] = differ, count
        return self.counts[joint]


def segment_keys(grams: np.ndarray, classes: Classes) -> np.ndarray:
    """A hash for each (joint class, fragment, segment): all that the set shows in the candidate search.

    Of two linked sets, as many fragments differ as n-grams at most, and the others agree.  An agreement in being empty says nothing, so
    empty segments have keys only in the few sets that have so many that nothing else might agree: a pair of such sets meets there, and in
    any other pair some segment that is not empty agrees.
    """
    own = classes.of(len(grams))
    sums = np.zeros(len(grams) + 1, np.uint64)
    np.cumsum(C.mix(grams + C.ODD), out=sums[1:])
    top = grams >> np.uint64(32)
    keys = []
    for joint in (own - 1, own):
        if joint < 0:
            continue
        differ, count = classes.fragments(joint)
        cuts = np.searchsorted((top * np.uint64(count)) >> np.uint64(32), np.arange(count + 1))
        cuts[-1] = len(grams)
        place = np.arange(count, dtype=np.uint64) + (np.uint64(joint + 1) << np.uint64(32))
        key = C.mix((sums[cuts[1:]] - sums[cuts[:-1]]) ^ C.mix(place * C.ODD))
        empty = cuts[1:] == cuts[:-1]
        keys.append(key if empty.sum() >= count - differ else key[~empty])
    return np.concatenate(keys)


def _sets(batches: Iterator[pa.RecordBatch], n: int) -> Iterator[tuple[pa.RecordBatch, int, list[np.ndarray]]]:
    for b in batches:
        texts = [t or b"" for t in b.column("text").cast(pa.binary()).to_pylist()]
        for s, e in C.chunks(texts):
            yield b, s, gram_sets(texts[s:e], n)


def text_hash(text) -> Column:
    """What tells texts apart beside their doc_id: a null is an empty text."""
    return F.xxhash64(F.coalesce(text, F.lit("")))


_DEALT = pa.schema([("bucket", pa.int64()), ("blob", pa.binary()), ("row", pa.bool_())])
_MET = "bucket long, id long, doc_id long, text_hash long, n_shingles long"


def signed(docs: DataFrame, n: int, percent: int) -> DataFrame:
    """One pass over the texts gives two kinds of rows, told apart by bucket.

    bucket null: doc_id, text_hash, n_shingles and id, the set's, of every document; id is null for empty sets.  Else (bucket, id): sets that
    agree in a segment, for every segment that two sets or more have; of the segments that one bucket of keys finds with the very same sets,
    one stands for all.
    """
    buckets = C.buckets_for(docs.sparkSession, C.text_bytes(docs))

    def emit(batches):
        tag = lambda found, row: (pa.RecordBatch.from_arrays([*f.columns, pa.array(np.full(f.num_rows, row))], schema=_DEALT) for f in found)
        blobs, places, classes, seen = C.Blobs(buckets), C.Blobs(buckets), Classes(percent), set()
        for b, s, sets in _sets(batches, n):
            ids = np.array([set_id(g) if len(g) else 0 for g in sets], np.uint64)
            for g, i in zip(sets, ids):
                if len(g) and i not in seen:
                    if len(seen) > 100_000:
                        seen.clear()
                    seen.add(i)
                    keys = segment_keys(g, classes)
                    yield from tag(blobs.add(keys, np.full(len(keys), i)), False)
            hashes, doc_id = np.asarray(b.column("text_hash").slice(s, len(sets))), b.column("doc_id").slice(s, len(sets))
            none = np.asarray(doc_id.is_null().to_numpy(zero_copy_only=False))
            own = np.where(none, hashes, np.asarray(doc_id.fill_null(0)))
            yield from tag(places.add(own, hashes, ids, np.fromiter(map(len, sets), np.int64, len(sets)) << 1 | none), True)
        yield from tag(blobs.flush(), False)
        yield from tag(places.flush(), True)

    def out(rows, bucket=None, id_=None, doc_id=None, hashes=None, n_=None):
        return pa.RecordBatch.from_arrays([pa.nulls(rows, pa.int64()) if x is None else x if isinstance(x, pa.Array) else pa.array(x.view(np.int64)) for x in (bucket, id_, doc_id, hashes, n_)], names=["bucket", "id", "doc_id", "text_hash", "n_shingles"])

    def met(rows):
        rows = rows[np.lexsort((rows[:, 1], rows[:, 0]))]
        rows = rows[np.append(True, (rows[1:] != rows[:-1]).any(axis=1))]  # copies of one set in one run
        same = np.append(rows[1:, 0] == rows[:-1, 0], False)
        rows = rows[same | np.append(False, same[:-1])]  # runs of two and more
        if len(rows):
            heads = np.flatnonzero(np.append(True, rows[1:, 0] != rows[:-1, 0]))
            with np.errstate(over="ignore"):
                who = np.add.reduceat(C.mix(rows[:, 1]), heads)
            keep = np.zeros(len(heads), bool)
            keep[np.unique(who, return_index=True)[1]] = True
            rows = rows[np.repeat(keep, np.diff(np.append(heads, len(rows))))]
            yield out(len(rows), rows[:, 0], rows[:, 1])

    def meet(batches):
        held, last = [], None
        for b in batches:
            for at, row, blob in zip(b.column("bucket").to_pylist(), b.column("row").to_pylist(), b.column("blob")):
                if row:
                    rows = np.frombuffer(blob.as_py(), np.uint64).reshape(-1, 4)
                    none, n_ = (rows[:, 3] & np.uint64(1)).astype(bool), rows[:, 3] >> np.uint64(1)
                    yield out(len(rows), None, pa.array(rows[:, 2].view(np.int64), mask=n_ == 0), pa.array(rows[:, 0].view(np.int64), mask=none), rows[:, 1], n_)
                    continue
                if held and at != last:
                    yield from met(np.frombuffer(b"".join(held), np.uint64).reshape(-1, 2))
                    held = []
                held.append(blob.as_py())
                last = at
        if held:
            yield from met(np.frombuffer(b"".join(held), np.uint64).reshape(-1, 2))

    rows = docs.select("doc_id", "text", text_hash(F.col("text")).alias("text_hash"))
    return C.deal(rows.mapInArrow(C.lean(emit), "bucket long, blob binary, row boolean")).mapInArrow(C.lean(meet), _MET)


LEAST_CELLS, PER_CELL = 64, 8


def cells_of(grams: np.ndarray) -> np.ndarray:
    """How many n-grams fall in each of a power of two of classes, some eight a class: two sets differ in at least the sum of the
    differences (also when clipped), and halves can be added up to compare sets that have different numbers of classes."""
    count = LEAST_CELLS
    while count * PER_CELL < len(grams):
        count *= 2
    return np.minimum(np.bincount((grams & np.uint64(count - 1)).astype(np.int64), minlength=count), 255).astype(np.uint8)


def folded(cells: list[bytes], count: int) -> np.ndarray:
    """The class counts of sets as rows of a matrix of `count` columns."""
    out = np.empty((len(cells), count), np.int16)
    size = np.fromiter(map(len, cells), np.int64, len(cells))
    for w in np.unique(size):
        at = np.flatnonzero(size == w)
        out[at] = np.frombuffer(b"".join(cells[k] for k in at), np.uint8).reshape(len(at), w // count, count).sum(axis=1, dtype=np.int16)
    return out


def allowed_pairs(bucket: np.ndarray, ids: np.ndarray, weight: np.ndarray, cells: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Forest of the ids that share a bucket (sorted) and whose class counts allow a link."""
    left, right = [], []
    step = max(1, (1 << 22) // cells.shape[1])

    def allowed(i, j):
        fits = [np.abs(cells[i[k: k + step]] - cells[j[k: k + step]]).sum(axis=1) for k in range(0, len(i), step)]
        return np.concatenate(fits) <= (weight[i] + weight[j]) * (100 - percent) // (100 + percent)

    heads = np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1]))
    sizes = np.diff(np.append(heads, len(bucket)))
    small = np.repeat(sizes <= 32, sizes)
    for shift in range(1, 32):
        i = np.flatnonzero((bucket[:-shift] == bucket[shift:]) & small[:-shift])
        if not len(i):
            break
        i = i[allowed(i, i + shift)]
        left.append(ids[i])
        right.append(ids[i + shift])
    for h, size in zip(heads[sizes > 32], sizes[sizes > 32]):
        # those near one pivot are joined through it; every pair with one of the others is looked at
        own = np.arange(h, h + size)
        row = lambda k: allowed(np.full(len(own), k), own)  # noqa: E731, B023
        pivot, crowd = max(((k, row(k)) for k in own[:: max(1, size // 4)][:4]), key=lambda x: x[1].sum())
        for k, ok in [(pivot, crowd), *((k, row(k)) for k in own[~crowd])]:
            left.append(np.full(int(ok.sum()), ids[k]))
            right.append(ids[own[ok]])
    if not left:
        return ids[:0], ids[:0]
    return C.local_forest(np.concatenate(left), np.concatenate(right))


#: Sets of a popular segment that are compared in one group; more of them are laid out as pairs of blocks.
CROWD = 4096


def near_edges(seen: DataFrame, percent: int) -> DataFrame:
    """Forest edges between sets that meet and whose class counts allow a link; seen(bucket, id, weight, cells)."""
    laid = C.block_pairs(seen.withColumnRenamed("bucket", "cluster"), CROWD)
    keyed = laid.select(F.xxhash64("cluster", "x", "y").alias("bucket"), "id", "weight", "cells")

    def work(batches):
        for t in C.whole_runs(batches, "bucket"):
            bucket, ids, weight = (np.asarray(t.column(c)) for c in ("bucket", "id", "weight"))
            cells = t.column("cells").to_pylist()
            heads = np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1]))
            size = np.fromiter(map(len, cells), np.int64, len(cells))
            least = np.repeat(np.minimum.reduceat(size, heads), np.diff(np.append(heads, len(bucket))))
            for count in np.unique(least):
                at = np.flatnonzero(least == count)
                edges = allowed_pairs(bucket[at], ids[at], weight[at], folded([cells[k] for k in at], int(count)), percent)
                if len(edges[0]):
                    yield C.edge_batch(*edges)

    return C.grouped(keyed, ["bucket"]).mapInArrow(C.lean(work), "a long, b long")


#: Fragments of the order that a cluster's overlaps are counted in, each in a group of its own.
FRAGMENTS = 4
COLUMNS = 4096  # n-grams that stand as columns of a product at once


def overlaps(parts: list[np.ndarray], n_left: int) -> np.ndarray:
    """Matrix of the overlaps of the first n_left segments with the others, within one fragment."""
    _, at, counts = np.unique(np.concatenate(parts), return_inverse=True, return_counts=True)
    shared = counts > 1
    column = (np.cumsum(shared) - 1)[at]
    keep = shared[at]
    row = np.repeat(np.arange(len(parts)), [len(g) for g in parts])[keep]
    column = column[keep]
    total = np.zeros((n_left, len(parts) - n_left), np.int32)
    order = np.argsort(column, kind="stable")
    row, column = row[order], column[order]
    for low in range(0, int(shared.sum()), COLUMNS):
        s, e = np.searchsorted(column, [low, low + COLUMNS])
        part = np.zeros((len(parts), min(COLUMNS, int(shared.sum()) - low)), np.float32)
        part[row[s:e], column[s:e] - low] = 1
        total += (part[:n_left] @ part[n_left:].T).astype(np.int32)
    return total


_GROUP = ["cluster", "x", "y"]


def partial_counts(sets: DataFrame, fragments: int) -> DataFrame:
    """One row per pair of blocks and fragment: ids and sizes of the sets of both blocks, and the matrix of their overlaps in the fragment.

    sets(cluster, id, weight, grams) goes out once per fragment, each time with the set's n-grams in that fragment alone.
    """
    kept = [*_GROUP, "side", "id", "weight"]

    def cut(batches):
        for b in batches:
            grams = [np.frombuffer(v, np.uint64) for v in b.column("grams").to_pylist()]
            for k in range(fragments):
                low, high = np.uint64((k << 64) // fragments), np.uint64(((k + 1 << 64) // fragments) - 1)
                parts = [g[np.searchsorted(g, low): np.searchsorted(g, high, side="right")].tobytes() for g in grams]
                yield pa.RecordBatch.from_arrays([*(b.column(c) for c in kept), pa.array(parts, pa.binary()), pa.array(np.full(b.num_rows, k, np.int32))], names=[*kept, "part", "fragment"])

    def count(batches):
        for t in C.runs_of(batches, [*_GROUP, "fragment"]):
            side, (x, y) = np.asarray(t.column("side")), (t.column(c)[0].as_py() for c in ("x", "y"))
            ids, size = np.asarray(t.column("id")), np.asarray(t.column("weight"))
            left, right = (np.flatnonzero(side == z) for z in (x, y))
            # the same order of the sets in every fragment
            left, right = left[np.argsort(ids[left])], right[np.argsort(ids[right])]
            if len(left) and len(right) and (x != y or len(left) > 1):
                parts = t.column("part").to_pylist()
                common = overlaps([np.frombuffer(parts[k], np.uint64) for k in [*left, *right]], len(left))
                first = t.column("fragment")[0].as_py() == 0  # ids and sizes go with one of the fragments
                row = [t.column(c)[0].as_py() for c in _GROUP] + [v.tobytes() if first else b"" for v in (ids[left], size[left], ids[right], size[right])] + [common.tobytes()]
                yield pa.RecordBatch.from_arrays([pa.array([v], kind) for v, kind in zip(row, [pa.int64(), pa.int32(), pa.int32(), *[pa.binary()] * 5])], names=[*_GROUP, "left", "left_size", "right", "right_size", "common"])

    keys = [*_GROUP, "fragment"]
    rows = C.block_pairs(sets, 1024, 1 << 21).select(*kept, "grams").mapInArrow(C.lean(cut), "cluster long, x int, y int, side int, id long, weight long, part binary, fragment int")
    return C.grouped(rows, keys).mapInArrow(C.lean(count), "cluster long, x int, y int, left binary, left_size binary, right binary, right_size binary, common binary")


def summed_links(counts: DataFrame, percent: int) -> DataFrame:
    """Forest edges of the pairs whose overlap, summed over the fragments, makes a link."""

    def work(batches):
        for t in C.runs_of(batches, _GROUP):
            names = t.select(["left", "left_size", "right", "right_size"]).to_pylist()
            left, left_size, right, right_size = (np.frombuffer(max((r[c] for r in names), key=len), np.int64) for c in ("left", "left_size", "right", "right_size"))
            common = np.zeros((len(left), len(right)), np.int64)
            for v in t.column("common"):
                common += np.frombuffer(v.as_buffer(), np.int32).reshape(common.shape)
            linked = 100 * common >= percent * (left_size[:, None] + right_size[None, :] - common)
            if t.column("x")[0] == t.column("y")[0]:
                linked = np.triu(linked, 1)
            i, j = np.nonzero(linked)
            if len(i):
                yield C.edge_batch(*C.local_forest(left[i], right[j]))

    return C.grouped(counts, _GROUP).mapInArrow(C.lean(work), "a long, b long")


def linked_sets(docs: DataFrame, table: DataFrame, met: DataFrame, n: int, percent: int, fragments: int = FRAGMENTS) -> DataFrame:
    """(node, root) over set ids that exact links join."""
    ids = C.stored(met.select("id").distinct(), "met")
    owner = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "text_hash")).alias("o")
    owners = table.join(C.bounded(ids, 8), "id", "left_semi").groupBy("id").agg(owner).select("id", F.col("o.doc_id").alias("own"), F.col("o.text_hash").alias("hash"))
    owners = C.stored(owners, "owners")
    rows = docs.select("doc_id", "text", text_hash(F.col("text")).alias("text_hash"))
    texts = rows.join(C.bounded(owners, 24), rows.doc_id.eqNullSafe(owners.own) & (rows.text_hash == owners.hash)).select("id", "text")

    def again(batches):
        schema = pa.schema([("id", pa.int64()), ("weight", pa.int64()), ("grams", pa.binary()), ("cells", pa.binary())])
        for b, s, sets in _sets(batches, n):
            yield C.batch_of(schema, id=b.column("id").slice(s, len(sets)), weight=[len(g) for g in sets], grams=[g.tobytes() for g in sets], cells=[cells_of(g).tobytes() for g in sets])

    sets = C.stored(texts.mapInArrow(C.lean(again), "id long, weight long, grams binary, cells binary").dropDuplicates(["id"]), "met-sets")
    coarse = C.components(near_edges(met.join(sets.select("id", "weight", "cells"), "id"), percent), "coarse")
    members = coarse.select(F.col("node").alias("id"), F.col("root").alias("cluster"))
    members = C.stored(members.unionByName(members.select(F.col("cluster").alias("id"), "cluster").distinct()), "clusters")
    found = sets.select("id", "weight", "grams").join(C.bounded(members, 16), "id")
    return C.components(summed_links(partial_counts(found, fragments), percent), "linked")


def classes(docs: DataFrame, n: int = 3, percent: int = 90) -> tuple[DataFrame, DataFrame]:
    """doc_id, text_hash, n_shingles, set_id, class of every row of docs(doc_id, text) that has a word, and the rows that have none; class
    is the same for what links join."""
    found = C.stored(signed(docs, n, percent), "meetings")
    table = found.filter("bucket is null").drop("bucket")
    joined = linked_sets(docs, table, found.filter("bucket is not null").select("bucket", "id"), n, percent)
    # null set ids would meet in one task: empty sets take no part in joins or groups
    empty, full = table.filter("id is null"), table.filter("id is not null")
    named = full.join(joined, full.id == joined.node, "left").select("doc_id", "text_hash", "n_shingles", F.col("id").alias("set_id"), F.coalesce("root", "id").alias("class"))
    return named, empty.withColumnRenamed("id", "set_id")


def ngram_join(docs: DataFrame, n: int = 3, percent: int = 90) -> DataFrame:
    """doc_id, n_shingles, set_id, component_id of every row of docs(doc_id, text)."""
    named, empty = classes(docs, n, percent)
    # only classes of more than one row are looked up; written first, so that the join is a plain one, split where it is skewed
    least = C.stored(named.groupBy("class").agg(F.min("doc_id").alias("least"), F.count("*").alias("n")).filter("n > 1").select("class", "least"), "least-ids")
    named = named.join(C.bounded(least, 16), "class", "left").select("doc_id", "n_shingles", "set_id", F.coalesce("least", "doc_id").alias("component_id"))
    return named.unionByName(empty.select("doc_id", "n_shingles", "set_id", F.col("doc_id").alias("component_id")))


def op10_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.read_table(spark, sf_dir, "documents", "doc_id", "text")
    return ngram_join(docs, 3, 90).select("doc_id", "n_shingles", "component_id")
