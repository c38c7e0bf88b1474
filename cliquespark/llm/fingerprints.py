"""Document fingerprints of improbable features.

Every 64-byte window of a text has an entropy, and the corpus fixes how rare each entropy is (a histogram over all windows of all texts, 1001
counters).  Of any 64 neighbouring windows the rarest, leftmost on ties, gets a vote; windows with 16 votes or more are the text's features.
Features go, in order, five bits each, into Bloom filters of 2048 bits; after 160 features the next filter of the chain begins.  Likeness
of two chains is the overlap of bits between filters, normalised so that chance gives 0 and containment 1, averaged over the shorter
chain's filters, each against its best partner.

The entropy of a window follows from its neighbour's by the byte that leaves and the byte that enters, so a whole block of texts is done in
vector operations: how often a byte occurs in the 64 positions after and before it comes from 64 shifted comparisons.

The edited text of the query needs the next document by descending doc_id.  Documents are dealt into ranges of doc_id (bounds from
quantiles); the first row of each range also goes, as a tail, to the range before, so ranges are worked through independently as streams.

Defined results: null is the empty text: no feature, fingerprint '', likeness 1 to another empty one and 0 to all else; a text shorter than
a window has one feature; equal texts have equal fingerprints; null doc_ids come last, repeated ones are ordered by text hash (equal rows
are interchangeable); a single document is its own next one; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

WINDOW, NEIGHBOURS, VOTES, LEVELS, LEAST_LEVEL = 64, 64, 16, 1000, 100
BITS, HASHES, FEATURES = 2048, 5, 160
CUT = 0.3
_STEP = np.zeros(WINDOW + 2, np.int32)
_WEIGHT = np.round(np.arange(1, WINDOW + 1) * np.log2(np.arange(1, WINDOW + 1)) * 65536).astype(np.int32)
_STEP[1: WINDOW + 1] = np.diff(_WEIGHT, prepend=0)
_FULL = float(_WEIGHT[-1])
_BYTES = C.mix(np.arange(1, 257, dtype=np.uint64) * C.ODD)
_NONE = np.uint64(1 << 31)


def laid_out(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Texts side by side, each with a window of zeros behind it; starts, and how many windows each has."""
    sizes = np.array([len(t) for t in texts], np.int64)
    starts = np.cumsum(sizes + WINDOW) - sizes - WINDOW
    return np.frombuffer(b"".join(x for t in texts for x in (t, bytes(WINDOW))), np.uint8), starts, np.where(sizes, np.maximum(1, sizes - WINDOW + 1), 0)


def levels(data: np.ndarray) -> np.ndarray:
    """Entropy level 0..1000 of the window at each position but the last 63."""
    n = len(data)
    after, before = np.zeros(n, np.uint8), np.zeros(n, np.uint8)
    block = 1 << 16
    for low in range(0, n, block):
        high = min(n, low + block)
        for d in range(WINDOW):
            top = min(high, n - d)
            if top <= low:
                break
            same = (data[low:top] == data[low + d: top + d]).view(np.uint8)
            after[low:top] += same
            before[low + d: top + d] += same
    total = np.empty(n - WINDOW + 1, np.int32)
    counts = np.bincount(data[:WINDOW])
    total[0] = _WEIGHT[counts[counts > 0] - 1].sum()
    np.cumsum(_STEP[before[WINDOW:]] - _STEP[after[: n - WINDOW]], out=total[1:])
    total[1:] += total[0]
    return (LEVELS - total * np.float32(LEVELS / _FULL)).astype(np.int16).clip(0, LEVELS)


def _inside(n: int, starts: np.ndarray, windows: np.ndarray) -> np.ndarray:
    mark = np.zeros(n + 1, np.int8)
    np.add.at(mark, starts, (windows > 0).astype(np.int8))
    np.add.at(mark, starts + windows, -(windows > 0).astype(np.int8))
    return np.cumsum(mark[:-1], dtype=np.int8).view(bool)


#: Windows that are worked on at once: a long text goes through in blocks, which overlap by what their windows and neighbours reach over.
BLOCK = 1 << 18


def level_counts(texts: list[bytes]) -> np.ndarray:
    data, starts, windows = laid_out(texts)
    n, total = len(data) - WINDOW + 1, np.zeros(LEVELS + 1, np.int64)
    if windows.sum():
        inside = _inside(n, starts, windows)
        for low in range(0, n, BLOCK):
            high = min(n, low + BLOCK)
            total += np.bincount(levels(data[low: high + WINDOW - 1])[inside[low:high]], minlength=LEVELS + 1)
    return total


def rarity(counts: np.ndarray) -> np.ndarray:
    """Rank of each level: 0 for the rarest of the corpus; levels of near-constant windows come after all others."""
    order = np.lexsort((np.arange(LEVELS + 1), counts, np.arange(LEVELS + 1) < LEAST_LEVEL))
    rank = np.empty(LEVELS + 1, np.uint64)
    rank[order] = np.arange(LEVELS + 1)
    return rank


def chains(texts: list[bytes], rank: np.ndarray) -> list[bytes]:
    """Chained Bloom filters of each text."""
    data, starts, windows = laid_out(texts)
    if not windows.sum():
        return [b""] * len(texts)
    n = len(data) - WINDOW + 1
    inside, votes = _inside(n, starts, windows), np.zeros(n, np.uint8)  # a window has as many votes as neighbours at most
    for low in range(0, n, BLOCK):
        high = min(n, low + BLOCK)
        far = min(n, high + NEIGHBOURS - 1)
        level, here = levels(data[low: far + WINDOW - 1]), inside[low:far]
        key = np.full(far - low + NEIGHBOURS, _NONE << np.uint64(32))
        key[: far - low][here] = (rank[level[here]] << np.uint64(32)) | np.flatnonzero(here).astype(np.uint64)
        width = 1
        while width < NEIGHBOURS:
            np.minimum(key[:-width], key[width:], out=key[:-width])
            width *= 2
        chosen = (key[: high - low][here[: high - low]] & np.uint64(0xFFFFFFFF)).astype(np.int64)
        votes[low:far] += np.bincount(chosen, minlength=far - low).astype(np.uint8)
    picked = votes >= VOTES
    owner = np.searchsorted(starts, np.flatnonzero(picked), side="right") - 1
    for k in np.setdiff1d(np.flatnonzero(windows), owner):  # a text of few windows: its most voted one
        picked[starts[k] + votes[starts[k]: starts[k] + windows[k]].argmax()] = True
    at = np.flatnonzero(picked)
    owner = np.searchsorted(starts, at, side="right") - 1
    per = np.bincount(owner, minlength=len(texts))
    filters = -(-per // FEATURES)
    first = np.cumsum(filters) - filters
    nth = np.arange(len(at)) - (np.cumsum(per) - per)[owner]
    row = first[owner] + nth // FEATURES
    with np.errstate(over="ignore"):
        power = np.cumprod(np.append(np.uint64(1), np.full(WINDOW - 1, C.ODD)))
        feature = [C.mix((_BYTES[data[at[k: k + 4096, None] + np.arange(WINDOW)]] * power).sum(axis=1, dtype=np.uint64)) for k in range(0, len(at), 4096)]
    feature = np.concatenate(feature)
    bits = np.zeros((int(filters.sum()), BITS), bool)
    for k in range(HASHES):
        bits[row, ((feature >> np.uint64(11 * k)) & np.uint64(BITS - 1)).astype(np.int64)] = True
    packed = np.packbits(bits, axis=1)
    return [packed[f: f + c].tobytes() for f, c in zip(first, filters)]


def likeness(a: bytes, b: bytes) -> float:
    """0 to 1; symmetric."""
    if not a or not b:
        return float(a == b)
    step = BITS // 8
    xs = [int.from_bytes(a[k: k + step]) for k in range(0, len(a), step)]
    ys = [int.from_bytes(b[k: k + step]) for k in range(0, len(b), step)]
    if len(xs) == len(ys):
        return (_one_way(xs, ys) + _one_way(ys, xs)) / 2
    return _one_way(*sorted((xs, ys), key=len))


def _one_way(xs: list[int], ys: list[int]) -> float:
    sizes = [y.bit_count() for y in ys]
    total = 0.0
    for x in xs:
        n, best = x.bit_count(), 0.0
        for y, m in zip(ys, sizes):
            least, most = n * m / BITS, min(n, m)
            cut = CUT * (most - least) + least
            best = max(best, ((x & y).bit_count() - cut) / (most - cut) if most > cut else float(x == y))
        total += best
    return total / len(xs)


def corpus_rarity(docs: DataFrame) -> np.ndarray:
    """Ranks from the entropy levels of all windows of all texts; a thousand counters come to the driver."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(LEVELS + 1, np.int64)
        for b in batches:
            texts = [t or b"" for t in b.column("text").cast(pa.binary()).to_pylist()]
            for s, e in C.chunks(texts, 1 << 19):
                total += level_counts(texts[s:e])
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], names=["level", "n"])

    counts = np.zeros(LEVELS + 1, np.int64)
    for level, n in docs.select("text").mapInArrow(C.lean(work), "level long, n long").groupBy("level").agg(F.sum("n")).collect():
        counts[level] = n
    return rarity(counts)


def _range_of(c: Column, bounds: list) -> Column:
    """Index of the range that a value falls in, ranges by descending value; a balanced tree of comparisons."""

    def tree(low: int, high: int) -> Column:
        if low == high:
            return F.lit(low)
        mid = (low + high) // 2
        return F.when(c > F.lit(bounds[mid]), tree(low, mid)).otherwise(tree(mid + 1, high))

    return tree(0, len(bounds)).cast("int")


def in_order(docs: DataFrame, ranges: int) -> DataFrame:
    """(bucket, tail, doc_id, text) in partitions that hold whole buckets sorted by descending doc_id, each closed by its tail."""
    marks = docs.agg(F.percentile_approx("doc_id", [k / ranges for k in range(1, ranges)], 10 * ranges)).head()[0] if ranges > 1 else []
    bounds = sorted(set(marks or []), reverse=True)
    bucket = _range_of(F.col("doc_id"), bounds)  # nulls fail every comparison: last range
    heads = docs.select("doc_id", bucket.alias("bucket")).groupBy("bucket").agg(F.max("doc_id").alias("head"), F.count("*").alias("n")).orderBy("bucket").collect()
    before = [heads[k - 1]["bucket"] for k in range(len(heads))]  # the first one's tail-taker is the last
    plan = C.small_frame(docs.sparkSession, [(h["head"], b) for h, b in zip(heads, before)], head=pa.int64(), target=pa.int32()).groupBy("head").agg(F.collect_list("target").alias("targets"))
    own = F.array(F.struct(bucket.alias("bucket"), F.lit(0).alias("tail")))
    more = F.transform(F.coalesce("targets", F.array().cast("array<int>")), lambda t: F.struct(t.alias("bucket"), F.lit(1).alias("tail")))
    rows = docs.select("doc_id", "text").join(F.broadcast(plan), F.col("doc_id").eqNullSafe(F.col("head")), "left")
    rows = rows.select("doc_id", "text", F.xxhash64("text").alias("h"), F.explode(F.concat(own, more)).alias("to")).select("to.bucket", "to.tail", "doc_id", "text", "h")
    return rows.repartition(C.shuffle_parts(docs.sparkSession), "bucket").sortWithinPartitions("bucket", "tail", F.desc_nulls_last("doc_id"), "h").drop("h")


def edited(text: str, following: str) -> str:
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


_OUT = [("doc_id", pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64())]


def compared_with_next(docs: DataFrame, rank: np.ndarray) -> DataFrame:
    """Fingerprints of each text and of its edited text, and their likenesses."""
    shared = docs.sparkSession.sparkContext.broadcast(rank)
    schema = pa.schema(_OUT)

    def done(rows: list[tuple]) -> pa.RecordBatch:
        here = [k for k in range(len(rows) - 1) if not rows[k][1] and rows[k][0] == rows[k + 1][0]]
        changed = [edited(rows[k][3], rows[k + 1][3]).encode() for k in here]
        own = chains([r[3].encode() for r in rows], shared.value)
        other = chains(changed, shared.value)
        text = lambda f: base64.b64encode(f).decode()
        return C.batch_of(
            schema, doc_id=[rows[k][2] for k in here], n_chars=[len(rows[k][3]) for k in here], edited_sha256=[hashlib.sha256(t).hexdigest() for t in changed],
            fingerprint=[text(own[k]) for k in here], edited_fingerprint=[text(f) for f in other],
            near_edited=[likeness(own[k], f) for k, f in zip(here, other)], near_next=[likeness(own[k], own[k + 1]) for k in here])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []
        size = 0
        for b in batches:
            for bucket, tail, doc_id, text in zip(*(b.column(k).to_pylist() for k in range(4))):
                rows.append((bucket, tail, doc_id, text or ""))
                size += len(rows[-1][3])
                if size > 1 << 19 and len(rows) > 1:
                    yield done(rows)
                    rows, size = rows[-1:], len(rows[-1][3])
        if len(rows) > 1:
            yield done(rows)

    ranges = max(1, min(4096, 2 * C.shuffle_parts(docs.sparkSession)))
    ddl = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    return in_order(docs, ranges).mapInArrow(C.lean(work), ddl)


def op6_rare_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.read_table(spark, sf_dir, "documents", "doc_id", "text")
    return compared_with_next(docs, corpus_rarity(docs))
