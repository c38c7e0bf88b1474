"""Quality classifier: a byte-level convolutional network in NumPy.

Bytes are embedded, overlapping chunks of the whole document go through learned filters, each filter's greatest response is kept
(max-pooling over all chunks), and one logistic unit combines them into a probability that the label is 1.

Once learnt, bytes' values and filters are rounded to whole steps so small that every response is a sum of integers that single precision
holds exactly: whatever block of text a chunk is computed in, its response is the same to the last bit, and so is a text's score.

The network learns on the driver from a bounded sample of labelled rows: for each class the TRAIN_ROWS rows of least hash among those of at
most TRAIN_BYTES bytes (documented bounds; the learning set of any corpus fits the driver).  Scoring reads every byte of every document, in
Python workers, with memory bounded by a block of text; the weights are some 50 kB and are broadcast.

Defined results: null is the empty text, scored as one chunk of padding; texts of any length are scored whole; equal texts have equal
scores; rows without a label are scored alike; if the labels hold one class only, or none, every score is the share of label 1 (0.5 for
none); columns of documents other than doc_id and text are never inputs of a score.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

WIDTH, STRIDE, EMBED, FILTERS = 16, 8, 8, 32
TRAIN_ROWS, TRAIN_BYTES = 2048, 1 << 15
STEPS, BATCH, RATE = 500, 64, 0.01
PAD = 256
#: Steps from 0 to the largest value of a byte and to the largest of a filter; WIDTH * EMBED products and an offset stay below 2**24.
VALUE_STEPS, FILTER_STEPS = 96, 960
KEEP_FROM = 0.3


@dataclass
class ByteNet:
    embed: np.ndarray  # (257, EMBED); the last row, for padding, stays 0
    filters: np.ndarray  # (WIDTH * EMBED, FILTERS)
    offset: np.ndarray  # (FILTERS,)
    weight: np.ndarray  # (FILTERS,)
    bias: np.ndarray  # (1,)

    @classmethod
    def fresh(cls, seed: int) -> ByteNet:
        rng = np.random.default_rng(seed)
        embed = rng.normal(0, 0.5, (257, EMBED)).astype(np.float32)
        embed[PAD] = 0
        filters = rng.normal(0, 1 / np.sqrt(WIDTH * EMBED), (WIDTH * EMBED, FILTERS)).astype(np.float32)
        return cls(embed, filters, np.zeros(FILTERS, np.float32), rng.normal(0, 0.1, FILTERS).astype(np.float32), np.zeros(1, np.float32))

    def settled(self) -> ByteNet:
        """The network in whole steps: products of bytes' values (up to VALUE_STEPS) and filters (up to FILTER_STEPS) add up to less than
        2**24 over a chunk.  The steps' sizes move into offset and weight."""
        value, filter_ = np.abs(self.embed).max() / VALUE_STEPS or 1.0, np.abs(self.filters).max(axis=0) / FILTER_STEPS
        filter_ = np.where(filter_ == 0, 1.0, filter_)
        step = (value * filter_).astype(np.float64)
        return ByteNet(np.rint(self.embed / value).astype(np.float32), np.rint(self.filters / filter_).astype(np.float32), np.rint(self.offset / step).clip(-(1 << 22), 1 << 22).astype(np.float32), self.weight.astype(np.float64) * step, self.bias.astype(np.float64))

    def parts(self) -> list[np.ndarray]:
        return [self.embed, self.filters, self.offset, self.weight, self.bias]

    def responses(self, symbols: np.ndarray) -> np.ndarray:
        """Filter responses (chunks, FILTERS) of a symbol array whose length is a multiple of STRIDE, plus WIDTH - STRIDE at the end."""
        x = self.embed[symbols]
        chunks = np.lib.stride_tricks.sliding_window_view(x.reshape(-1), WIDTH * EMBED)[:: STRIDE * EMBED]
        return np.ascontiguousarray(chunks) @ self.filters + self.offset

    def scores(self, texts: list[bytes]) -> np.ndarray:
        symbols, starts = padded(texts)
        pooled = np.full((len(texts), FILTERS), -np.inf, np.float32)
        block = 1 << 12  # chunks at once
        chunks = (len(symbols) - (WIDTH - STRIDE)) // STRIDE
        owner = np.repeat(np.arange(len(texts)), np.diff(np.append(starts, chunks)))
        last = np.append(starts[1:], chunks) - 1  # chunks that reach into the next document
        for low in range(0, chunks, block):
            high = min(chunks, low + block)
            out = self.responses(symbols[low * STRIDE: high * STRIDE + WIDTH - STRIDE])
            cross = last[(last >= low) & (last < high)] - low
            out[cross] = -np.inf
            first, rows = np.unique(owner[low:high], return_index=True)
            pooled[first] = np.maximum(pooled[first], np.maximum.reduceat(out, rows, axis=0))
        # a sum along each row: unlike a matrix product, it does not depend on the other rows
        return sigmoid((np.maximum(pooled, 0).astype(np.float64) * self.weight).sum(axis=1) + float(self.bias[0]))


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -60, 60)))


def padded(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """All texts as one symbol array, each followed by padding up to a whole chunk that no other text reaches; first chunks of each."""
    sizes = np.array([max(1, -(-len(t) // STRIDE)) + 1 for t in texts], np.int64)
    starts = np.cumsum(sizes) - sizes
    symbols = np.full(int(sizes.sum()) * STRIDE + WIDTH - STRIDE, PAD, np.int16)
    for t, s in zip(texts, starts * STRIDE):
        symbols[s: s + len(t)] = np.frombuffer(t, np.uint8)
    return symbols, starts


def trained(texts: list[bytes], labels: np.ndarray, seed: int = 5) -> ByteNet | float:
    """The network, or the share of label 1 where there is nothing to tell apart."""
    if not len(labels) or labels.min() == labels.max():
        return float(labels.mean()) if len(labels) else 0.5
    rng, net = np.random.default_rng(seed), ByteNet.fresh(seed)
    net.bias[0] = np.log(labels.mean() / (1 - labels.mean()))
    moments = [(np.zeros_like(p), np.zeros_like(p)) for p in net.parts()]
    classes = [np.flatnonzero(labels == k) for k in (0, 1)]
    offsets = np.arange(WIDTH)
    for step in range(1, STEPS + 1):
        pick = np.concatenate([rng.choice(c, BATCH // 2) for c in classes])
        symbols, starts = padded([texts[k] for k in pick])
        out = net.responses(symbols)
        ends = np.append(starts[1:], len(out))
        best = np.stack([s + out[s: e - 1].argmax(axis=0) for s, e in zip(starts, ends)])  # (BATCH, FILTERS)
        pooled = np.take_along_axis(out, best, axis=0)
        kept = np.maximum(pooled, 0)
        wrong = (sigmoid(kept @ net.weight + net.bias[0]) - labels[pick]).astype(np.float32) / len(pick)
        back = wrong[:, None] * net.weight * (pooled > 0)
        where = symbols[best[..., None] * STRIDE + offsets].astype(np.int64)  # (BATCH, FILTERS, WIDTH)
        x = net.embed[where].reshape(len(pick), FILTERS, WIDTH * EMBED)
        d_filters = np.einsum("bf,bfw->wf", back, x)
        d_embed = np.zeros_like(net.embed)
        np.add.at(d_embed, where.reshape(-1), (back[..., None] * net.filters.T[None]).reshape(-1, EMBED))
        d_embed[PAD] = 0
        grads = [d_embed, d_filters, back.sum(axis=0), kept.T @ wrong + 1e-4 * net.weight, np.array([wrong.sum()], np.float32)]
        rate = RATE * min(1.0, 2 * (1 - step / (STEPS + 1)))
        for p, g, (m, v) in zip(net.parts(), grads, moments):
            m += 0.1 * (g - m)
            v += 0.01 * (g * g - v)
            p -= rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-7)
    return net.settled()


def held_out(doc_id: Column) -> Column:
    """Rows that learning never sees."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(5)) == 0, F.lit(False))


def fitted(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS, seed: int = 5) -> ByteNet | float:
    known = labels.filter("doc_id is not null and quality in (0, 1)").filter(~held_out(F.col("doc_id"))).select("doc_id", F.col("quality").cast("int").alias("y")).distinct()
    picks = None
    for y in (0, 1):
        one = known.filter(F.col("y") == y).orderBy(F.xxhash64("doc_id", F.lit(seed)), "doc_id").limit(rows)
        picks = one if picks is None else picks.unionByName(one)
    short = docs.select("doc_id", "text").filter(F.octet_length("text") <= TRAIN_BYTES)
    sample = short.join(F.broadcast(picks), "doc_id").select("y", "text", F.xxhash64("doc_id", F.lit(seed)).alias("h"), "doc_id")
    sample = sorted(sample.limit(4 * rows).collect(), key=lambda r: (r.h, r.doc_id, r.y, r.text))
    return trained([r.text.encode() for r in sample], np.array([r.y for r in sample], np.float64), seed)


def scored(docs: DataFrame, net: ByteNet | float) -> DataFrame:
    """All columns of docs but a former score, + score."""
    held = [c for c in docs.columns if c != "score"]
    if isinstance(net, float):
        return docs.select(*held, F.lit(net).alias("score"))
    shared = docs.sparkSession.sparkContext.broadcast(net)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = [t or b"" for t in b.column("text").cast(pa.binary()).to_pylist()]
            for s, e in C.chunks(texts, 1 << 21):
                score = pa.array(shared.value.scores(texts[s:e]))
                yield pa.RecordBatch.from_arrays([*(b.column(c).slice(s, e - s) for c in held), score], names=[*held, "score"])

    return docs.select(*held).mapInArrow(C.lean(work), ", ".join([*(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in held), "score double"]))


def op7_byte_cnn(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.read_table(spark, sf_dir, "documents", "doc_id", "text")
    net = fitted(docs, C.read_table(spark, sf_dir, "labels", "doc_id", "quality"))
    out = scored(docs.select("doc_id", "text"), net)
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= KEEP_FROM).cast("int").alias("predicted"))
