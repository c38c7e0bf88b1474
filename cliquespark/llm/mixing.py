"""Mixing sources to target weights by a multivariate-hypergeometric splitting tree.

Every source is cut by hash into blocks, and its blocks are permuted for the mix at hand (its seed and number of shards).  The source's
target, in words, fixes its quota: how many blocks are drawn, in a second passage once more when the target exceeds the source.  A binary tree
over the output shards splits the vector of quotas: at every node the left half gets a multivariate-hypergeometric draw, the right half the
rest, so quotas add up exactly at each level and each shard holds a random but exact mix.  A shard draws its quota of each source as blocks
that no other shard draws, permutes the blocks it holds, whatever their source, and orders the rows within a block by hash: a row's place in
its shard is its block's start there plus its place in the block.

Only tables of sources x shards reach the driver.  A document's place in its source is its block's start plus its place in its block:
blocks are windows of their own, so a source with a third of all rows is many small windows.

Defined results: null text is empty (size 0, never taken); a null source is a source of its own, last in order; repeated rows are counted
each, ties are ordered by doc_id and text hash (equal rows are interchangeable); an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common as C

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (3, 1, 2)
BLOCK_ROWS, MOST_BLOCKS = 512, 1 << 16
#: Blocks of all sources together: twice as many draws are within the range of the generator's hypergeometric draws.
ALL_BLOCKS = 1 << 28
#: Sources are what a mix is configured by; more than this is a mistake in the input, not a mix.
MOST_SOURCES = 1 << 17


def targets(sizes: list[int], weights: list[float], budget: float, most: float = 2.0) -> list[float]:
    """Shares of the budget by weight; none above `most` times its size, what is cut goes to the others by weight."""
    out, open_ = [0.0] * len(sizes), set(range(len(sizes)))
    left = float(budget)
    while open_:
        total = sum(weights[k] for k in open_)
        over = [k for k in open_ if left * weights[k] / total > most * sizes[k]]
        if not over:
            for k in open_:
                out[k] = left * weights[k] / total
            break
        for k in over:
            out[k] = most * sizes[k]
        left -= sum(out[k] for k in over)
        open_ -= set(over)
    return out


def split_tree(quotas: np.ndarray, shards: int, seed: int) -> np.ndarray:
    """quotas[source] cut into [source, shard] by hypergeometric draws down a binary tree; rows add up exactly."""
    out = np.zeros((len(quotas), shards), np.int64)
    stack = [(quotas.astype(np.int64), 0, shards)]
    while stack:
        here, low, high = stack.pop()
        if high - low == 1:
            out[:, low] = here
            continue
        mid = (low + high) // 2
        share = int(round(here.sum() * (mid - low) / (high - low)))
        left = _draw(np.random.default_rng([seed, low, high]), here, share)
        stack += [(left, low, mid), (here - left, mid, high)]
    return out


def _draw(rng: np.random.Generator, quotas: np.ndarray, share: int) -> np.ndarray:
    """A multivariate-hypergeometric draw, one source after the other."""
    left, rest = np.zeros_like(quotas), int(quotas.sum())
    for k, q in enumerate(quotas):
        rest -= int(q)
        left[k] = rng.hypergeometric(int(q), rest, share) if share else 0
        share -= int(left[k])
    return left


def sized(docs: DataFrame) -> DataFrame:
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select("doc_id", F.when(F.col("source").isNull(), "-").otherwise(F.concat(F.lit("+"), "source")).alias("key"), F.regexp_count(text, F.lit(WORD)).cast("long").alias("size"), F.xxhash64(text).alias("text_hash"))


def mixed(rows: DataFrame, budget: float = 1.5, most: float = 2.0, weights: tuple[float, ...] = WEIGHTS, shards: int = 40, seed: int = 1) -> DataFrame:
    """rows(doc_id, key, size, text_hash) + source_size, target, taken, and for both passages the words taken, the shard and the place there.

    taken counts words: a document that lies on the end of its source's target gives only its first words.  Places order a shard's rows;
    where nothing is taken of a row they have a gap.
    """
    spark = rows.sparkSession
    per = rows.groupBy("key").agg(F.sum("size"), F.count("*")).limit(MOST_SOURCES + 1).collect()
    if len(per) > MOST_SOURCES:
        raise ValueError(f"more than {MOST_SOURCES} sources")
    per = sorted(per, key=lambda r: (r[0] == "-", r[0]))
    sizes = [int(r[1]) for r in per]
    goal = targets(sizes, [weights[k % len(weights)] for k in range(len(per))], budget * sum(sizes), most)
    blocks = [max(1, min(MOST_BLOCKS, ALL_BLOCKS // len(per), -(-r[2] // BLOCK_ROWS))) for r in per]
    source = C.small_frame(spark, [(r[0], s, g, b) for r, s, g, b in zip(per, sizes, goal, blocks)], key=pa.string(), source_size=pa.int64(), target=pa.float64(), blocks=pa.int32())
    whole = F.xxhash64("doc_id", "text_hash", "key", F.lit(seed))
    dealt = rows.join(F.broadcast(source), "key").withColumn("shuffle_key", whole).withColumn("block", F.pmod(whole, F.col("blocks").cast("long")).cast("int"))

    block = dealt.groupBy("key", "block").agg(F.sum("size").alias("block_size"), F.count("*").alias("block_rows"))
    turn = Window.partitionBy("key").orderBy(F.xxhash64("block", "key", F.lit(seed), F.lit(shards)), "block")
    block = block.withColumn("rank", F.row_number().over(turn)).withColumn("block_start", F.sum("block_size").over(turn.rowsBetween(Window.unboundedPreceding, 0)) - F.col("block_size"))
    block = C.stored(block.drop("block_size"), "blocks")

    # blocks that the target touches, in the first and in the second passage
    ends = block.join(F.broadcast(source), "key").groupBy("key").agg(
        F.count(F.when(F.col("block_start") < F.floor("target"), 1)).alias("one"), F.count(F.when(F.col("block_start") + F.col("source_size") < F.floor("target"), 1)).alias("two"))
    drawn = {r[0]: (r[1], r[2]) for r in ends.collect()}
    quotas = np.array([sum(drawn.get(r[0], (0, 0))) for r in per], np.int64)
    plan = split_tree(quotas, shards, seed).cumsum(axis=1) if len(per) else np.zeros((0, shards))
    plan = C.small_frame(spark, [(r[0], drawn.get(r[0], (0, 0))[0], [int(x) for x in row]) for r, row in zip(per, plan)], key=pa.string(), first_draws=pa.int64(), ends=pa.list_(pa.int64()))

    # each shard's blocks in an order of its own
    drawn_by = lambda draw: F.size(F.filter("ends", lambda e: e <= draw))
    goal_words = F.floor("target")
    draws = block.join(F.broadcast(source.select("key", "source_size", "target")), "key").join(F.broadcast(plan), "key").select("key", "block", "block_rows", F.explode(F.array(
        F.struct(F.lit(1).alias("passage"), F.when(F.col("block_start") < goal_words, drawn_by(F.col("rank") - 1)).alias("shard")),
        F.struct(F.lit(2).alias("passage"), F.when(F.col("block_start") + F.col("source_size") < goal_words, drawn_by(F.col("first_draws") + F.col("rank") - 1)).alias("shard")))).alias("draw"))
    draws = draws.select("key", "block", "block_rows", "draw.*").filter("shard is not null")
    before = Window.partitionBy("shard").orderBy(F.xxhash64("shard", "passage", "key", "block", F.lit(seed)), "key", "block", "passage").rowsBetween(Window.unboundedPreceding, -1)
    draws = draws.withColumn("at", F.coalesce(F.sum("block_rows").over(before), F.lit(0)))
    of = lambda passage, c, name: F.max(F.when(F.col("passage") == passage, F.col(c))).alias(name)
    draws = draws.groupBy("key", "block").agg(of(1, "shard", "first_shard"), of(1, "at", "first_at"), of(2, "shard", "second_shard"), of(2, "at", "second_at"))
    block = C.stored(block.drop("block_rows", "rank").join(draws, ["key", "block"], "left"), "drawn-blocks")

    within = Window.partitionBy("key", "block").orderBy("shuffle_key", "doc_id", "text_hash", "size")
    start = F.col("block_start") + F.sum("size").over(within.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")
    out = dealt.join(block, ["key", "block"]).withColumn("start", start).withColumn("place", F.row_number().over(within) - 1)
    cut = lambda from_: F.least(F.greatest(goal_words - from_, F.lit(0)), F.col("size"))
    out = out.withColumn("first", cut(F.col("start"))).withColumn("second", cut(F.col("start") + F.col("source_size")))
    where = lambda passage: [F.when(F.col(passage) > 0, F.col(f"{passage}_shard")).alias(f"{passage}_shard"), F.when(F.col(passage) > 0, F.col(f"{passage}_at") + F.col("place")).alias(f"{passage}_place")]
    return out.select(
        "doc_id", "key", "size", "source_size", "target", (F.col("first") + F.col("second")).alias("taken"), F.col("first").alias("first_taken"), F.col("second").alias("second_taken"),
        *where("first"), *where("second"), "text_hash")


def op9_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = C.stored(sized(C.read_table(spark, sf_dir, "documents", "doc_id", "text", "source")), "sized")
    return mixed(rows).select("doc_id", "size", "source_size", "target", "taken", "first_shard", "first_place", "second_shard", "second_place")
