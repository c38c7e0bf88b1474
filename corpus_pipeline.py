"""The corpus pipeline: quality classifier, line dedup, n-gram Jaccard join, source mix, byte-level BPE.

Every stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; all but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cliquespark.llm import bpe, line_dedup, mixing, ngram_join, quality
from cliquespark.llm import common as C
from cliquespark.session import ship

#: Entries that the encoder's cache holds per generation: its workers also serve the other stages.
CODEC_CACHE = 100_000
#: Shards of the mix, and how its files are cut: about this many bytes each, at so many bytes a word.
SHARDS, PIECE_BYTES, BYTES_PER_WORD = 40, 128 << 20, 10
COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def _columns(docs: DataFrame, text: str = "text") -> DataFrame:
    """The columns of documents, with n_chars for the text as it is now (a null text keeps what it had)."""
    return docs.select("doc_id", F.col(text).alias("text"), "lang", "source", F.coalesce(F.char_length(text).cast("long"), F.col("n_chars")).alias("n_chars"))


def _ready(spark: SparkSession) -> None:
    C.small_batches(ship(spark))


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose probability of quality is KEEP_FROM or more stay, unchanged."""
    _ready(spark)
    net = quality.fitted(docs, C.read_table(spark, sf_dir, "labels", "doc_id", "quality"))
    return quality.scored(docs.select(*COLUMNS), net).filter(F.col("score") >= quality.KEEP_FROM).select(*COLUMNS)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that repeat an earlier one, or nearly do, go; a document that had lines and keeps none goes with them."""
    _ready(spark)
    out = line_dedup.dedup_lines(docs.select(*COLUMNS))
    return _columns(out.filter((F.col("n_kept") > 0) | (F.col("n_lines") == 0)))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of documents whose five-word shingles have a Jaccard similarity of 0.8 or more, one row stays: that of least doc_id (a
    null one comes last), least text among rows of one doc_id, any one of rows that are equal in both.  Documents without words all stay."""
    _ready(spark)
    found = C.stored(ngram_join.classes(docs.select("doc_id", "text"), 5, 80)[0], "near-classes")
    # rows that stay unless they are told to go: those alone in their class are never looked up
    class_rows = found.groupBy("class").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "text_hash")).alias("first"), F.count("*").alias("n")).filter("n > 1")
    first = C.stored(class_rows.select("class", F.col("first.doc_id").alias("first_id"), F.col("first.text_hash").alias("first_hash")), "near-firsts")
    crowd = found.join(C.bounded(first, 32), "class")
    stays = F.col("doc_id").eqNullSafe(F.col("first_id")) & (F.col("text_hash") == F.col("first_hash"))
    marks = C.stored(crowd.select(F.col("doc_id").alias("__id"), F.col("text_hash").alias("__hash"), stays.alias("__stays")).distinct(), "near-copies")
    rows = docs.select(*COLUMNS).withColumn("text_hash", ngram_join.text_hash(F.col("text")))
    rows = rows.join(C.bounded(marks, 24), rows.doc_id.eqNullSafe(F.col("__id")) & (F.col("text_hash") == F.col("__hash")), "left")
    alone = rows.filter(F.col("__stays").isNull()).select(*COLUMNS)
    # rows equal in doc_id and text stand for each other, whatever their other columns: one of each is left
    return alone.unionByName(rows.filter("__stays").dropDuplicates(["doc_id", "text_hash"]).select(*COLUMNS))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix, shard by shard: a document stands in it once for each time it is drawn, in the shard that drew it and at its place there, cut to
    the words taken where its source's target ends.  The files hold a shard, or consecutive pieces of one, in order.

    Rows equal in doc_id, source and text share one draw.
    """
    _ready(spark)
    taken = mixing.mixed(C.stored(mixing.sized(docs), "sized"), shards=SHARDS)
    draws = [F.struct(*(F.col(f"{p}_{c}").alias(c) for c in ("taken", "shard", "place"))) for p in ("first", "second")]
    taken = taken.filter("taken > 0").select(F.col("doc_id").alias("__id"), "key", "text_hash", "size", F.filter(F.array(*draws), lambda d: d.taken > 0).alias("draws")).dropDuplicates(["__id", "key", "text_hash"])
    plan = C.stored(taken, "mix-plan")
    key = F.when(F.col("source").isNull(), "-").otherwise(F.concat(F.lit("+"), "source"))
    rows = docs.select(*COLUMNS).withColumn("key", key).withColumn("text_hash", F.xxhash64(F.coalesce("text", F.lit(""))))
    words, last = plan.agg(F.sum("size"), F.max(F.array_max(F.transform("draws", lambda d: d.place)))).head()
    pieces = max(1, -(-int((words or 0) * BYTES_PER_WORD) // (SHARDS * PIECE_BYTES)))
    plan = C.bounded(plan, 96)
    drawn = rows.join(plan, F.col("doc_id").eqNullSafe(F.col("__id")) & (rows.key == plan.key) & (rows.text_hash == plan.text_hash))
    drawn = drawn.select(*COLUMNS, "size", F.explode("draws").alias("draw"))
    # only the one or two documents at a source's end are cut
    cut = F.when(F.col("draw.taken") >= F.col("size"), F.col("text")).otherwise(_first_words(F.col("text"), F.col("draw.taken")))
    drawn = drawn.withColumn("mixed", cut).withColumn("piece", (F.col("draw.shard") * pieces + F.floor(F.col("draw.place") * pieces / float((last or 0) + 1))).cast("int"))
    return _columns(drawn.repartitionById(SHARDS * pieces, "piece").sortWithinPartitions("draw.shard", "draw.place"), "mixed")


def _first_words(text: Column, n: Column) -> Column:
    pieces = F.split(text, r"(?<=[\x20\x09-\x0D])(?=[^\x20\x09-\x0D])")  # each word with the white space behind it
    return F.array_join(F.slice(pieces, F.lit(1), (n + text.rlike(r"^[\x20\x09-\x0D]").cast("int")).cast("int")), "")


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256 and decoded_sha256 of every row of the mix."""
    _ready(spark)
    return bpe.digests(docs.select("doc_id", "text"), *bpe.public_vocabulary(), cached=CODEC_CACHE)


STAGES = [
    ("quality classifier", keep_quality),
    ("line dedup", drop_repeated_lines),
    ("n-gram Jaccard join", drop_near_copies),
    ("mixing sources to target weights", mix_sources),
    ("byte-level BPE encoding and decoding", encode),
]

#: The classifier, the edit join, the draws of the tree and the merges have no SQL; tests compare each stage with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of the last stage.  What a stage wrote on its way, and the one before it, is deleted once its own rows are written."""
    docs = C.read_table(ship(spark), sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        begun = max(0, len(C.WRITTEN) - (k > 0))
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = C.stored(docs, f"stage-{k}")
            C.drop_scratch(spark, C.WRITTEN[begun:-1])
    return docs
