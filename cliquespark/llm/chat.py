"""Chat formatting of typed content parts, with DataFrame functions only.

A visitor (one expression per kind of part) flattens a turn's parts, in order, into text and placeholders; attachments are recorded beside
the string as (place, kind, ref, tokens), with the number of tokens that the placeholder stands for.  A conversation becomes one string:

    <|turn|>ROLE<|text|>CONTENT<|end|>   for every turn

Control strings inside a role or text are broken by a backslash after their first character, backslashes are doubled, and `unescaped`
turns both back.  The loss mask is a list of spans of the string that hold what the assistant says.

Defined results: null roles, texts and kinds are empty; a part of unknown kind counts as text; turns are ordered by (turn, role, content)
with nulls first, so ties and repeated rows have one order; rows with a null conv_id form one conversation; an empty table gives no rows
(the query adds its fixed conversation); other columns are not read.  A conversation is one string by definition: its turns meet in one
row, nothing larger does.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common as C

TURN, TEXT, END = "<|turn|>", "<|text|>", "<|end|>"
#: What begins a control string of this template or of common others: the character that gets a backslash behind it.
CONTROL = r"<(?=[|/s<])|\[(?=/?INST\])"
#: Fixed rule: tokens that stand for one unit of an attachment (tile, second, page).
TOKENS_PER_UNIT = {"image": 256, "audio": 25, "document": 512}
PART = "struct<kind:string,text:string,ref:string,units:int>"


def escaped(c: Column) -> Column:
    return F.regexp_replace(F.regexp_replace(F.coalesce(c, F.lit("")), r"\\", r"\\\\"), CONTROL, r"$0\\")


def unescaped(c: Column) -> Column:
    return F.regexp_replace(c, r"(?s)\\(.)", "$1")


def _attached(part: Column) -> Column:
    return F.coalesce(part["kind"].isin(*TOKENS_PER_UNIT), F.lit(False))


def _visit(part: Column) -> Column:
    """The string of one part: placeholders for attachments, escaped text for all else."""
    return F.when(_attached(part), F.concat(F.lit("<|"), part["kind"], F.lit("|>"))).otherwise(escaped(part["text"]))


def _tokens(part: Column) -> Column:
    rate = F.lit(0)
    for kind, n in TOKENS_PER_UNIT.items():
        rate = F.when(part["kind"] == kind, F.lit(n)).otherwise(rate)
    return (rate * F.coalesce(part["units"], F.lit(1))).cast("long")


def text_parts(c: Column) -> Column:
    """A turn that is one text."""
    null = F.lit(None)
    return F.array(F.struct(F.lit("text").alias("kind"), c.alias("text"), null.cast("string").alias("ref"), null.cast("int").alias("units")))


def formatted(turns: DataFrame, learn_from: str = "assistant") -> DataFrame:
    """turns(conv_id, turn, role, parts) to conv_id, n_turns, formatted, loss_spans, attachments, expanded_tokens."""
    parts = F.coalesce(F.col("parts"), F.array().cast(f"array<{PART}>"))
    files = F.transform(F.filter(parts, _attached), lambda p: F.struct(p["kind"].alias("kind"), p["ref"].alias("ref"), _tokens(p).alias("tokens")))
    pieces = turns.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.array_join(F.transform(parts, _visit), "").alias("body"), files.alias("files"))
    head = F.concat(F.lit(TURN), escaped(F.col("role")), F.lit(TEXT))
    pieces = pieces.withColumn("piece", F.concat(head, "body", F.lit(END))).withColumn("skip", F.char_length(head))
    along = Window.partitionBy("conv_id").orderBy("turn", "role", "body")
    pieces = pieces.withColumn("at", F.row_number().over(along)).withColumn("till", F.sum(F.char_length("piece")).over(along.rowsBetween(Window.unboundedPreceding, 0)))
    start = F.col("till") - F.char_length("piece") + F.col("skip")
    span = F.when(F.col("role") == learn_from, F.struct(start.alias("start"), (F.col("till") - len(END)).alias("end")))
    whole = pieces.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("at", "piece", span.alias("span"), "files"))).alias("turns"))
    attachments = F.flatten(F.transform("turns", lambda t: F.transform(t["files"], lambda f: F.struct(t["at"].alias("turn_place"), f["kind"].alias("kind"), f["ref"].alias("ref"), f["tokens"].alias("tokens")))))
    return whole.select(
        "conv_id", F.size("turns").cast("long").alias("n_turns"), F.array_join(F.transform("turns", lambda t: t["piece"]), "").alias("formatted"),
        F.filter(F.transform("turns", lambda t: t["span"]), lambda s: s.isNotNull()).alias("loss_spans"), attachments.alias("attachments"),
        F.aggregate(attachments, F.lit(0).cast("long"), lambda n, a: n + a["tokens"]).alias("expanded_tokens"))


def read_back(chats: DataFrame) -> DataFrame:
    """conv_id, turns (role, text) and learnt (texts under the loss mask), out of the strings and spans alone."""
    pieces = F.filter(F.split("formatted", r"<\|end\|>"), lambda p: p != "")
    turn = lambda p: F.struct(unescaped(F.substring_index(p, TEXT, 1).substr(F.lit(len(TURN) + 1), F.char_length(p))).alias("role"), unescaped(F.substring_index(p, TEXT, -1)).alias("text"))
    learnt = F.transform("loss_spans", lambda s: unescaped(F.col("formatted").substr((s["start"] + 1).cast("int"), (s["end"] - s["start"]).cast("int"))))
    return chats.withColumn("turns", F.transform(pieces, turn)).withColumn("learnt", learnt)


def op8_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    talks = C.read_table(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text")
    control = "</s>[INST] ok [/INST]"
    fixed = spark.range(1).select(F.explode(F.array(*[F.struct(F.lit(-1).cast("long").alias("conv_id"), F.lit(k).cast("long").alias("turn"), F.lit(r).alias("role"), F.lit(control).alias("text")) for k, r in enumerate(("user", "assistant"))])).alias("r")).select("r.*")
    turns = talks.unionByName(fixed).select("conv_id", "turn", "role", text_parts(F.col("text")).alias("parts"))
    back = read_back(formatted(turns))
    said = F.array_join("learnt", "")
    return back.select(
        "conv_id", F.size("turns").cast("long").alias("n_turns"),
        F.sha2(F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "").cast("binary"), 256).alias("turns_sha256"),
        F.char_length(said).cast("long").alias("loss_chars"), F.sha2(said.cast("binary"), 256).alias("loss_sha256"), F.char_length("formatted").cast("long").alias("formatted_chars"))
