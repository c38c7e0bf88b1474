"""Graphs of the applications, over ordinary tables and generated."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.graph import Graph
from ..operators.groups import GroupGraph
from ..plans.storage import hinted, stored


def read_table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def _upper(left: DataFrame, right: DataFrame, row_bytes: int) -> DataFrame:
    """Pairs with left.v < right.w; the right side's size is checked before it is broadcast."""
    return left.join(hinted(right, row_bytes), F.col("v") < F.col("w"))


def _graph(vertices: DataFrame, pairs: DataFrame) -> Graph:
    return Graph(vertices.select("v"), pairs.select(F.col("v").alias("src"), F.col("w").alias("dst")))


# -- coding theory -------------------------------------------------------------------------------------------------------

def coding_graph(spark: SparkSession, n: int, d: int, fix_zero: bool = False) -> Graph:
    """All words of n bits, adjacent at Hamming distance d or more; with fix_zero only the neighbours of the zero word (a code of one more
    word, by symmetry)."""
    words = spark.range(1 << n).select(F.col("id").alias("v"))
    if fix_zero:
        words = words.filter(F.bit_count("v") >= d)
    return _graph(words, _upper(words, words.withColumnRenamed("v", "w"), 8).filter(F.bit_count(F.col("v").bitwiseXOR(F.col("w"))) >= d))


def observed_words(df: DataFrame, n: int, column: str = "embedding") -> DataFrame:
    """Distinct n-bit words of the signs of an array's first n elements (1: positive)."""
    word = F.lit(0).cast("long")
    for k in range(n):
        word = word + F.when(F.coalesce(F.element_at(column, k + 1), F.lit(0.0)) > 0, 1 << k).otherwise(0)
    return df.select(word.alias("v")).distinct()


def observed_coding_graph(df: DataFrame, n: int, d: int, column: str = "embedding") -> Graph:
    words = observed_words(df, n, column)
    return _graph(words, _upper(words, words.withColumnRenamed("v", "w"), 8).filter(F.bit_count(F.col("v").bitwiseXOR(F.col("w"))) >= d))


def ring(n: int) -> list[tuple[int, int]]:
    return [(k, (k + 1) % n) for k in range(n)]


def error_words(base: list[tuple[int, int]], n: int, d: int) -> tuple[set[int], set[int]]:
    """Bit strings that errors of weight 1..d-1 induce through the base graph, and the masks of phase-only errors that induce none."""
    rows = [0] * n
    for a, b in base:
        rows[a] |= 1 << b
        rows[b] |= 1 << a
    induced, free = set(), set()
    level = {(0, 0, 0): None}  # word, phase part, next qubit
    for _ in range(d - 1):
        nxt = {}
        for word, flip, k in level:
            for q in range(k, n):
                for x, z in ((1, 0), (0, 1), (1, 1)):
                    w = word ^ (rows[q] if x else 0) ^ (1 << q if z else 0)
                    f = flip | (1 << q if x else 0)
                    nxt[(w, f, q + 1)] = None
                    induced.add(w)
                    if w == 0:
                        free.add(f)
        level = nxt
    induced.discard(0)
    free.discard(0)
    return induced, free


def quantum_coding_graph(spark: SparkSession, base: list[tuple[int, int]], n: int, d: int, around_zero: bool = True) -> Graph:
    """Codeword-stabilised codes: words that no undetected error hurts, adjacent when no error of weight below d turns one into the other;
    by default the neighbourhood of the zero word (the code has one more word).  The set of errors depends on n and d only."""
    induced, free = error_words(base, n, d)
    errors = spark.createDataFrame([(int(w),) for w in sorted(induced)], "e long")
    words = spark.range(1 << n).select(F.col("id").alias("v"))
    for mask in sorted(free):
        words = words.filter(F.bit_count(F.col("v").bitwiseAND(mask)) % 2 == 0)
    if around_zero:
        words = words.filter("v > 0").join(F.broadcast(errors), F.col("v") == F.col("e"), "left_anti")
    pairs = _upper(words, words.withColumnRenamed("v", "w"), 8)
    pairs = pairs.join(F.broadcast(errors), F.col("v").bitwiseXOR(F.col("w")) == F.col("e"), "left_anti")
    return _graph(words, pairs)


# -- paths through networks ----------------------------------------------------------------------------------------------

def order_hops(spark: SparkSession, sf_dir: str, below: int | None = None) -> DataFrame:
    """hops(path, pos, hop): the supplier nations of an order, in the order of its lines."""
    lines = read_table(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", "l_suppkey", "l_partkey")
    if below is not None:
        lines = lines.filter(F.col("l_orderkey") < below)
    suppliers = read_table(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey")
    along = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_suppkey", "l_partkey")
    hops = lines.join(suppliers, lines.l_suppkey == suppliers.s_suppkey)
    return hops.select(F.col("l_orderkey").alias("path"), F.row_number().over(along).alias("pos"), F.col("s_nationkey").cast("long").alias("hop"))


def event_hops(spark: SparkSession, sf_dir: str) -> DataFrame:
    """hops of a user's day: the types of its events in time."""
    events = read_table(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type")
    path = F.concat_ws(":", "user_id", F.to_date("ts"))
    return events.select(path.alias("path"), F.row_number().over(Window.partitionBy(path).orderBy("ts", "event_id")).alias("pos"), F.col("event_type").alias("hop"))


def conversation_hops(spark: SparkSession, sf_dir: str) -> DataFrame:
    """hops of a conversation: the length class of its turns (powers of two), in order."""
    turns = read_table(spark, sf_dir, "conversations", "conv_id", "turn", "text")
    size = F.floor(F.log2(F.char_length(F.coalesce("text", F.lit(""))) + 1)).cast("long")
    return turns.select(F.col("conv_id").alias("path"), F.row_number().over(Window.partitionBy("conv_id").orderBy("turn", "text")).alias("pos"), size.alias("hop"))


def path_links(hops: DataFrame) -> DataFrame:
    """(path, a, b): ordered hop-to-hop links that a path uses, each once."""
    along = Window.partitionBy("path").orderBy("pos")
    return hops.select("path", F.col("hop").alias("a"), F.lead("hop").over(along).alias("b")).filter("b is not null and a <> b").distinct()


def path_conflict_graph(hops: DataFrame, width: int = 1000) -> Graph:
    """Vertices are links a -> b of the paths (id a * width + b), adjacent when no path uses both."""
    links = path_links(hops).select("path", (F.col("a") * width + F.col("b")).cast("long").alias("v"))
    vertices = links.select("v").distinct()
    together = links.join(links.withColumnRenamed("v", "w"), "path").filter("v < w").select("v", "w").distinct()
    return _graph(vertices, _upper(vertices, vertices.withColumnRenamed("v", "w"), 8).join(together, ["v", "w"], "left_anti"))


def link_kinds(hops: DataFrame, region: DataFrame) -> DataFrame:
    """(path, pos, kind) of consecutive hops: sibling (same nation), peer (same region), up (to a higher region key) or down.
    region(hop, region)."""
    along = Window.partitionBy("path").orderBy("pos")
    steps = hops.select("path", "pos", F.col("hop").alias("a"), F.lead("hop").over(along).alias("b")).filter("b is not null")
    steps = steps.join(F.broadcast(region.select(F.col("hop").alias("a"), F.col("region").alias("ra"))), "a").join(F.broadcast(region.select(F.col("hop").alias("b"), F.col("region").alias("rb"))), "b")
    kind = F.when(F.col("a") == F.col("b"), "sibling").when(F.col("ra") == F.col("rb"), "peer").when(F.col("ra") < F.col("rb"), "up").otherwise("down")
    return steps.select("path", "pos", kind.alias("kind"))


def valley_free(kinds: DataFrame) -> DataFrame:
    """(path, ok): at most one peer link; after a peer or down link neither up nor peer; siblings are neutral."""
    before = Window.partitionBy("path").orderBy("pos").rowsBetween(Window.unboundedPreceding, -1)
    falling = F.coalesce(F.max(F.col("kind").isin("down", "peer").cast("int")).over(before), F.lit(0))
    marked = kinds.withColumn("bad", (falling == 1) & F.col("kind").isin("up", "peer"))
    return marked.groupBy("path").agg((F.max(F.col("bad").cast("int")) == 0).cast("int").alias("ok"))


# -- pairs of structures ---------------------------------------------------------------------------------------------------

def correspondence_graph(first: Graph, second: Graph, width: int, keep: str = "edges") -> Graph:
    """Vertices are pairs (x, m), id x * width + m; adjacent when x-y and m-n are both edges; with keep='edges_and_gaps' also when both are
    gaps between different vertices."""
    def pairs(a: DataFrame, b: DataFrame) -> DataFrame:
        both = a.select(F.col("src").alias("x"), F.col("dst").alias("y")).join(hinted(b.select(F.col("src").alias("m"), F.col("dst").alias("n")), 16), F.lit(True))
        return both.select((F.col("x") * width + F.col("m")).alias("v"), (F.col("y") * width + F.col("n")).alias("w"))

    vertices = first.vertices.select(F.col("v").alias("x")).join(hinted(second.vertices.select(F.col("v").alias("m")), 8), F.lit(True)).select((F.col("x") * width + F.col("m")).alias("v"))
    out = pairs(first.both, second.both)
    if keep == "edges_and_gaps":
        from ..operators.graph import complement

        out = out.unionByName(pairs(complement(first).both, complement(second).both))
    return _graph(vertices, out.filter("v < w").distinct())


def trade_graph(spark: SparkSession, sf_dir: str, year: int, nations: int = 25, quantity: float = 40, discount: float = 0.08, lines: int = 2) -> Graph:
    """Nations below `nations`, joined when at least `lines` large, discounted lines of the year went between them."""
    orders = read_table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate").filter(F.year("o_orderdate") == year)
    items = read_table(spark, sf_dir, "lineitem", "l_orderkey", "l_suppkey", "l_quantity", "l_discount").filter((F.col("l_quantity") >= quantity) & (F.col("l_discount") >= discount))
    customers = read_table(spark, sf_dir, "customer", "c_custkey", "c_nationkey").filter(F.col("c_nationkey") < nations)
    suppliers = read_table(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey").filter(F.col("s_nationkey") < nations)
    rows = items.join(orders, items.l_orderkey == orders.o_orderkey).join(customers, orders.o_custkey == customers.c_custkey).join(suppliers, items.l_suppkey == suppliers.s_suppkey)
    pairs = rows.select(F.least("c_nationkey", "s_nationkey").cast("long").alias("v"), F.greatest("c_nationkey", "s_nationkey").cast("long").alias("w")).filter("v < w")
    return _graph(spark.range(nations).select(F.col("id").alias("v")), pairs.groupBy("v", "w").count().filter(F.col("count") >= lines))


# -- generated and similarity graphs -----------------------------------------------------------------------------------------

def random_graph(spark: SparkSession, n: int, density: float, seed: int = 42) -> Graph:
    """G(n, density): a pair is kept when the first eight hex digits of md5('seed:u:v') are below density * 2**32."""
    limit = f"{int(density * 2**32):08x}"
    v = spark.range(n).select(F.col("id").alias("v"))
    key = F.substring(F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("v").cast("string"), F.col("w").cast("string"))), 1, 8)
    pairs = _upper(v, v.withColumnRenamed("v", "w"), 8)
    return _graph(v, pairs if density >= 1 else pairs.filter(key < limit))


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, t: s + t)
    return dot(a, b) / (F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def similarity_graph(df: DataFrame, tau: float, mode: str = "near", key: str = "vec_id", column: str = "embedding") -> Graph:
    """Vectors, adjacent at cosine tau or more ('near') or below tau ('far').  All pairs are the definition; block products do them at some
    10^9 pairs a second and core, with a block pair per task."""
    import numpy as np
    import pandas as pd

    spark = df.sparkSession
    rows = df.select(F.col(key).alias("v"), F.col(column).alias("x")).filter("x is not null")
    block = 512
    n_blocks = max(1, -(-rows.count() // block))
    rows = rows.withColumn("block", F.pmod(F.xxhash64("v"), F.lit(n_blocks)).cast("int"))
    dealt = (rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(n_blocks - 1))))
             .select("v", "x", "block", F.least("block", "other").alias("p"), F.greatest("block", "other").alias("q")))

    def product(key_, pdf):
        p, q = key_
        pdf = pdf.drop_duplicates("v")
        x = np.stack([np.asarray(t, np.float64) for t in pdf["x"]])
        x /= np.sqrt((x * x).sum(axis=1, keepdims=True))
        v, own = pdf["v"].to_numpy(), pdf["block"].to_numpy()
        left, right = np.flatnonzero(own == p), np.flatnonzero(own == q)
        c = x[left] @ x[right].T
        i, j = np.nonzero((c >= tau) if mode == "near" else (c < tau))
        a, b = v[left[i]], v[right[j]]
        keep = a < b if p == q else a != b
        return pd.DataFrame({"v": np.minimum(a, b)[keep], "w": np.maximum(a, b)[keep]})

    return _graph(rows.select("v"), dealt.groupBy("p", "q").applyInPandas(product, "v long, w long"))


#: Items of a group whose pairs one key makes.
SIDE = 1024


def _grouped(df: DataFrame, group: str | Column, item: str) -> DataFrame:
    return df.select((F.col(group) if isinstance(group, str) else group).alias("g"), F.col(item).cast("long").alias("v")).filter("g is not null and v is not null")


def _shared(df: DataFrame, group: str | Column, item: str) -> tuple[DataFrame, DataFrame]:
    """The items v, and (v, w, n): how many groups two items share."""
    rows = _grouped(df, group, item)
    # counted with repeats: whatever is not in here has SIDE items at most, and its pairs are made from one list
    crowds = rows.groupBy("g").count().filter(F.col("count") > SIDE)
    if not crowds.head(1):
        pairs = _pairs_of_lists(rows)
    else:
        crowds = hinted(stored(crowds, "crowds"), 32)
        pairs = _pairs_of_lists(rows.join(crowds, "g", "left_anti")).unionByName(_pairs_of_sides(rows.join(crowds, "g")))
    return rows.select("v").distinct(), pairs.groupBy("v", "w").agg(F.count("*").alias("n"))


def _pairs_of_lists(rows: DataFrame) -> DataFrame:
    """(v, w), v < w, for each group that two items are in: one shuffle, by the group."""
    lists = rows.repartition("g").distinct().groupBy("g").agg(F.collect_list("v").alias("items"))
    return lists.select("items", F.explode("items").alias("v")).select("v", F.explode("items").alias("w")).filter("v < w")


def _pairs_of_sides(rows: DataFrame) -> DataFrame:
    """The same for popular groups, rows (g, v, count): items are cut into sides, and each pair of sides is a key of its own, for many tasks."""
    laid = rows.distinct().withColumn("sides", F.ceil(F.col("count") / SIDE).cast("int")).withColumn("side", F.pmod(F.xxhash64("v"), F.col("sides")).cast("int"))
    laid = laid.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("sides") - 1))).select("g", "v", "side", F.least("side", "other").alias("x"), F.greatest("side", "other").alias("y"))
    pairs = laid.join(laid.select("g", "x", "y", F.col("v").alias("w"), F.col("side").alias("across")), ["g", "x", "y"])
    return pairs.filter((F.col("v") < F.col("w")) & ((F.col("x") == F.col("y")) | (F.col("side") != F.col("across")))).select("v", "w")


def co_occurrence_graph(df: DataFrame, group: str | Column, item: str, least: int = 1) -> Graph:
    """Items, adjacent when they share at least `least` groups."""
    def edges() -> DataFrame:
        items, pairs = _shared(df, group, item)
        return _graph(items, pairs.filter(F.col("n") >= least)).edges

    return GroupGraph(_grouped(df, group, item), least, edges)


def co_occurrence_graph_scaled(df: DataFrame, group: str | Column, item: str, per_vertex: float = 20, density: float = 0.4) -> Graph:
    """Items, adjacent when they share at least as many groups as the table asks for: the least count that leaves at most per_vertex edges a
    vertex and this density; if none does, the greatest count.  One row per distinct count comes to the driver."""
    items, pairs = _shared(df, group, item)
    pairs, n = stored(pairs, "shared"), items.count()
    most, edges, least = min(per_vertex * n, density * n * (n - 1) / 2), 0, None
    for count, m in pairs.groupBy("n").count().orderBy(F.desc("n")).collect():
        edges += m
        if least is not None and edges > most:
            break
        least = count
    return _graph(items, pairs.filter(F.col("n") >= F.lit(least)))


def interval_graph(events: DataFrame, seconds: int, user: str = "user_id", ts: str = "ts") -> Graph:
    """Users, adjacent when two events of theirs lie at most `seconds` apart: a range join by buckets of that width."""
    rows = events.select(F.col(user).alias("v"), F.col(ts).cast("timestamp").cast("double").alias("t")).filter("v is not null and t is not null")
    rows = rows.withColumn("cell", F.floor(F.col("t") / seconds))
    other = rows.select(F.col("v").alias("w"), F.col("t").alias("s"), F.explode(F.array(F.col("cell") - 1, F.col("cell"), F.col("cell") + 1)).alias("cell"))
    pairs = rows.join(other, "cell").filter((F.col("v") < F.col("w")) & (F.abs(F.col("t") - F.col("s")) <= seconds)).select("v", "w").distinct()
    return _graph(rows.select("v").distinct(), pairs)


def supplier_graph(spark: SparkSession, sf_dir: str, least: int) -> Graph:
    """Suppliers that share at least `least` orders."""
    return co_occurrence_graph(read_table(spark, sf_dir, "lineitem", "l_orderkey", "l_suppkey"), "l_orderkey", "l_suppkey", least)


def supplier_graph_scaled(spark: SparkSession, sf_dir: str, per_vertex: float = 20) -> Graph:
    """Suppliers that share many orders for their table: edges at every scale."""
    return co_occurrence_graph_scaled(read_table(spark, sf_dir, "lineitem", "l_orderkey", "l_suppkey"), "l_orderkey", "l_suppkey", per_vertex)


def part_graph(spark: SparkSession, sf_dir: str) -> Graph:
    return co_occurrence_graph(read_table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey"), "l_orderkey", "l_partkey", 1)


def minute_graph(spark: SparkSession, sf_dir: str, unit: str = "minute") -> Graph:
    return co_occurrence_graph(read_table(spark, sf_dir, "events", "ts", "user_id"), F.date_trunc(unit, "ts"), "user_id")


def shingle_graph(docs: DataFrame, k: int = 5, tau: float = 0.8, key: str = "doc_id", text: str = "text") -> Graph:
    """Documents of Jaccard similarity tau or more on word shingles.  The inverted index is joined on the shingles of a document that the fewest
    documents have (prefix filter on the global order of document frequency), so a common shingle is in no list unless a document has
    nothing rarer; exact counts decide."""
    words = F.filter(F.split(F.lower(F.coalesce(F.col(text), F.lit(""))), r"\s+"), lambda w: w != "")
    shingled = docs.select(F.col(key).alias("v"), words.alias("w")).filter(F.size("w") >= k)
    grams = F.array_distinct(F.transform(F.sequence(F.lit(1), F.size("w") - k + 1), lambda i: F.xxhash64(F.array_join(F.slice("w", i, k), " "))))
    rows = stored(shingled.select("v", F.explode(grams).alias("g")), "shingles")
    common = rows.groupBy("g").agg(F.count("*").alias("df"))
    sets = rows.join(common, "g").groupBy("v").agg(F.array_sort(F.collect_list(F.struct("df", "g"))).alias("s"))
    sets = stored(sets.select("v", F.transform("s", lambda x: x.g).alias("s"), F.size("s").alias("n")), "ordered-shingles")
    prefix = F.slice("s", F.lit(1), (F.col("n") - F.ceil(F.lit(tau) * F.col("n")) + 1).cast("int"))
    index = sets.select("v", "n", F.explode(prefix).alias("g"))
    pairs = index.join(index.select(F.col("v").alias("w"), F.col("n").alias("m"), "g"), "g").filter((F.col("v") < F.col("w")) & (F.col("n") >= tau * F.col("m")) & (F.col("m") >= tau * F.col("n"))).select("v", "w").distinct()
    both = pairs.join(sets.select("v", F.col("s").alias("a")), "v").join(sets.select(F.col("v").alias("w"), F.col("s").alias("b")), "w")
    common = F.size(F.array_intersect("a", "b"))
    return _graph(docs.select(F.col(key).alias("v")), both.filter(common >= tau * (F.size("a") + F.size("b") - common)))
