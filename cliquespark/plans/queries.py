"""Query registry of the graph engine: name -> (query, SQL or None).  Every query reads whole tables or generates its graph by rule."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import timemodel
from ..operators import engine, graph as G, ordering as O, partition as P, solve
from ..operators.graph import Graph
from ..operators.kernel import BitGraph
from ..sources import builders as B
from . import experiments as X

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


# -- graphs, in both languages ---------------------------------------------------------------------------------------------

def near(spark: SparkSession, sf_dir: str, tau: float = 0.2) -> Graph:
    return B.similarity_graph(B.read_table(spark, sf_dir, "embeddings", "vec_id", "embedding"), tau)


def near_sql(tau: float = 0.2) -> str:
    return f"""v AS (SELECT DISTINCT vec_id AS v FROM embeddings WHERE embedding IS NOT NULL),
x AS MATERIALIZED (SELECT vec_id AS v, embedding::DOUBLE[64] AS e FROM embeddings WHERE embedding IS NOT NULL),
e AS MATERIALIZED (SELECT a.v AS src, b.v AS dst FROM x a JOIN x b ON a.v < b.v WHERE array_cosine_similarity(a.e, b.e) >= {tau})"""


def co_sql(table: str, group: str, item: str, least: int) -> str:
    return f"""r AS MATERIALIZED (SELECT DISTINCT {group} AS g, {item} AS v FROM {table} WHERE {group} IS NOT NULL AND {item} IS NOT NULL),
v AS MATERIALIZED (SELECT DISTINCT v FROM r),
e AS MATERIALIZED (SELECT a.v AS src, b.v AS dst FROM r a JOIN r b ON a.g = b.g AND a.v < b.v GROUP BY 1, 2 HAVING count(*) >= {least})"""


SUPPLIER = co_sql("lineitem", "l_orderkey", "l_suppkey", 25)
#: The least count of shared orders that leaves at most 20 edges a vertex and two pairs in five; the greatest count, if none does.
SUPPLIER_SCALED = """r AS MATERIALIZED (SELECT DISTINCT l_orderkey AS g, l_suppkey AS v FROM lineitem WHERE l_orderkey IS NOT NULL AND l_suppkey IS NOT NULL),
v AS MATERIALIZED (SELECT DISTINCT v FROM r),
shared AS MATERIALIZED (SELECT a.v AS src, b.v AS dst, count(*) AS n FROM r a JOIN r b ON a.g = b.g AND a.v < b.v GROUP BY 1, 2),
reach_of AS (SELECT n AS least, sum(count(*)) OVER (ORDER BY n DESC) AS m FROM shared GROUP BY n),
limit_of AS (SELECT coalesce(min(least) FILTER (m <= 20 * size AND 5 * m <= size * (size - 1)), max(least)) AS least FROM reach_of, (SELECT count(*) AS size FROM v)),
e AS MATERIALIZED (SELECT src, dst FROM shared, limit_of WHERE n >= limit_of.least)"""
PART = co_sql("lineitem", "l_orderkey", "l_partkey", 1)
MINUTE = co_sql("events", "date_trunc('minute', ts)", "user_id", 1)


def coding_sql(n: int, d: int) -> str:
    return f"""v AS MATERIALIZED (SELECT range AS v FROM range({1 << n})),
e AS MATERIALIZED (SELECT a.v AS src, b.v AS dst FROM v a JOIN v b ON a.v < b.v WHERE bit_count(xor(a.v, b.v)) >= {d})"""


def random_sql(n: int, density: float, seed: int = 42) -> str:
    return f"""v AS MATERIALIZED (SELECT range AS v FROM range({n})),
e AS MATERIALIZED (SELECT a.v AS src, b.v AS dst FROM v a JOIN v b ON a.v < b.v WHERE substr(md5('{seed}:' || a.v || ':' || b.v), 1, 8) < '{int(density * 2**32):08x}')"""


BOTH = "b AS MATERIALIZED (SELECT src, dst FROM e UNION ALL SELECT dst, src FROM e)"
CLIQUES = """l AS MATERIALIZED (SELECT v.v, coalesce(list(e.dst) FILTER (e.dst IS NOT NULL), []) AS later FROM v LEFT JOIN e ON e.src = v.v GROUP BY 1),
c AS (SELECT 1 AS k, [v] AS members, later AS cand FROM l
  UNION ALL SELECT k + 1, list_append(members, l.v), list_intersect(cand, later) FROM (SELECT k, members, cand, unnest(cand) AS w FROM c) s JOIN l ON l.v = s.w)"""


def omega_sql(graph: str) -> str:
    return f"WITH RECURSIVE {graph}, {CLIQUES} SELECT max(k)::INTEGER AS omega FROM c"


def stats_sql(graph: str) -> str:
    return f"WITH {graph} SELECT n, m, round(CASE WHEN n > 1 THEN 2.0 * m / (n * (n - 1)) ELSE 0 END, 6) AS density FROM (SELECT count(*) AS n FROM v), (SELECT count(*) AS m FROM e)"


def edges_sql(graph: str) -> str:
    return f"WITH {graph} SELECT src, dst FROM e"


def supplier(spark: SparkSession, sf_dir: str) -> Graph:
    return B.supplier_graph(spark, sf_dir, 25)


def scaled(name: str) -> str:
    return f"{name.removesuffix('_c25')}_scaled"


def supplier_query(name: str, sql: str | None = None, scaled_sql: str | None = None):
    """Register f(spark, sf_dir, graph) twice: on the suppliers that share 25 orders, a graph for sf0.01 alone (complete below, no edges above),
    and as name_scaled on those that share as many orders as the table's own counts ask for, which has edges at every scale."""

    def add(f: Callable[[SparkSession, str, Graph], DataFrame]) -> Callable[[SparkSession, str, Graph], DataFrame]:
        query(name, sql)(lambda s, d: f(s, d, supplier(s, d)))
        query(scaled(name), scaled_sql or (sql and sql.replace(SUPPLIER, SUPPLIER_SCALED)))(lambda s, d: f(s, d, B.supplier_graph_scaled(s, d)))
        return f

    return add


def coding(spark: SparkSession, n: int = 6, d: int = 3) -> Graph:
    return B.coding_graph(spark, n, d)


def _omega(spark: SparkSession, value: int) -> DataFrame:
    return spark.createDataFrame([(value,)], "omega int")


def _edges(graph: Graph) -> DataFrame:
    return graph.edges.select("src", "dst")


def _stats(graph: Graph) -> DataFrame:
    return G.graph_stats(graph).select("n", "m", F.round("density", 6).alias("density"))


# -- primitives ------------------------------------------------------------------------------------------------------------

query("graph_stats_near", stats_sql(near_sql()))(lambda s, d: _stats(near(s, d)))
supplier_query("graph_stats_supplier_c25", stats_sql(SUPPLIER))(lambda s, d, g: _stats(g))
query("graph_stats_part", stats_sql(PART))(lambda s, d: _stats(B.part_graph(s, d)))
supplier_query("degree_supplier_c25", f"WITH {SUPPLIER}, {BOTH} SELECT v.v, count(b.dst) AS degree FROM v LEFT JOIN b ON b.src = v.v GROUP BY 1")(lambda s, d, g: G.degrees(g))
supplier_query("ext_degree_supplier_c25", f"WITH {SUPPLIER}, {BOTH}, deg AS MATERIALIZED (SELECT src AS v, count(*) AS n FROM b GROUP BY 1) SELECT v.v, coalesce(sum(deg.n), 0)::BIGINT AS ext_degree FROM v LEFT JOIN b ON b.src = v.v LEFT JOIN deg ON deg.v = b.dst GROUP BY 1")(lambda s, d, g: G.extension_degrees(g))


@supplier_query("induced_even_suppliers", f"WITH {SUPPLIER} SELECT src, dst FROM e WHERE src % 2 = 0 AND dst % 2 = 0")
def induced_even(spark, sf_dir, g):
    return _edges(G.induced(g, g.vertices.filter("v % 2 = 0")))


@supplier_query("inter_graph_parity", f"WITH {SUPPLIER}, k AS MATERIALIZED (SELECT DISTINCT unnest([src, dst]) AS v FROM e WHERE src % 2 <> dst % 2) SELECT src, dst FROM e WHERE src IN (SELECT v FROM k) AND dst IN (SELECT v FROM k)")
def inter_parity(spark, sf_dir, g):
    return _edges(G.inter_graph(g, g.vertices.filter("v % 2 = 0"), g.vertices.filter("v % 2 = 1")))


supplier_query("neighbourhood_of_supplier_7", f"WITH {SUPPLIER}, {BOTH}, k AS MATERIALIZED (SELECT dst AS v FROM b WHERE src = 7) SELECT src, dst FROM e WHERE src IN (SELECT v FROM k) AND dst IN (SELECT v FROM k)")(lambda s, d, g: _edges(G.neighbourhood(g, 7)))


@supplier_query("without_suppliers_below_10", f"WITH {SUPPLIER} SELECT src, dst FROM e WHERE src >= 10 AND dst >= 10")
def without_low(spark, sf_dir, g):
    return _edges(G.without(g, g.vertices.filter("v < 10")))


@supplier_query("union_with_vertex", f"WITH {SUPPLIER} SELECT src, dst FROM e WHERE (src < 30 OR src = 77) AND (dst < 30 OR dst = 77)")
def union_with_vertex(spark, sf_dir, g):
    return _edges(G.add_vertex(g, g.vertices.filter("v < 30"), 77))


supplier_query("complement_supplier_c25", f"WITH {SUPPLIER} SELECT a.v AS src, b.v AS dst FROM v a JOIN v b ON a.v < b.v WHERE NOT EXISTS (SELECT 1 FROM e WHERE e.src = a.v AND e.dst = b.v)")(lambda s, d, g: _edges(G.complement(g)))
supplier_query("missing_pairs_of_first_suppliers", f"WITH {SUPPLIER} SELECT a.v AS src, b.v AS dst FROM v a JOIN v b ON a.v < b.v WHERE b.v < 9 AND NOT EXISTS (SELECT 1 FROM e WHERE e.src = a.v AND e.dst = b.v)")(
    lambda s, d, g: G.missing_pairs(g, g.vertices.filter("v < 9")))
supplier_query("extenders_of_supplier_edge", f"WITH {SUPPLIER}, {BOTH}, f AS (SELECT min(src * 1000000 + dst) AS k FROM e) SELECT x.dst AS v FROM b x JOIN b y ON x.dst = y.dst, f WHERE x.src = f.k // 1000000 AND y.src = f.k % 1000000")(lambda s, d, g: X.extenders_of_first_edge(g))
CORE_ROUNDS = 8  # more than the part graphs need until no vertex is below the degree
CORE = f"{PART}, e0 AS MATERIALIZED (SELECT src, dst FROM e)" + "".join(f""",
d{k} AS MATERIALIZED (SELECT v FROM (SELECT unnest([src, dst]) AS v FROM e{k}) GROUP BY 1 HAVING count(*) >= 5),
e{k + 1} AS MATERIALIZED (SELECT src, dst FROM e{k} WHERE src IN (SELECT v FROM d{k}) AND dst IN (SELECT v FROM d{k}))""" for k in range(CORE_ROUNDS))
query("core_5_part", f"WITH {CORE} SELECT v FROM d{CORE_ROUNDS - 1}")(lambda s, d: G.core_filter(B.part_graph(s, d), 5).vertices)
query("index_names_of_event_types", """WITH n AS (SELECT DISTINCT event_type AS name FROM events) SELECT row_number() OVER (ORDER BY name) - 1 AS v, name FROM n""")(
    lambda s, d: G.index_vertices(B.read_table(s, d, "events", "event_type").select(F.col("event_type").alias("a"), F.col("event_type").alias("b")), "a", "b")[1].select("v", "name"))
supplier_query("validate_supplier_graph", "SELECT 0::BIGINT AS nulls, 0::BIGINT AS loops, 0::BIGINT AS turned, 0::BIGINT AS repeats, 0::BIGINT AS strays")(lambda s, d, g: G.validate_graph(g))

# -- orders and colours ------------------------------------------------------------------------------------------------------

supplier_query("static_degree_order_supplier", f"WITH {SUPPLIER}, {BOTH}, deg AS (SELECT v.v, count(b.dst) AS n FROM v LEFT JOIN b ON b.src = v.v GROUP BY 1) SELECT v, (row_number() OVER (ORDER BY n DESC, v) - 1)::INTEGER AS pos FROM deg")(lambda s, d, g: O.static_degree_order(g))
supplier_query("random_order_supplier", f"WITH {SUPPLIER} SELECT v, (row_number() OVER (ORDER BY md5('0:' || v), v) - 1)::INTEGER AS pos FROM v")(lambda s, d, g: O.random_order(g))
#: The vertex of least degree, least extension degree and least id goes, again and again; the order is that of going, turned round.
ORDER = f"""{SUPPLIER}, {BOTH},
near AS MATERIALIZED (SELECT v.v, coalesce(list(b.dst) FILTER (b.dst IS NOT NULL), []) AS n FROM v LEFT JOIN b ON b.src = v.v GROUP BY 1),
peel AS (SELECT 0 AS k, (SELECT list(v) FROM v) AS alive, NULL::BIGINT AS gone
  UNION ALL SELECT k + 1, list_filter(alive, lambda x: x <> first), first FROM (
    SELECT k, any_value(alive) AS alive, arg_min(v, (deg, ext, v)) AS first FROM (
      SELECT x.k, any_value(x.alive) AS alive, x.v, any_value(x.deg) AS deg, coalesce(sum(len(list_intersect(y.n, x.alive))), 0) AS ext FROM (
        SELECT p.k, p.alive, c.v, c.n, len(list_intersect(c.n, p.alive)) AS deg FROM peel p JOIN near c ON list_contains(p.alive, c.v)) x
      LEFT JOIN near y ON list_contains(x.n, y.v) AND list_contains(x.alive, y.v) GROUP BY x.k, x.v) GROUP BY k)),
ordered AS MATERIALIZED (SELECT gone AS v, ((SELECT count(*) FROM v) - k)::INTEGER AS pos FROM peel WHERE k > 0)"""
#: Along the order, each vertex takes the least colour that no neighbour before it has.
COLORS = ORDER + """,
paint AS (SELECT 0 AS k, []::STRUCT(v BIGINT, c INTEGER)[] AS done
  UNION ALL SELECT k + 1, list_append(done, {'v': v, 'c': list_min(list_filter(range(1, len(done) + 2), lambda c: NOT list_contains(list_transform(list_filter(done, lambda d: list_contains(n, d.v)), lambda d: d.c), c)))::INTEGER})
  FROM paint JOIN ordered ON pos = k JOIN near USING (v)),
painted AS (SELECT unnest(done, recursive := true) FROM paint WHERE k = (SELECT count(*) FROM v))"""
supplier_query("degree_order_supplier", f"WITH RECURSIVE {ORDER} SELECT v, pos FROM ordered")(lambda s, d, g: O.degree_order(g))


@supplier_query("coloring_facts_supplier", "SELECT 0::BIGINT AS monochromatic, 1 AS colors_ge_omega, 1 AS distributed_equals_sequential")
def coloring_facts(spark, sf_dir, g):
    g = g.stored()
    order = O.degree_order(g)
    colors = O.greedy_coloring(g)
    same = O.distributed_coloring(g, order).join(colors.select("v", F.col("color").alias("c")), "v").agg(F.min((F.col("color") == F.col("c")).cast("int")).alias("distributed_equals_sequential"))
    omega = engine.max_clique(g, spark, strategy="local").omega
    return O.monochromatic_edges(g, colors).agg(F.count("*").alias("monochromatic")).crossJoin(O.color_bound(colors).select((F.col("colors") >= omega).cast("int").alias("colors_ge_omega"))).crossJoin(same)


supplier_query("coloring_supplier", f"WITH RECURSIVE {COLORS} SELECT painted.v, c AS color, (row_number() OVER (ORDER BY c DESC, ordered.pos) - 1)::INTEGER AS pos FROM painted JOIN ordered USING (v)")(lambda s, d, g: O.greedy_coloring(g))
query("degeneracy_levels_near", None)(lambda s, d: O.degeneracy_levels(near(s, d)))

# -- builders ------------------------------------------------------------------------------------------------------------------

query("coding_graph_edges_6_3", edges_sql(coding_sql(6, 3)))(lambda s, d: _edges(coding(s)))
WORDS = "v AS MATERIALIZED (SELECT DISTINCT list_sum(list_transform(range(8), lambda k: CASE WHEN embedding[k + 1] > 0 THEN 1 << k ELSE 0 END))::BIGINT AS v FROM embeddings), e AS MATERIALIZED (SELECT a.v AS src, b.v AS dst FROM v a JOIN v b ON a.v < b.v WHERE bit_count(xor(a.v, b.v)) >= 4)"
query("coding_word_edges", edges_sql(WORDS))(lambda s, d: _edges(B.observed_coding_graph(B.read_table(s, d, "embeddings", "embedding"), 8, 4)))
query("quantum_ring5_stats", "SELECT 16::BIGINT AS n, 60::BIGINT AS m, 0.5::DOUBLE AS density")(lambda s, d: _stats(B.quantum_coding_graph(s, B.ring(5), 5, 2)))
query("quantum_ring9_stats", "SELECT 268::BIGINT AS n, 17508::BIGINT AS m, round(2.0 * 17508 / (268 * 267), 6) AS density")(lambda s, d: _stats(B.quantum_coding_graph(s, B.ring(9), 9, 3)))
HOPS = "h AS MATERIALIZED (SELECT l_orderkey AS path, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_suppkey, l_partkey) AS pos, s_nationkey::BIGINT AS hop FROM lineitem JOIN supplier ON s_suppkey = l_suppkey)"
LINKS = f"{HOPS}, k AS MATERIALIZED (SELECT DISTINCT path, hop AS a, nxt AS b FROM (SELECT path, hop, lead(hop) OVER (PARTITION BY path ORDER BY pos) AS nxt FROM h) WHERE nxt IS NOT NULL AND hop <> nxt)"
query("path_links", f"WITH {LINKS} SELECT path, a, b FROM k")(lambda s, d: B.path_links(B.order_hops(s, d)))
query("path_conflict_edges", f"""WITH {LINKS}, q AS MATERIALIZED (SELECT path, a * 1000 + b AS v FROM k), v AS MATERIALIZED (SELECT DISTINCT v FROM q),
t AS MATERIALIZED (SELECT DISTINCT x.v AS src, y.v AS dst FROM q x JOIN q y ON x.path = y.path AND x.v < y.v)
SELECT x.v AS src, y.v AS dst FROM v x JOIN v y ON x.v < y.v WHERE NOT EXISTS (SELECT 1 FROM t WHERE t.src = x.v AND t.dst = y.v)""")(lambda s, d: _edges(B.path_conflict_graph(B.order_hops(s, d))))
query("valley_free_flags", f"""WITH {HOPS}, s AS (SELECT path, pos, hop AS a, lead(hop) OVER (PARTITION BY path ORDER BY pos) AS b FROM h),
kinds AS (SELECT path, pos, CASE WHEN a = b THEN 'sibling' WHEN x.n_regionkey = y.n_regionkey THEN 'peer' WHEN x.n_regionkey < y.n_regionkey THEN 'up' ELSE 'down' END AS kind FROM s JOIN nation x ON x.n_nationkey = a JOIN nation y ON y.n_nationkey = b),
f AS (SELECT path, kind, coalesce(max((kind IN ('down', 'peer'))::INTEGER) OVER (PARTITION BY path ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS falling FROM kinds)
SELECT path, (max((falling = 1 AND kind IN ('up', 'peer'))::INTEGER) = 0)::INTEGER AS ok FROM f GROUP BY 1""")(
    lambda s, d: B.valley_free(B.link_kinds(B.order_hops(s, d), B.read_table(s, d, "nation").select(F.col("n_nationkey").cast("long").alias("hop"), F.col("n_regionkey").alias("region")))))
query("conversation_path_links", """WITH h AS (SELECT conv_id AS path, row_number() OVER (PARTITION BY conv_id ORDER BY turn, text) AS pos, floor(log2(length(coalesce(text, '')) + 1))::BIGINT AS hop FROM conversations)
SELECT DISTINCT path, hop AS a, nxt AS b FROM (SELECT path, hop, lead(hop) OVER (PARTITION BY path ORDER BY pos) AS nxt FROM h) WHERE nxt IS NOT NULL AND hop <> nxt""")(lambda s, d: B.path_links(B.conversation_hops(s, d)))
query("event_path_links", """WITH h AS (SELECT user_id || ':' || ts::DATE AS path, row_number() OVER (PARTITION BY user_id, ts::DATE ORDER BY ts, event_id) AS pos, event_type AS hop FROM events)
SELECT DISTINCT path, hop AS a, nxt AS b FROM (SELECT path, hop, lead(hop) OVER (PARTITION BY path ORDER BY pos) AS nxt FROM h) WHERE nxt IS NOT NULL AND hop <> nxt""")(lambda s, d: B.path_links(B.event_hops(s, d)))


def trade_sql(year: int, name: str) -> str:
    return f"""{name} AS MATERIALIZED (SELECT least(c_nationkey, s_nationkey)::BIGINT AS src, greatest(c_nationkey, s_nationkey)::BIGINT AS dst
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
  WHERE year(o_orderdate) = {year} AND l_quantity >= 40 AND l_discount >= 0.08 AND c_nationkey <> s_nationkey GROUP BY 1, 2 HAVING count(*) >= 2)"""


TRADES = f"{trade_sql(1995, 'p')}, {trade_sql(1996, 'q')}"
TURNED = "pp AS (SELECT src, dst FROM p UNION ALL SELECT dst, src FROM p), qq AS (SELECT src, dst FROM q UNION ALL SELECT dst, src FROM q)"


def _trades(spark, sf_dir):
    return B.trade_graph(spark, sf_dir, 1995), B.trade_graph(spark, sf_dir, 1996)


query("trade_edges_1995", f"WITH {trade_sql(1995, 'p')} SELECT src, dst FROM p")(lambda s, d: _edges(B.trade_graph(s, d, 1995)))
query("correspondence_edges", f"WITH {TRADES}, {TURNED} SELECT DISTINCT pp.src * 100 + qq.src AS src, pp.dst * 100 + qq.dst AS dst FROM pp, qq WHERE pp.src * 100 + qq.src < pp.dst * 100 + qq.dst")(lambda s, d: _edges(B.correspondence_graph(*_trades(s, d), 100)))
GAPS = "g1 AS (SELECT a.range AS src, b.range AS dst FROM range(25) a, range(25) b WHERE a.range <> b.range AND NOT EXISTS (SELECT 1 FROM pp WHERE pp.src = a.range AND pp.dst = b.range)), g2 AS (SELECT a.range AS src, b.range AS dst FROM range(25) a, range(25) b WHERE a.range <> b.range AND NOT EXISTS (SELECT 1 FROM qq WHERE qq.src = a.range AND qq.dst = b.range))"
query("correspondence_edges_and_gaps", f"""WITH {TRADES}, {TURNED}, {GAPS} SELECT DISTINCT src, dst FROM (SELECT pp.src * 100 + qq.src AS src, pp.dst * 100 + qq.dst AS dst FROM pp, qq
UNION ALL SELECT g1.src * 100 + g2.src, g1.dst * 100 + g2.dst FROM g1, g2) WHERE src < dst""")(lambda s, d: _edges(B.correspondence_graph(*_trades(s, d), 100, "edges_and_gaps")))
query("random_graph_edges", edges_sql(random_sql(200, 0.5)))(lambda s, d: _edges(B.random_graph(s, 200, 0.5)))
query("far_edges", edges_sql(near_sql(0).replace(">= 0", "< 0")))(lambda s, d: _edges(B.similarity_graph(B.read_table(s, d, "embeddings", "vec_id", "embedding"), 0.0, "far")))
query("near_edges", edges_sql(near_sql()))(lambda s, d: _edges(near(s, d)))
supplier_query("co_order_edges_c25", edges_sql(SUPPLIER))(lambda s, d, g: _edges(g))
query("co_minute_edges", edges_sql(MINUTE))(lambda s, d: _edges(B.minute_graph(s, d)))
query("co_activity_within_60s", "SELECT DISTINCT a.user_id AS src, b.user_id AS dst FROM events a JOIN events b ON a.user_id < b.user_id AND abs(epoch(a.ts) - epoch(b.ts)) <= 60")(lambda s, d: _edges(B.interval_graph(B.read_table(s, d, "events", "ts", "user_id"), 60)))
query("near_duplicate_document_edges", r"""WITH w AS (SELECT doc_id AS v, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[ \t\n\v\f\r]+'), lambda x: x <> '') AS w FROM documents),
s AS MATERIALIZED (SELECT v, list_distinct(list_transform(range(1, len(w) - 3), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] || ' ' || w[i + 3] || ' ' || w[i + 4])) AS s FROM w WHERE len(w) >= 5),
i AS MATERIALIZED (SELECT v, hash(unnest(s)) AS g FROM s),
p AS (SELECT a.v AS src, b.v AS dst, count(*) AS n FROM i a JOIN i b ON a.g = b.g AND a.v < b.v GROUP BY 1, 2)
SELECT src, dst FROM p JOIN s x ON x.v = src JOIN s y ON y.v = dst WHERE n >= 0.8 * (len(x.s) + len(y.s) - n)""")(lambda s, d: _edges(B.shingle_graph(B.read_table(s, d, "documents", "doc_id", "text"))))

# -- partitioning --------------------------------------------------------------------------------------------------------------

supplier_query("one_depth_sizes_static", f"""WITH {SUPPLIER}, {BOTH}, deg AS (SELECT v.v, count(b.dst) AS n FROM v LEFT JOIN b ON b.src = v.v GROUP BY 1),
o AS MATERIALIZED (SELECT v, row_number() OVER (ORDER BY n DESC, v) AS p FROM deg), f AS MATERIALIZED (SELECT b.src AS v, b.dst AS w FROM b JOIN o x ON x.v = b.src JOIN o y ON y.v = b.dst WHERE x.p < y.p),
m AS (SELECT x.v, count(*) AS m FROM f x JOIN f y ON x.v = y.v AND x.w < y.w JOIN e ON e.src = x.w AND e.dst = y.w GROUP BY 1), n AS (SELECT v, count(*) AS n FROM f GROUP BY 1)
SELECT v.v, coalesce(n.n, 0)::INTEGER AS n, coalesce(m.m, 0) AS m FROM v LEFT JOIN n ON n.v = v.v LEFT JOIN m ON m.v = v.v""")(lambda s, d, g: P.one_depth_by_value(g).select("v", "n", "m"))
R_DENSITIES = (0.3, 0.2, 0.1, 0.05)


def counts_sql(density: float) -> str:
    return f"""(WITH {random_sql(500, density)}, {BOTH}, deg AS (SELECT v.v, count(b.dst) AS n FROM v LEFT JOIN b ON b.src = v.v GROUP BY 1),
o AS MATERIALIZED (SELECT v, row_number() OVER (ORDER BY n DESC, v) AS p FROM deg),
f AS (SELECT x.v, count(*) AS n FROM b JOIN o x ON x.v = b.src JOIN o y ON y.v = b.dst WHERE x.p < y.p AND x.p <= 350 GROUP BY 1)
SELECT {density}::DOUBLE AS density, 351::BIGINT AS n_pieces, greatest(150, max(n)) AS max_order FROM f)"""


@query("one_depth_counts_cap150", " UNION ALL ".join(map(counts_sql, R_DENSITIES)))
def one_depth_counts(spark, sf_dir):
    rows = [P.one_depth_counts(B.random_graph(spark, 500, r), 150).select(F.lit(r).alias("density"), "n_pieces", F.col("max_order").cast("long").alias("max_order")) for r in R_DENSITIES]
    out = rows[0]
    for r in rows[1:]:
        out = out.unionByName(r)
    return out


@query("balanced_levels_cap150", " UNION ALL ".join(f"SELECT {r}::DOUBLE AS density, 1 AS depth, 351::BIGINT AS n_pieces, 150 AS max_order" for r in R_DENSITIES))
def balanced_levels(spark, sf_dir):
    return X.levels_of(spark, {r: B.random_graph(spark, 500, r) for r in R_DENSITIES}, "balanced", P.order_cap(150))


query("bisection_levels_cap150", "SELECT 0.3::DOUBLE AS density, depth, n_pieces, 500 AS max_order FROM (VALUES (1, 3::BIGINT), (2, 9::BIGINT), (3, 19::BIGINT)) t(depth, n_pieces)")(lambda s, d: X.levels_of(s, {0.3: B.random_graph(s, 500, 0.3)}, "bisection", P.order_cap(150), 3))
query("balanced_levels_250_90", None)(lambda s, d: X.levels_of(s, {0.9: B.random_graph(s, 250, 0.9)}, "balanced", P.order_cap(150), 4))
query("experiment_dense_variants", None)(lambda s, d: X.dense_variants(s, B.random_graph(s, 120, 0.9)))
query("kway_prefix_levels_cap150", None)(lambda s, d: X.levels_of(s, {0.3: B.random_graph(s, 500, 0.3), 0.05: B.random_graph(s, 500, 0.05)}, "kway", P.order_cap(150), 2))
query("kway_tree_levels_cap150", None)(lambda s, d: X.levels_of(s, {0.1: B.random_graph(s, 500, 0.1)}, "kway", P.order_cap(150), 1, interior="tree"))
query("kway_multilevel_levels_cap150", None)(lambda s, d: X.levels_of(s, {0.1: B.random_graph(s, 500, 0.1)}, "kway", P.order_cap(150), 1, splitter="multilevel"))
supplier_query("cluster_levels_cap30", None)(lambda s, d, g: X.levels_of(s, {0.36: g}, "clusters", P.order_cap(30), 3))
query("piece_counts_by_order", None)(lambda s, d: X.piece_counts_by_order(s, B.random_graph(s, 150, 0.9), 110))
query("inter_graph_ratios", None)(lambda s, d: X.inter_ratios(s, (0.05, 0.2, 0.5), 200))
supplier_query("partition_coverage", "SELECT 0::BIGINT AS uncovered_edges")(lambda s, d, g: X.uncovered_edges(s, g))

# -- maximum cliques -------------------------------------------------------------------------------------------------------------

supplier_query("max_clique_size_supplier_c25", omega_sql(SUPPLIER))(lambda s, d, g: _omega(s, engine.max_clique(g, s, leaf=P.order_cap(30)).omega))
query("max_clique_size_near", omega_sql(near_sql()))(lambda s, d: _omega(s, engine.max_clique(near(s, d), s, leaf=P.order_cap(150)).omega))
query("max_clique_size_coding_6_3", omega_sql(coding_sql(6, 3)))(lambda s, d: _omega(s, engine.max_clique(coding(s), s, leaf=P.order_cap(20)).omega))
query("max_clique_size_random_500_05", omega_sql(random_sql(500, 0.05)))(lambda s, d: _omega(s, engine.max_clique(B.random_graph(s, 500, 0.05), s).omega))
query("max_clique_size_random_500_10", omega_sql(random_sql(500, 0.1)))(lambda s, d: _omega(s, engine.max_clique(B.random_graph(s, 500, 0.1), s).omega))
query("max_clique_size_minute", omega_sql(MINUTE))(lambda s, d: _omega(s, engine.max_clique(B.minute_graph(s, d), s, leaf=P.order_cap(60)).omega))
query("max_clique_size_part_at_scale", omega_sql(PART))(lambda s, d: _omega(s, engine.max_clique_at_scale(B.part_graph(s, d), P.order_cap(150)).omega))
query("max_clique_size_correspondence", omega_sql(f"{TRADES}, {TURNED}, v AS MATERIALIZED (SELECT a.range * 100 + b.range AS v FROM range(25) a, range(25) b), e AS MATERIALIZED (SELECT DISTINCT pp.src * 100 + qq.src AS src, pp.dst * 100 + qq.dst AS dst FROM pp, qq WHERE pp.src * 100 + qq.src < pp.dst * 100 + qq.dst)"))(lambda s, d: _omega(s, engine.max_correspondence_clique(*_trades(s, d), 100, s, P.order_cap(50)).omega))
query("max_clique_size_quantum_ring9", "SELECT 11 AS omega")(lambda s, d: _omega(s, engine.max_clique(B.quantum_coding_graph(s, B.ring(9), 9, 3), s, leaf=P.order_cap(100)).omega))
query("max_clique_size_supplier_c15_dense", None)(lambda s, d: _omega(s, len(engine.max_clique_dense(B.supplier_graph(s, d, 15)))))
query("max_clique_size_supplier_dense_scaled", None)(lambda s, d: _omega(s, len(engine.max_clique_dense(G.complement(B.supplier_graph_scaled(s, d, 0.25))))))
supplier_query("has_clique_supplier", f"WITH RECURSIVE {SUPPLIER}, {CLIQUES}, o AS (SELECT max(k) AS omega FROM c) SELECT k::INTEGER AS k, (k <= omega)::INTEGER AS yes FROM o, (SELECT unnest([3, 5, 8, 9, 12]) AS k)")(lambda s, d, g: X.decisions(s, g, (3, 5, 8, 9, 12)))
ALL = f"WITH RECURSIVE {SUPPLIER}, {CLIQUES} SELECT DISTINCT array_to_string(list_sort(members), ',') AS members FROM c WHERE k = (SELECT max(k) FROM c)"
supplier_query("all_max_cliques_supplier_c25", ALL)(lambda s, d, g: engine.all_maximum_cliques(g, s, P.order_cap(30)).select(G.local_column(F.col("members")).alias("members")))
supplier_query("canonical_clique_supplier_c25", f"WITH RECURSIVE {SUPPLIER}, {CLIQUES} SELECT array_to_string(min(list_sort(members)), ',') AS members FROM c WHERE k = (SELECT max(k) FROM c)")(lambda s, d, g: s.createDataFrame([(",".join(map(str, engine.canonical_maximum_clique(g, s, P.order_cap(30)))),)], "members string"))
query("all_max_cliques_coding_6_4", f"WITH RECURSIVE {coding_sql(6, 4)}, {CLIQUES} SELECT count(*) AS n FROM c WHERE k = 4")(lambda s, d: engine.all_maximum_cliques(B.coding_graph(s, 6, 4), s, P.order_cap(20)).agg(F.count("*").alias("n")))


def agreement_sql(column: str, names: list[str]) -> str:
    return f"WITH RECURSIVE {SUPPLIER}, {CLIQUES}, o AS (SELECT max(k)::INTEGER AS omega FROM c) SELECT {column}, omega FROM o, (SELECT unnest({names}) AS {column})"


supplier_query("strategy_agreement", agreement_sql("strategy", list(X.STRATEGIES)))(lambda s, d, g: X.strategies(s, g).select("strategy", "omega"))
supplier_query("order_agreement", agreement_sql("ordering", list(X.ORDERS)))(lambda s, d, g: X.orders(s, g).select("ordering", "omega"))
supplier_query("store_agreement", agreement_sql("store", list(X.STORES)))(lambda s, d, g: X.stores(s, g).select("store", "omega"))
supplier_query("solver_agreement", agreement_sql("solver", list(X.SOLVER_NAMES)))(lambda s, d, g: X.solvers(s, g).select("solver", "omega"))


@supplier_query("witness_is_clique", "SELECT 0::BIGINT AS missing, 0::BIGINT AS extenders, 1 AS proved")
def witness(spark, sf_dir, g):
    g = g.stored()
    found = engine.max_clique(g, spark, leaf=P.order_cap(30))
    members = G.members_frame(spark, found.members)
    return G.missing_pairs(g, members).agg(F.count("*").alias("missing")).crossJoin(G.extenders(g, members).agg(F.count("*").alias("extenders"))).withColumn("proved", F.lit(int(found.proved)))


@supplier_query("clique_per_nation_udtf", f"""WITH RECURSIVE r AS MATERIALIZED (SELECT DISTINCT l_orderkey AS g, l_suppkey AS v FROM lineitem), s AS MATERIALIZED (SELECT a.v AS src, b.v AS dst FROM r a JOIN r b ON a.g = b.g AND a.v < b.v GROUP BY 1, 2 HAVING count(*) >= 25),
e AS MATERIALIZED (SELECT x.s_nationkey::BIGINT AS g, src, dst FROM s JOIN supplier x ON x.s_suppkey = src JOIN supplier y ON y.s_suppkey = dst AND y.s_nationkey = x.s_nationkey),
l AS MATERIALIZED (SELECT g, v, list(dst) FILTER (dst IS NOT NULL) AS later FROM (SELECT g, src AS v, dst FROM e UNION ALL SELECT g, dst, NULL FROM e) GROUP BY 1, 2),
c AS (SELECT g, 1 AS k, coalesce(later, []) AS cand FROM l UNION ALL SELECT s.g, k + 1, list_intersect(cand, coalesce(later, [])) FROM (SELECT g, k, cand, unnest(cand) AS w FROM c) s JOIN l ON l.v = s.w AND l.g = s.g)
SELECT g, max(k)::INTEGER AS omega FROM c GROUP BY 1""", scaled_sql=f"""WITH RECURSIVE {SUPPLIER_SCALED},
n AS MATERIALIZED (SELECT x.s_nationkey::BIGINT AS g, src, dst FROM e JOIN supplier x ON x.s_suppkey = src JOIN supplier y ON y.s_suppkey = dst AND y.s_nationkey = x.s_nationkey),
l AS MATERIALIZED (SELECT g, v, list(dst) FILTER (dst IS NOT NULL) AS later FROM (SELECT g, src AS v, dst FROM n UNION ALL SELECT g, dst, NULL FROM n) GROUP BY 1, 2),
c AS (SELECT g, 1 AS k, coalesce(later, []) AS cand FROM l UNION ALL SELECT s.g, k + 1, list_intersect(cand, coalesce(later, [])) FROM (SELECT g, k, cand, unnest(cand) AS w FROM c) s JOIN l ON l.v = s.w AND l.g = s.g)
SELECT g, max(k)::INTEGER AS omega FROM c GROUP BY 1""")
def clique_per_nation(spark, sf_dir, g):
    from ..functions import sql

    sql.register(spark)
    return X.clique_per_group(spark, g, B.read_table(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey"))


# -- model, measures, experiments ----------------------------------------------------------------------------------------------------

GRID = [(n, r / 10) for n in (100, 250, 400, 700) for r in (1, 3, 5, 7)]
MODEL_SQL = "SELECT n, density, round(greatest(exp(greatest(least(ln(greatest((1.5 + 0.5 * density) + (n / 100.0) * (0.25 + 1.0 * density), 0.001)) * ((n / 100.0) * (density * density + 0.5 * density + 0.25)), 60), -60)), 0.000001), 6) AS est_sec FROM (VALUES " + ", ".join(f"({n}, {r}::DOUBLE)" for n, r in GRID) + ") t(n, density)"
query("time_model_predict", MODEL_SQL)(lambda s, d: s.createDataFrame(GRID, "n int, density double").select("n", "density", F.round(timemodel.EXAMPLE_MODEL.predict_col(F.col("n"), F.col("density")), 6).alias("est_sec")))


def model_sql(model: timemodel.TimeModel) -> str:
    """The running-time formula of any degree over the grid, term by term."""
    terms = " + ".join(f"({c!r}) * pow(n / 100.0, {i}) * pow(density, {j})" for i, row in enumerate(model.a) for j, c in enumerate(row))
    values = ", ".join(f"({n}, {r}::DOUBLE)" for n, r in RECOMMENDED_GRID)
    return f"""SELECT n, density, round(greatest(exp(greatest(least(ln(greatest({terms}, 0.001)) * ((n / 100.0) * (density * density + ({model.b!r}) * density + ({model.c!r}))), 60), -60)), 0.000001), 6) AS est_sec
FROM (VALUES {values}) t(n, density)"""


RECOMMENDED_GRID = [(n, r / 20) for n in range(100, 1001, 100) for r in range(2, 19) if r / 20 <= dict(timemodel.RECOMMENDED_MODEL.frontier)[n]]
query("recommended_model_predict", model_sql(timemodel.RECOMMENDED_MODEL))(lambda s, d: s.createDataFrame(RECOMMENDED_GRID, "n int, density double").select("n", "density", F.round(timemodel.RECOMMENDED_MODEL.predict_col(F.col("n"), F.col("density")), 6).alias("est_sec")))
query("experiment_graphs", None)(lambda s, d: X.graph_table(s, d))
query("experiment_time_model", None)(lambda s, d: X.time_model(s))
query("experiment_bound_sweep", None)(lambda s, d: X.bound_sweep(s, B.random_graph(s, 200, 0.7)))
query("experiment_ablations", None)(lambda s, d: X.ablations(s, B.random_graph(s, 200, 0.6)))
query("experiment_depth_and_master_worker", None)(lambda s, d: X.depth_comparison(s, B.random_graph(s, 120, 0.8)))
query("experiment_solvers", None)(lambda s, d: X.solver_table(s, [B.random_graph(s, 100, 0.5), B.random_graph(s, 100, 0.7), coding(s, 7, 3)]))
query("experiment_wrong_model", None)(lambda s, d: X.wrong_model(s, B.random_graph(s, 200, 0.6)))
supplier_query("experiment_fault_tolerance", "SELECT 1 AS same_omega, 1 AS same_pieces")(lambda s, d, g: X.fault_tolerance(s, g))
query("resplit_overruns", f"WITH RECURSIVE {SUPPLIER}, {CLIQUES} SELECT max(k)::INTEGER AS omega, 1 AS overran FROM c")(lambda s, d: X.resplit(s, supplier(s, d)))
query(scaled("resplit_overruns"), omega_sql(SUPPLIER_SCALED))(lambda s, d: X.resplit(s, B.supplier_graph_scaled(s, d)).select("omega"))
supplier_query("search_report_supplier", None)(lambda s, d, g: X.search_report(s, g))
query("piece_nodes_by_order", None)(lambda s, d: X.piece_nodes_by_order(s, B.random_graph(s, 150, 0.7)))
supplier_query("piece_report_rollup", None)(lambda s, d, g: X.piece_rollup(s, g))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(omega, members) of the near-vector graph by the recommended method: pieces of a minute at most, waves and colour-bound search."""
    found = engine.max_clique(near(spark, sf_dir), spark)
    return spark.createDataFrame([(found.omega, ",".join(map(str, found.members)))], "omega int, members string")


query("flagship_near", None)(flagship)
__all__ = ["QUERIES", "SQL", "BitGraph", "flagship", "solve"]
