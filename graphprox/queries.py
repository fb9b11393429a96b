"""The registry: each method, variant, baseline, measure, workload and operator as a query, with DuckDB SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import graph as G
from .functions import aggregates, scorers
from .functions.scorers import PRODUCT, metric_sum
from .graph import Graph, from_edges
from .operators import cut_tree, expand, flow, measures, metric, relational, skyline, topk
from .operators.topk import Pair
from .session import saved
from .sources import builders, generators
from .sources.tables import load_table
from .streaming import edges as stream

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
_made: dict[tuple, object] = {}


def prepared(spark: SparkSession, sf_dir: str, name: str, make: Callable):
    """A graph or index built once per application and table folder, and kept in the shared folder."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _made:
        _made[key] = make()
    return _made[key]


#: Graphs that are no builder of their own name.
_OTHER_GRAPHS: dict[str, Callable[[SparkSession, str], Graph]] = {
    "hash": lambda spark, d: builders.hash_graph(spark, d, 100),
    "benchmark_terms": lambda spark, d: builders.term_sentence(spark, d, "benchmark"),
    "random": lambda spark, d: generators.random_graph(spark, 1000, 6000),
    "power_law": lambda spark, d: generators.power_law_graph(spark, 1000, 5000),
}


def graph_of(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    make = _OTHER_GRAPHS.get(name) or getattr(builders, name)
    return prepared(spark, sf_dir, name, lambda: make(spark, sf_dir).materialised())


def edges_of(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The edges of a graph as a result; those of the hash graph, which grow with the square of the parts, are made as they are read and are no table."""
    return _OTHER_GRAPHS[name](spark, sf_dir).edges if name == "hash" else graph_of(spark, sf_dir, name).edges


def pair_of(spark: SparkSession, sf_dir: str, g: str, h: str | None = None, weight: str | None = None) -> Pair:
    return prepared(spark, sf_dir, f"pair {g} {h or g} {weight}", lambda: Pair(graph_of(spark, sf_dir, g), graph_of(spark, sf_dir, h or g), weight=weight))


def tree_of(spark: SparkSession, sf_dir: str, name: str) -> cut_tree.CutTree:
    return prepared(spark, sf_dir, f"tree {name}", lambda: cut_tree.build_cut_tree(graph_of(spark, sf_dir, name)))


def index_of(spark: SparkSession, sf_dir: str, name: str) -> cut_tree.MergeIndex:
    return prepared(spark, sf_dir, f"index {name}", lambda: cut_tree.merge_index(tree_of(spark, sf_dir, name)))


def sources_of(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The queries of every search: all nodes whose id is divisible by 100, each under its own id."""
    nodes = graph_of(spark, sf_dir, name).nodes().where("node % 100 = 0")
    return prepared(spark, sf_dir, f"sources {name}", lambda: saved(spark, nodes.select(F.col("node").alias("qid"), F.col("node").alias("source")), "sources"))


def query(sql: str | None = None):
    def register(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return register


def add(name: str, f: Callable, sql: str | None = None) -> None:
    QUERIES[name] = f
    if sql:
        ORACLES[name] = sql


#: The edges of the worked example, nodes 1 to 8, source 1, unit weights and capacities.
EXAMPLE_G = [(1, 2), (1, 3), (1, 5), (2, 4), (3, 6), (5, 7), (4, 8)]
EXAMPLE_H = [(1, 2), (1, 3), (1, 4), (1, 6), (1, 7), (2, 5), (3, 8), (4, 5), (4, 7), (6, 8)]


def example8(spark: SparkSession) -> Pair:
    g, h = (from_edges(spark.createDataFrame(e, "src bigint, dst bigint")).materialised() for e in (EXAMPLE_G, EXAMPLE_H))
    return prepared(spark, "", "example8", lambda: Pair(g, h))


# --- SQL pieces of the oracles -------------------------------------------------------------------------------------

RETURNED = "r AS (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem WHERE l_returnflag = 'R'), arcs AS (SELECT DISTINCT a.p AS u, b.p AS v FROM r a JOIN r b ON a.o = b.o AND a.p <> b.p)"
SHIPPED = "r2 AS (SELECT DISTINCT l_suppkey AS s, l_shipdate::DATE AS d, l_partkey AS p FROM lineitem), arcs2 AS (SELECT DISTINCT a.p AS u, b.p AS v FROM r2 a JOIN r2 b ON a.s = b.s AND a.d = b.d AND a.p <> b.p)"
DEGREE = "deg AS (SELECT u AS node, count(*) AS d FROM arcs GROUP BY u)"
#: Flows of the co-return graph in closed form: the lesser of both nodes' degrees, less their neighbours of degree one.
CLOSED = f"{DEGREE}, cd AS (SELECT deg.node, any_value(deg.d) AS d, any_value(deg.d) - count(w.node) AS cd FROM deg LEFT JOIN arcs ON arcs.u = deg.node LEFT JOIN deg w ON w.node = arcs.v AND w.d = 1 GROUP BY deg.node)"


def _sources_sql(nodes: str) -> str:
    return f"src AS (SELECT node AS qid, node AS s FROM {nodes} WHERE node % 100 = 0)"


def _hops_sql(arcs: str = "arcs", hop: str = "hop", sp: str = "sp") -> str:
    """Hops from all of ``src``, to the end: a node enters once, at its least depth."""
    step = f"SELECT h.qid, a.v, min(h.d) + 1 FROM {hop} h JOIN {arcs} a ON h.node = a.u WHERE NOT EXISTS (SELECT 1 FROM recurring.{hop} r WHERE r.qid = h.qid AND r.node = a.v) GROUP BY h.qid, a.v"
    return f"{hop}(qid, node, d) USING KEY (qid, node) AS (SELECT qid, s, 0 FROM src UNION {step}), {sp} AS (SELECT qid, node, d::BIGINT AS sp FROM {hop})"


def _paths_sql(arcs: str) -> str:
    """Least path weights from all of ``src`` over (u, v, w): a node enters again whenever it came nearer."""
    step = f"SELECT h.qid, a.v, min(h.d + a.w) FROM hop h JOIN {arcs} a ON h.node = a.u LEFT JOIN recurring.hop r ON r.qid = h.qid AND r.node = a.v WHERE r.d IS NULL OR h.d + a.w < r.d GROUP BY h.qid, a.v"
    return f"hop(qid, node, d) USING KEY (qid, node) AS (SELECT qid, s, 0::BIGINT FROM src UNION {step}), sp AS (SELECT qid, node, d::BIGINT AS sp FROM hop)"


def scored_closed(score: str = "sp.sp * (n.c - mf)", arcs: str = RETURNED, hop_arcs: str = "arcs", paths: str | None = None) -> str:
    """scored(qid, node, sp, mf, fd, cap_s, score) on the co-return graph, paths on ``hop_arcs``."""
    hub = "deg2 AS (SELECT u AS node, count(*) AS d FROM arcs2 GROUP BY u), " if hop_arcs == "arcs2" else ""
    return f"""WITH RECURSIVE {arcs}, {CLOSED}, {hub}n AS (SELECT count(*) AS c FROM deg), {_sources_sql('deg2' if hub else 'deg')}, {paths or _hops_sql(hop_arcs)},
    base AS (SELECT sp.qid, sp.node, sp.sp, least(a.cd, b.cd)::BIGINT AS mf, n.c::BIGINT AS c, a.d AS cap_s FROM sp JOIN src USING (qid) JOIN cd a ON a.node = src.s JOIN cd b ON b.node = sp.node, n WHERE sp.sp > 0),
    scored AS (SELECT qid, node, sp, mf, (c - mf)::BIGINT AS fd, c, cap_s, {score.replace('sp.sp', 'sp').replace('n.c', 'c')} AS score FROM base)"""


#: Parts returned together, farther apart the more their sizes differ.
SIZED = "sized AS (SELECT u, v, 1 + abs(x.p_size - y.p_size) AS w FROM arcs JOIN part x ON x.p_partkey = u JOIN part y ON y.p_partkey = v)"


def scored_sized(score: str = "sp.sp * (n.c - mf)") -> str:
    """The same with path weights."""
    return scored_closed(score, arcs=f"{RETURNED}, {SIZED}", paths=_paths_sql("sized"))


def top_sql(base: str, k: int, where: str = "") -> str:
    return f"{base} SELECT qid, rank, node, sp, mf, score FROM (SELECT *, (row_number() OVER (PARTITION BY qid ORDER BY score, node))::INTEGER AS rank FROM scored {where}) WHERE rank <= {k}"


# --- builders and statistics ------------------------------------------------------------------------------------------

_EDGES = "SELECT u AS src, v AS dst, 1.0::DOUBLE AS weight, 1::BIGINT AS cap FROM"
_HANDOFF = "SELECT least(u, v) AS src, greatest(u, v) AS dst, count(*)::DOUBLE AS weight, count(*)::BIGINT AS cap FROM (SELECT user_id AS u, lead(user_id) OVER (ORDER BY ts, event_id) AS v FROM events {w}) WHERE v IS NOT NULL AND u <> v GROUP BY ALL"
_BUILDER_SQL = {
    "co_return": f"WITH {RETURNED} {_EDGES} arcs WHERE u < v",
    "co_ship": f"WITH {SHIPPED} {_EDGES} arcs2 WHERE u < v",
    "co_basket": f"WITH r AS (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem) {_EDGES} (SELECT DISTINCT a.p AS u, b.p AS v FROM r a JOIN r b ON a.o = b.o AND a.p < b.p)",
    "handoff": _HANDOFF.format(w=""),
    "near10s": f"WITH t AS (SELECT user_id AS id, epoch_us(ts) AS t, epoch_us(ts) // 10000000 AS k FROM events) {_EDGES} (SELECT DISTINCT a.id AS u, b.id AS v FROM t a JOIN t b ON b.k BETWEEN a.k - 1 AND a.k + 1 AND a.id < b.id AND abs(a.t - b.t) <= 10000000)",
    "part_shelf": f"WITH l AS (SELECT p_partkey AS a, lead(p_partkey) OVER (PARTITION BY p_type ORDER BY p_retailprice, p_partkey) AS b FROM part UNION ALL SELECT p_partkey, lead(p_partkey) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) FROM part) {_EDGES} (SELECT DISTINCT least(a, b) AS u, greatest(a, b) AS v FROM l WHERE b IS NOT NULL)",
    "page_link": """WITH k AS (SELECT 'page:' || page_id AS a, 'to:' || unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS b FROM pages UNION SELECT 'page:' || page_id, 'host:' || regexp_extract(url, '^[a-z]+://([^/]+)', 1) FROM pages),
    ids AS (SELECT key, row_number() OVER (ORDER BY key) - 1 AS node FROM (SELECT a AS key FROM k UNION SELECT b FROM k)) """
    + _EDGES + " (SELECT DISTINCT least(x.node, y.node) AS u, greatest(x.node, y.node) AS v FROM k JOIN ids x ON k.a = x.key JOIN ids y ON k.b = y.key WHERE x.node <> y.node)",
    "embed_knn": f"""WITH e AS (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings WHERE embedding IS NOT NULL),
    c AS (SELECT a.vec_id AS s, b.vec_id AS d, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_cosine_similarity(a.v, b.v), 6) DESC, b.vec_id) AS r FROM e a JOIN e b ON a.vec_id <> b.vec_id)
    {_EDGES} (SELECT DISTINCT least(s, d) AS u, greatest(s, d) AS v FROM c WHERE r <= 10)""",
    "hash": f"{_EDGES} (SELECT a.p_partkey AS u, b.p_partkey AS v FROM part a JOIN part b ON a.p_partkey < b.p_partkey WHERE (31 * a.p_partkey * a.p_partkey + 17 * b.p_partkey * b.p_partkey + 13 * a.p_partkey * b.p_partkey + 7 * a.p_partkey + 11 * b.p_partkey) % 10007 < 100)",
}
for _name, _sql in _BUILDER_SQL.items():
    add(f"graph_{_name}", lambda s, d, n=_name: edges_of(s, d, n), _sql)
# all terms of all sentences, the largest component; a fixture holds it against brute force
add("graph_term_sentence", lambda s, d: graph_of(s, d, "term_sentence").edges)
add("graph_benchmark_terms", lambda s, d: graph_of(s, d, "benchmark_terms").edges)
add("graph_co_return_sized", lambda s, d: graph_of(s, d, "co_return_sized").edges, f"WITH {RETURNED}, {SIZED} SELECT u AS src, v AS dst, w::DOUBLE AS weight, 1::BIGINT AS cap FROM sized WHERE u < v")


@query(f"WITH {RETURNED}, {DEGREE} SELECT count(*)::BIGINT AS nodes, (sum(d) / 2)::BIGINT AS edges, min(d)::BIGINT AS min_degree, max(d)::BIGINT AS max_degree, round(avg(d), 6) AS avg_degree FROM deg")
def degree_stats(spark, sf_dir):
    return G.degree_stats(graph_of(spark, sf_dir, "co_return"))


@query(f"WITH {RETURNED}, {DEGREE} SELECT d AS degree, count(*)::BIGINT AS nodes FROM deg GROUP BY d")
def degree_histogram(spark, sf_dir):
    return G.degree_histogram(graph_of(spark, sf_dir, "co_return"))


_PAGE_COMP = f"""WITH RECURSIVE e AS ({_BUILDER_SQL['page_link']}), a AS (SELECT src AS u, dst AS v FROM e UNION ALL SELECT dst, src FROM e),
    reach(x, y) AS (SELECT u, u FROM a UNION SELECT r.x, a.v FROM reach r JOIN a ON r.y = a.u), comp AS (SELECT x AS node, min(y) AS component FROM reach GROUP BY x)"""


@query(f"{_PAGE_COMP} SELECT node, component FROM comp")
def components(spark, sf_dir):
    return G.connected_components(graph_of(spark, sf_dir, "page_link"))


@query(f"{_PAGE_COMP}, big AS (SELECT component FROM comp GROUP BY component ORDER BY count(*) DESC, component LIMIT 1) SELECT src, dst FROM e JOIN comp ON e.src = comp.node JOIN big USING (component)")
def largest_component(spark, sf_dir):
    return G.largest_component(graph_of(spark, sf_dir, "page_link")).edges.select("src", "dst")


@query(f"""WITH {RETURNED}, d AS (SELECT 'co_return' AS graph, u AS node, count(*) AS degree FROM arcs GROUP BY u), {SHIPPED}, d2 AS (SELECT 'co_ship' AS graph, u AS node, count(*) AS degree FROM arcs2 GROUP BY u),
x AS (SELECT graph, (degree >= 10) AS busy FROM (SELECT * FROM d UNION ALL SELECT * FROM d2)) SELECT graph, busy, count(*)::BIGINT AS nodes FROM x GROUP BY CUBE (graph, busy)""")
def graph_cube_report(spark, sf_dir):
    rows = None
    for name in ("co_return", "co_ship"):
        part = graph_of(spark, sf_dir, name).degrees().select(F.lit(name).alias("graph"), (F.col("degree") >= 10).alias("busy"))
        rows = part if rows is None else rows.unionByName(part)
    return rows.cube("graph", "busy").agg(F.count("*").alias("nodes"))


def _drawn_sql(end: str) -> str:
    """Arcs of a graph over as many nodes as there are parts, with an edge drawn by the digest of each order's key; ``end`` maps a draw @ to a node of n."""
    ends = ", ".join(f"{end.replace('@', f"(('0x' || left(md5('1-{k}-' || o_orderkey), 12))::BIGINT)")} AS {name}" for k, name in ((1, "a"), (2, "b")))
    return f"n AS (SELECT count(*) AS n FROM part), d AS (SELECT {ends} FROM orders, n), e AS (SELECT DISTINCT least(a, b) AS u, greatest(a, b) AS v FROM d WHERE a <> b), arcs AS (SELECT u, v FROM e UNION ALL SELECT v, u FROM e)"


def _orders_and_parts(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, int]:
    return load_table(spark, sf_dir, "orders").select("o_orderkey"), load_table(spark, sf_dir, "part").count()


@query(f"WITH {_drawn_sql('@ % n')}, {DEGREE} SELECT count(*)::BIGINT AS nodes, (sum(d) / 2)::BIGINT AS edges, min(d)::BIGINT AS min_degree, max(d)::BIGINT AS max_degree, round(avg(d), 6) AS avg_degree FROM deg")
def graph_random(spark, sf_dir):
    """Uniform random edges, one for each order, over as many nodes as there are parts."""
    orders, n = _orders_and_parts(spark, sf_dir)
    return G.degree_stats(generators.random_graph_of(orders, "o_orderkey", n))


@query(f"WITH {_drawn_sql(f'least(floor(pow((@ + 0.5) / 281474976710656.0::DOUBLE, {1 / (1 - 1 / (2.3 - 1))!r}::DOUBLE) * n)::BIGINT, n - 1)')}, {DEGREE} SELECT d AS degree, count(*)::BIGINT AS nodes FROM deg GROUP BY d")
def graph_power_law(spark, sf_dir):
    """The same with degrees that follow a power law."""
    orders, n = _orders_and_parts(spark, sf_dir)
    return G.degree_histogram(generators.power_law_graph_of(orders, "o_orderkey", n))


# --- distances ----------------------------------------------------------------------------------------------------------

@query(f"WITH RECURSIVE {RETURNED}, {DEGREE}, {_sources_sql('deg')}, {_hops_sql()} SELECT qid, node, sp FROM sp")
def hop_levels(spark, sf_dir):
    return expand.hop_distances(graph_of(spark, sf_dir, "co_return"), sources_of(spark, sf_dir, "co_return"))


@query(f"WITH RECURSIVE e AS ({_HANDOFF.format(w='')}), w AS (SELECT src AS u, dst AS v, 1000000 // cap AS w FROM e UNION ALL SELECT dst, src, 1000000 // cap FROM e), nodes AS (SELECT DISTINCT u AS node FROM w), {_sources_sql('nodes')}, {_paths_sql('w')} SELECT qid, node, sp FROM sp")
def weighted_sp(spark, sf_dir):
    """Path weights 1 / count, as whole millionths."""
    g = graph_of(spark, sf_dir, "handoff")
    scaled = Graph(g.edges.withColumn("weight", F.expr("1000000 div cap")))
    return expand.weighted_distances(scaled, sources_of(spark, sf_dir, "handoff"))


@query(f"WITH RECURSIVE {RETURNED}, {DEGREE}, {_sources_sql('deg')}, {_hops_sql()} SELECT src.s, sp.node AS t, sp.sp FROM sp JOIN src USING (qid) JOIN src t ON t.s = sp.node")
def one_to_one_paths(spark, sf_dir):
    """Paths between the query nodes by an expansion for each pair, as the scan of the tree would need without a one-to-all table."""
    s = sources_of(spark, sf_dir, "co_return")
    pairs = s.select(F.col("source").alias("s")).join(s.select(F.col("source").alias("t")), F.lit(True))
    return expand.one_to_one(graph_of(spark, sf_dir, "co_return"), pairs)


def _walk_sql(rounds: int) -> str:
    steps = ["p0 AS (SELECT qid, s AS node, 1.0::DOUBLE AS p FROM src)"]
    steps += [f"p{i} AS MATERIALIZED (SELECT qid, node, sum(p) AS p FROM (SELECT qid, w.v AS node, p * w.w * 0.85 AS p FROM p{i - 1} JOIN w ON w.u = node UNION ALL SELECT qid, s, 0.15 FROM src) GROUP BY ALL)" for i in range(1, rounds + 1)]
    return ", ".join(steps) + f" SELECT qid, node, round(p, 6) AS p FROM p{rounds}"


@query(f"WITH e AS ({_HANDOFF.format(w='')}), arcs AS (SELECT src AS u, dst AS v, cap AS c FROM e UNION ALL SELECT dst, src, cap FROM e), cap AS (SELECT u AS node, sum(c)::BIGINT AS cap FROM arcs GROUP BY u), w AS (SELECT arcs.u, arcs.v, arcs.c / cap.cap AS w FROM arcs JOIN cap ON cap.node = arcs.u), {_sources_sql('cap')}, {_walk_sql(10)}")
def restart_walk(spark, sf_dir):
    rows = expand.restart_walk(graph_of(spark, sf_dir, "handoff"), sources_of(spark, sf_dir, "handoff"))
    return rows.select("qid", "node", F.round("p", 6).alias("p"))


@query(f"{scored_closed()} SELECT qid, node, sp, mf, score FROM scored")
def pair_proximity(spark, sf_dir):
    pair, s = pair_of(spark, sf_dir, "co_return"), sources_of(spark, sf_dir, "co_return")
    return topk.pair_proximity(pair, s.join(pair.caps().select("node"), F.col("node") != F.col("source")))


# --- flows --------------------------------------------------------------------------------------------------------------

_FLOWS = f"WITH {RETURNED}, {CLOSED}, {_sources_sql('deg')}, mf AS (SELECT src.s, b.node AS t, least(a.cd, b.cd)::BIGINT AS mf FROM src JOIN cd a ON a.node = src.s JOIN cd b ON b.node <> src.s)"


def _from_sources(spark: SparkSession, sf_dir: str, name: str = "co_return") -> DataFrame:
    """(s, t): each query node with every other node."""
    s = sources_of(spark, sf_dir, name).select(F.col("source").alias("s"))
    return _dealt(graph_of(spark, sf_dir, name).nodes()).select(F.col("node").alias("t")).join(F.broadcast(s), F.col("s") != F.col("t")).select("s", "t")


def _dealt(nodes: DataFrame) -> DataFrame:
    """``nodes`` over all cores: a few of them make one small partition, and the pairs made from it one task."""
    return nodes.repartition(4 * nodes.sparkSession.sparkContext.defaultParallelism)


add("flow_pairs_co_return", lambda s, d: flow.flow_pairs(graph_of(s, d, "co_return"), _from_sources(s, d)), f"{_FLOWS} SELECT s, t, mf FROM mf")
add("flow_push_relabel_co_return", lambda s, d: flow.flow_pairs(graph_of(s, d, "co_return"), _from_sources(s, d), engine="push_relabel"), f"{_FLOWS} SELECT s, t, mf FROM mf")
add("flow_nca_co_return", lambda s, d: cut_tree.flow_by_nca(index_of(s, d, "co_return"), _from_sources(s, d), sources_of(s, d, "co_return").select(F.col("source").alias("s"))), f"{_FLOWS} SELECT s, t, mf FROM mf")
add("flow_path_co_return", lambda s, d: cut_tree.flow_by_path(tree_of(s, d, "co_return"), _from_sources(s, d)), f"{_FLOWS} SELECT s, t, mf FROM mf")


@query(f"{_FLOWS}, hub AS (SELECT node FROM deg ORDER BY d DESC, node LIMIT 1) SELECT s, t, mf FROM mf JOIN hub ON t = node")
def flow_superstep_hub(spark, sf_dir):
    """Joins alone: the flow of each query node to the node of most edges."""
    g, s = graph_of(spark, sf_dir, "co_return"), sources_of(spark, sf_dir, "co_return")
    hub = g.degrees().orderBy(F.desc("degree"), "node").limit(1).select(F.col("node").alias("t"))
    return flow.flow_supersteps(g, s.select(F.col("source").alias("s")).join(hub, F.col("s") != F.col("t")))


@query("SELECT s::BIGINT AS s, t::BIGINT AS t, mf::BIGINT AS mf FROM (VALUES (1, 2, 2), (1, 3, 2), (1, 4, 3), (1, 5, 2), (1, 6, 2), (1, 7, 2), (1, 8, 2)) AS x(s, t, mf)")
def flow_superstep_example(spark, sf_dir):
    """Joins alone, from the source of the worked example to all others."""
    pairs = spark.createDataFrame([(1, t) for t in range(2, 9)], "s bigint, t bigint")
    return flow.flow_supersteps(example8(spark).h, pairs)


def _all_pairs(g: Graph) -> DataFrame:
    n = g.nodes()
    return _dealt(n).select(F.col("node").alias("s")).join(F.broadcast(n.select(F.col("node").alias("t"))), F.col("s") < F.col("t"))


# all users: too many cuts for SQL
add("flow_matrix", lambda s, d: flow.flow_pairs(graph_of(s, d, "handoff"), _all_pairs(graph_of(s, d, "handoff")), distinct_over=graph_of(s, d, "handoff").nodes()))
add("flow_push_relabel", lambda s, d: flow.flow_pairs(graph_of(s, d, "handoff"), _all_pairs(graph_of(s, d, "handoff")), engine="push_relabel", distinct_over=graph_of(s, d, "handoff").nodes()))
add("flow_nca", lambda s, d: cut_tree.flow_by_nca(index_of(s, d, "handoff"), _all_pairs(graph_of(s, d, "handoff")), graph_of(s, d, "handoff").nodes().select(F.col("node").alias("s"))))
add("cut_tree_values", lambda s, d: cut_tree.flow_by_path(tree_of(s, d, "handoff"), _all_pairs(graph_of(s, d, "handoff"))).groupBy("mf").agg(F.count("*").alias("pairs")))


@query(f"WITH {RETURNED}, {CLOSED}, {_sources_sql('deg')} SELECT src.qid, b.node, least(a.cd, b.cd)::BIGINT AS mf FROM src JOIN cd a ON a.node = src.s JOIN cd b ON b.node <> src.s")
def flow_interval_co_return(spark, sf_dir):
    s = sources_of(spark, sf_dir, "co_return")
    rows = _dealt(graph_of(spark, sf_dir, "co_return").nodes()).join(F.broadcast(s), F.col("node") != F.col("source")).select("qid", "node")
    return cut_tree.flow_by_interval(index_of(spark, sf_dir, "co_return"), s, rows).select("qid", "node", F.col("mf").cast("bigint").alias("mf"))


@query(f"WITH e AS ({_HANDOFF.format(w='')}), n AS (SELECT count(*) AS n FROM (SELECT src FROM e UNION SELECT dst FROM e)) SELECT (n * (n - 1) // 2)::BIGINT AS pairs, 0::BIGINT AS over_bound FROM n")
def flow_degree_bound(spark, sf_dir):
    """Pairs whose flow exceeds the lesser capacity of their ends: none."""
    rows = QUERIES["flow_matrix"](spark, sf_dir)
    caps = saved(spark, graph_of(spark, sf_dir, "handoff").degrees(), "caps")
    near = F.broadcast if caps.count() <= flow.MAX_LOCAL_KNOWN else lambda df: df
    a, b = caps.select(F.col("node").alias("s"), F.col("cap").alias("ca")), caps.select(F.col("node").alias("t"), F.col("cap").alias("cb"))
    return rows.join(near(a), "s").join(near(b), "t").agg(F.count("*").alias("pairs"), F.count_if(F.col("mf") > F.least("ca", "cb")).alias("over_bound"))


@query(f"WITH {RETURNED}, {CLOSED}, hub AS (SELECT node FROM deg ORDER BY d DESC, node LIMIT 1) SELECT cd.node, d::BIGINT AS cap, cd::BIGINT AS mf, d = cd AS regular FROM cd WHERE node <> (SELECT node FROM hub)")
def flow_star_certificate(spark, sf_dir):
    return cut_tree.star_certificate(graph_of(spark, sf_dir, "co_return"))


# --- top-k ----------------------------------------------------------------------------------------------------------------

METHODS = ("exhaustive", "expand_probe", "expand_lookup", "tree_scan", "two_sided")


def run_topk(spark, sf_dir, name: str, k: int | None, g: str = "co_return", h: str | None = None, scorer=PRODUCT, weight: str | None = None, **options) -> topk.Answer:
    index = index_of(spark, sf_dir, h or g) if name != "expand_probe" else None
    if name.startswith("expand"):
        options = {"count": False, **options}
    return topk.run_method(name, pair_of(spark, sf_dir, g, h, weight), index, sources_of(spark, sf_dir, g), k, scorer, **options)


def _typed(rows: DataFrame) -> DataFrame:
    return rows.select("qid", "rank", "node", "sp", F.col("mf").cast("bigint").alias("mf"), F.col("score"))


for _m in METHODS:
    add(f"topk_{_m}", lambda s, d, m=_m: _typed(run_topk(s, d, m, 10).rows), top_sql(scored_closed(), 10))
    add(f"topk_{_m}_two_graphs", lambda s, d, m=_m: _typed(run_topk(s, d, m, 10, "co_ship", "co_return").rows), top_sql(scored_closed(arcs=f"{RETURNED}, {SHIPPED}", hop_arcs="arcs2"), 10))
    add(f"topk_{_m}_weighted", lambda s, d, m=_m: _whole(_typed(run_topk(s, d, m, 10, "co_return_sized", weight="weight").rows)), top_sql(scored_sized(), 10))
for _k in (1, 50):
    add(f"topk_k{_k}", lambda s, d, k=_k: _typed(run_topk(s, d, "expand_lookup", k).rows), top_sql(scored_closed(), _k))
add("topk_k_all", lambda s, d: _typed(run_topk(s, d, "expand_lookup", None).rows), top_sql(scored_closed(), 1 << 40))
add("topk_skip_bound", lambda s, d: _typed(run_topk(s, d, "expand_probe", 10, skip_bound=True).rows), top_sql(scored_closed(), 10))
add("topk_tree_scan_nearest", lambda s, d: _typed(run_topk(s, d, "tree_scan", 10, sp_floor="nearest").rows), top_sql(scored_closed(), 10))
add("topk_tree_scan_on_demand", lambda s, d: _typed(run_topk(s, d, "tree_scan", 5, "handoff", sp_mode="on_demand").rows))
add("topk_lookup_path", lambda s, d: _typed(run_topk(s, d, "expand_lookup", 10, lookup="path", tree=tree_of(s, d, "co_return")).rows), top_sql(scored_closed(), 10))
add("topk_lookup_nca", lambda s, d: _typed(run_topk(s, d, "expand_lookup", 10, lookup="nca").rows), top_sql(scored_closed(), 10))
add("topk_lookup_matrix", lambda s, d: _typed(run_topk(s, d, "expand_lookup", 5, "handoff", lookup="matrix", matrix=prepared(s, d, "matrix", lambda: saved(s, QUERIES["flow_matrix"](s, d), "matrix"))).rows))
for _s in ((1, 0), (0, 1), "adaptive"):
    add(f"topk_two_sided_{_s if isinstance(_s, str) else f'{_s[0]}_{_s[1]}'}", lambda s, d, x=_s: _typed(run_topk(s, d, "two_sided", 10, schedule=x).rows), top_sql(scored_closed(), 10))


def _whole(rows: DataFrame) -> DataFrame:
    """Weights of this graph are whole numbers held as doubles."""
    return rows.withColumns({c: F.col(c).cast("bigint") for c in ("sp", "score") if c in rows.columns})


@query(top_sql(scored_closed(), 10, "JOIN part ON p_partkey = node AND p_brand = 'Brand#2'"))
def topk_where_brand(spark, sf_dir):
    nodes = load_table(spark, sf_dir, "part").where("p_brand = 'Brand#2'").select(F.col("p_partkey").alias("node"))
    return _typed(metric.topk_where(run_topk(spark, sf_dir, "exhaustive", 10).scored, nodes, 10))


@query(f"""WITH RECURSIVE {RETURNED}, {SHIPPED}, {DEGREE}, {_sources_sql('deg')}, {_hops_sql('arcs')}, {_hops_sql('arcs2', 'hop2', 'sp2')}, x AS (SELECT qid, node, sp.sp * sp2.sp AS score FROM sp JOIN sp2 USING (qid, node) WHERE sp.sp > 0)
SELECT * FROM (SELECT qid, (row_number() OVER (PARTITION BY qid ORDER BY score, node))::INTEGER AS rank, node, score FROM x) WHERE rank <= 10""")
def topk_two_sp(spark, sf_dir):
    s = sources_of(spark, sf_dir, "co_return")
    lists = {n: expand.hop_distances(graph_of(spark, sf_dir, n), s).where("sp > 0").withColumnRenamed("sp", "d") for n in ("co_return", "co_ship")}
    return topk.threshold_merge(lists, 10, PRODUCT)


@query(f"""WITH RECURSIVE {RETURNED}, {SHIPPED}, {DEGREE}, h AS ({_BUILDER_SQL['part_shelf']}), arcs3 AS (SELECT src AS u, dst AS v FROM h UNION ALL SELECT dst, src FROM h), {_sources_sql('deg')}, {_hops_sql('arcs')}, {_hops_sql('arcs2', 'hop2', 'sp2')}, {_hops_sql('arcs3', 'hop3', 'sp3')},
x AS (SELECT qid, node, greatest(sp.sp, sp2.sp, sp3.sp) AS score FROM sp JOIN sp2 USING (qid, node) JOIN sp3 USING (qid, node) WHERE sp.sp > 0)
SELECT * FROM (SELECT qid, (row_number() OVER (PARTITION BY qid ORDER BY score, node))::INTEGER AS rank, node, score FROM x) WHERE rank <= 10""")
def topk_three_graphs(spark, sf_dir):
    s = sources_of(spark, sf_dir, "co_return")
    lists = {n: expand.hop_distances(graph_of(spark, sf_dir, n), s).where("sp > 0").withColumnRenamed("sp", "d") for n in ("co_return", "co_ship", "part_shelf")}
    return topk.threshold_merge(lists, 10, scorers.MAX, random_access=False)


@query()
def topk_walk_sp(spark, sf_dir):
    g, s = graph_of(spark, sf_dir, "handoff"), sources_of(spark, sf_dir, "handoff")
    return measures.topk_many({"walk": measures.RestartWalk(g), "sp": measures.PathDistance(g)}, s, 5, PRODUCT).withColumn("score", F.round("score", 6))


@query(top_sql(scored_closed(score="greatest(sp, c - mf)"), 10).replace("SELECT qid, rank, node, sp, mf, score FROM", "SELECT qid, rank, node, score FROM"))
def topk_measures(spark, sf_dir):
    """Two measures behind the common protocol, merged without a look at their kinds."""
    g, s = graph_of(spark, sf_dir, "co_return"), sources_of(spark, sf_dir, "co_return")
    flows = measures.FlowDistance(pair_of(spark, sf_dir, "co_return"), index_of(spark, sf_dir, "co_return"))
    return measures.topk_many({"sp": measures.PathDistance(g), "fd": flows}, s, 10, scorers.MAX)


def _scored_query(name: str, scorer, sql_score: str, places: bool = False) -> None:
    def run(spark, sf_dir):
        sc = scorer(spark) if callable(scorer) and not isinstance(scorer, scorers.Scorer) else scorer
        rows = _typed(run_topk(spark, sf_dir, "expand_lookup", 10, scorer=sc).rows)
        return rows.withColumn("score", F.round("score", 6)) if places else rows

    add(name, run, top_sql(scored_closed(score=sql_score), 10))


_scored_query("topk_metric_sum", metric_sum(0.5, 0.5), "round(0.5::DOUBLE * sp + 0.5::DOUBLE * (c - mf), 6)", True)
_scored_query("topk_min", scorers.MIN, "least(sp, c - mf)")
_scored_query("topk_max", scorers.MAX, "greatest(sp, c - mf)")
_scored_query("topk_only_sp", scorers.ONLY_SP, "sp")
_scored_query("topk_only_fd", scorers.ONLY_FD, "(c - mf)")
_scored_query("topk_power", scorers.power_product(2.0, 1.0), "round(pow(sp, 2) * (c - mf), 6)", True)
_scored_query("topk_lexicographic", scorers.lexicographic(1e6), "round(sp * 1000000.0 + (c - mf), 6)::DOUBLE", True)
_scored_query("topk_expr", lambda spark: scorers.ExprScore(spark, "d1 * d1 + d2"), "round((sp * sp + (c - mf))::DOUBLE, 6)", True)


add("topk_tree_bound", lambda s, d: _typed(run_topk(s, d, "expand_lookup", 10, bound="tree").rows), top_sql(scored_closed(), 10))


@query("SELECT true AS fewer")
def sorted_access_tree_bound(spark, sf_dir):
    """The tree's bound never pulls more nodes than the degree's."""
    a = run_topk(spark, sf_dir, "expand_lookup", 10, count=True).counters.select("qid", F.col("sorted_accesses").alias("a"))
    b = run_topk(spark, sf_dir, "expand_lookup", 10, bound="tree", count=True).counters.select("qid", F.col("sorted_accesses").alias("b"))
    return a.join(b, "qid").agg(F.min(F.col("b") <= F.col("a")).alias("fewer"))


@query("SELECT 0::BIGINT AS qid, rank::INTEGER AS rank, node::BIGINT AS node, sp::BIGINT AS sp, mf::BIGINT AS mf, score::BIGINT AS score FROM (VALUES (1, 2, 1, 2, 6), (2, 3, 1, 2, 6), (3, 5, 1, 2, 6)) AS t(rank, node, sp, mf, score)")
def topk_example(spark, sf_dir):
    """The worked example: three nodes of score 6 out of eight."""
    s = spark.createDataFrame([(0, 1)], "qid bigint, source bigint")
    return _typed(topk.expand_probe(example8(spark), s, 3).rows)


# --- range, join, skyline ---------------------------------------------------------------------------------------------------

@query(f"{scored_closed()} SELECT qid, node, sp, mf, score FROM scored WHERE score <= 2 * c - 12")
def within_radius(spark, sf_dir):
    pair = pair_of(spark, sf_dir, "co_return")
    rows = topk.within(pair, index_of(spark, sf_dir, "co_return"), sources_of(spark, sf_dir, "co_return"), 2 * pair.limit() - 12)
    return rows.withColumn("mf", F.col("mf").cast("bigint"))


@query(f"{scored_sized()} SELECT qid, node, sp, mf, score FROM scored WHERE score <= 9 * c")
def within_weighted(spark, sf_dir):
    pair = pair_of(spark, sf_dir, "co_return_sized", weight="weight")
    rows = topk.within(pair, index_of(spark, sf_dir, "co_return_sized"), sources_of(spark, sf_dir, "co_return_sized"), 9 * pair.limit())
    return _whole(rows.withColumn("mf", F.col("mf").cast("bigint")))


@query(f"{scored_closed(score='0.5::DOUBLE * sp + 0.5::DOUBLE * (c - mf)')} SELECT qid, node, sp, mf, round(score, 6) AS score FROM scored WHERE score <= 0.5 * (c - 9)")
def within_metric_pivot(spark, sf_dir):
    pair, index, s = pair_of(spark, sf_dir, "co_return"), index_of(spark, sf_dir, "co_return"), sources_of(spark, sf_dir, "co_return")
    score = metric_sum(0.5, 0.5)
    first = s.orderBy("qid").first()["source"]  # any node will do
    pivots = prepared(spark, sf_dir, "pivots", lambda: metric.build_pivots(pair, index, 3, score, first))
    rows = metric.within_pivot(pair, index, pivots, s, 0.5 * (pair.limit() - 9), score)[1]
    return rows.select("qid", "node", "sp", F.col("mf").cast("bigint").alias("mf"), F.round("score", 6).alias("score"))


@query(f"{scored_closed()} SELECT s AS a, node AS b, score FROM scored JOIN src USING (qid) WHERE score <= 2 * c - 12".replace(_sources_sql("deg"), "src AS (SELECT node AS qid, node AS s FROM deg)"))
def proximity_join(spark, sf_dir):
    """Every node with every other."""
    pair = pair_of(spark, sf_dir, "co_return")
    nodes = pair.caps().select("node")
    return metric.proximity_join(pair, index_of(spark, sf_dir, "co_return"), nodes, nodes, radius=2 * pair.limit() - 12)


_SKY = "SELECT qid, node, sp, fd FROM scored a WHERE NOT EXISTS (SELECT 1 FROM scored b WHERE a.qid = b.qid AND b.sp <= a.sp AND b.fd <= a.fd AND (b.sp < a.sp OR b.fd < a.fd))"


def _sky(rows: DataFrame) -> DataFrame:
    return rows.select("qid", "node", "sp", F.col("fd").cast("bigint").alias("fd"))


add("skyline_co_return", lambda s, d: _sky(skyline.skyline_scan(pair_of(s, d, "co_return"), index_of(s, d, "co_return"), sources_of(s, d, "co_return"))), f"{scored_closed()} {_SKY}")
add("skyline_handoff", lambda s, d: _sky(skyline.skyline_scan(pair_of(s, d, "handoff"), index_of(s, d, "handoff"), sources_of(s, d, "handoff"))))
add("skyline_weighted", lambda s, d: _whole(_sky(skyline.skyline_scan(pair_of(s, d, "co_return_sized", weight="weight"), index_of(s, d, "co_return_sized"), sources_of(s, d, "co_return_sized")))), f"{scored_sized()} {_SKY}")
add("skyline_window", lambda s, d: _sky(skyline.skyline_window(skyline.all_distances(pair_of(s, d, "co_return"), index_of(s, d, "co_return"), sources_of(s, d, "co_return")))), f"{scored_closed()} {_SKY}")
add("skyline_general", lambda s, d: _sky(skyline.skyline_general(_sky(skyline.all_distances(pair_of(s, d, "co_return"), index_of(s, d, "co_return"), sources_of(s, d, "co_return"))), ["sp", "fd"])), f"{scored_closed()} {_SKY}")


@query(f"""{scored_closed()}, h AS ({_BUILDER_SQL['part_shelf']}), arcs3 AS (SELECT src AS u, dst AS v FROM h UNION ALL SELECT dst, src FROM h),
{_hops_sql('arcs3', 'hop3', 'sp3')},
x AS (SELECT qid, node, scored.sp, fd, sp3.sp AS shelf FROM scored JOIN sp3 USING (qid, node))
SELECT * FROM x a WHERE NOT EXISTS (SELECT 1 FROM x b WHERE a.qid = b.qid AND b.sp <= a.sp AND b.fd <= a.fd AND b.shelf <= a.shelf AND (b.sp < a.sp OR b.fd < a.fd OR b.shelf < a.shelf))""")
def skyline_three_measures(spark, sf_dir):
    s = sources_of(spark, sf_dir, "co_return")
    rows = _sky(skyline.all_distances(pair_of(spark, sf_dir, "co_return"), index_of(spark, sf_dir, "co_return"), s))
    shelf = expand.hop_distances(graph_of(spark, sf_dir, "part_shelf"), s).withColumnRenamed("sp", "shelf")
    return skyline.skyline_general(rows.join(shelf, ["qid", "node"]), ["sp", "fd", "shelf"])


# --- counters and checks --------------------------------------------------------------------------------------------------

def _count_sql(order: str, bound: str, k: int, seen_shift: int) -> str:
    """First rank at which k earlier rows score below the bound of that rank; the last rank if there is none."""
    return f"""{scored_closed()}, x AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY {order}, node) AS r FROM scored), y AS (SELECT *, min(sp) OVER (PARTITION BY qid ORDER BY r ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS floor FROM x),
    z AS (SELECT a.qid, a.r FROM y a JOIN y b ON a.qid = b.qid AND b.r + {seen_shift} <= a.r AND b.score < {bound} GROUP BY a.qid, a.r HAVING count(*) >= {k})
    SELECT q.qid, coalesce(min(z.r), any_value(q.n))::BIGINT AS sorted_accesses FROM (SELECT qid, count(*) AS n FROM y GROUP BY qid) q LEFT JOIN z USING (qid) GROUP BY q.qid"""


@query(_count_sql("sp", "a.sp * (a.c - a.cap_s)", 10, 1))
def sorted_access_counts(spark, sf_dir):
    """Nodes pulled by the expanding methods, taken one by one."""
    return run_topk(spark, sf_dir, "expand_lookup", 10, count=True).counters.select("qid", "sorted_accesses")


@query(_count_sql("sp", "a.sp * (a.c - a.cap_s)", 10, 1))
def sorted_access_expand_probe(spark, sf_dir):
    return run_topk(spark, sf_dir, "expand_probe", 10, count=True).counters.select("qid", "sorted_accesses")


_TRIGGERED = _count_sql("sp", "a.sp * (a.c - a.cap_s)", 10, 1).replace("coalesce(min(z.r), any_value(q.n))::BIGINT AS sorted_accesses", "coalesce(min(z.r) - 1, any_value(q.n))::BIGINT AS probes")


@query(_TRIGGERED)
def probe_counts(spark, sf_dir):
    """Flows of the probing method taken one by one: the node that triggers the stop is pulled and not probed."""
    return run_topk(spark, sf_dir, "expand_probe", 10, count=True).counters.select("qid", "probes")


@query(_count_sql("fd", "a.floor * a.fd", 10, 1))
def sorted_access_tree_scan(spark, sf_dir):
    return run_topk(spark, sf_dir, "tree_scan", 10).counters.select("qid", "sorted_accesses")


@query(f"""{scored_closed()}, x AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY sp, node) AS ra, row_number() OVER (PARTITION BY qid ORDER BY fd, node) AS rb FROM scored),
t AS (SELECT a.qid, a.ra AS r, a.sp * b.fd AS th FROM x a JOIN x b ON a.qid = b.qid AND a.ra = b.rb),
z AS (SELECT t.qid, t.r FROM t JOIN x ON x.qid = t.qid AND least(x.ra, x.rb) <= t.r AND x.score < t.th GROUP BY t.qid, t.r HAVING count(*) >= 10)
SELECT q.qid, coalesce(min(z.r), any_value(q.n))::BIGINT AS rounds FROM (SELECT qid, count(*) AS n FROM x GROUP BY qid) q LEFT JOIN z USING (qid) GROUP BY q.qid""")
def sorted_access_two_sided(spark, sf_dir):
    return run_topk(spark, sf_dir, "two_sided", 10).counters.select("qid", "rounds")


@query()
def flow_probe_counts(spark, sf_dir):
    """Flows issued level by level, and those left out by the degree bound; the lookup method issues none."""
    a = run_topk(spark, sf_dir, "expand_probe", 10, skip_bound=True, count=True).counters
    return a.select("qid", F.lit("expand_probe").alias("method"), "flow_probes", "skipped_by_degree")


#: The sweep of k, for the methods that need no flow search; bench.py times it.
SWEEP_K = (1, 10, 100, 500)
_SWEPT = {"expand_lookup": ("sp", "a.sp * (a.c - a.cap_s)"), "tree_scan": ("fd", "a.floor * a.fd")}


def _sweep_sql() -> str:
    parts = []
    for m, (order, bound) in _SWEPT.items():
        for k in SWEEP_K:
            parts.append(f"SELECT '{m}' AS method, {k} AS k, * FROM ({_count_sql(order, bound, k, 1)})")
    return " UNION ALL ".join(parts)


@query(_sweep_sql())
def access_counts_by_k(spark, sf_dir):
    """Sorted accesses as k grows: the lookup method against the scan of the tree."""
    out = None
    for m in _SWEPT:
        for k in SWEEP_K:
            got = run_topk(spark, sf_dir, m, k, **({"count": True} if m.startswith("expand") else {})).counters
            rows = got.select(F.lit(m).alias("method"), F.lit(k).alias("k"), "qid", "sorted_accesses")
            out = rows if out is None else out.unionByName(rows)
    return out


@query("SELECT * FROM (VALUES ('positivity', 0::BIGINT), ('symmetry', 0::BIGINT), ('triangle', 0::BIGINT)) AS t(kind, n)")
def metric_violations(spark, sf_dir):
    pair = pair_of(spark, sf_dir, "handoff")
    d = metric.distance_table(pair, index_of(spark, sf_dir, "handoff"), pair.caps().select("node"), metric_sum(0.5, 0.5))
    return metric.metric_violations(d)


@query("SELECT * FROM (VALUES ('positivity', 0::BIGINT), ('symmetry', 0::BIGINT), ('ultrametric', 0::BIGINT)) AS t(kind, n)")
def ultrametric_violations(spark, sf_dir):
    pair = pair_of(spark, sf_dir, "handoff")
    d = metric.distance_table(pair, index_of(spark, sf_dir, "handoff"), pair.caps().select("node"), PRODUCT)
    return metric.metric_violations(d, "fd", ultra=True)


@query(f"""WITH RECURSIVE {RETURNED}, {CLOSED}, n AS (SELECT count(*) AS c FROM deg), {_sources_sql('deg')}, {_hops_sql()},
d AS (SELECT src.s AS u, sp.node AS v, sp.sp * (n.c - least(a.cd, b.cd)) AS d FROM sp JOIN src USING (qid) JOIN cd a ON a.node = src.s JOIN cd b ON b.node = sp.node, n WHERE sp.sp > 0 AND sp.node IN (SELECT s FROM src))
SELECT 'triangle' AS kind, count(*)::BIGINT AS n FROM d a JOIN d b ON a.u = b.u JOIN d c ON c.u = b.v AND c.v = a.v WHERE a.d > b.d + c.d + 1e-9
UNION ALL SELECT 'positivity', count(*)::BIGINT FROM d WHERE d <= 0 UNION ALL SELECT 'symmetry', count(*)::BIGINT FROM d a LEFT JOIN d b ON a.u = b.v AND a.v = b.u WHERE b.u IS NULL OR a.d <> b.d""")
def product_violations(spark, sf_dir):
    """The product is no metric: triangles break it."""
    nodes = sources_of(spark, sf_dir, "co_return").select(F.col("source").alias("node"))
    return metric.metric_violations(metric.distance_table(pair_of(spark, sf_dir, "co_return"), index_of(spark, sf_dir, "co_return"), nodes, PRODUCT))


def _differences(spark, sf_dir, k: int, graph: str) -> DataFrame:
    """(method, compared, differences): the rows of each method and how many of them the scan of all nodes does not have, or the other way."""
    cols = ("qid", "rank", "node", "sp", "mf", "score")
    answers = {m: answer_of(spark, sf_dir, m, k, graph).rows.select(*cols) for m in METHODS}
    exact, out = answers["exhaustive"], None
    for m in METHODS[1:]:
        both = answers[m].select(*cols, F.lit(1).alias("side")).unionByName(exact.select(*cols, F.lit(-1).alias("side")))
        n = both.groupBy(*cols).agg(F.sum("side").alias("d"), F.count_if(F.col("side") == 1).alias("c")).agg(F.lit(m).alias("method"), F.coalesce(F.sum("c"), F.lit(0)).alias("compared"), F.coalesce(F.sum(F.abs("d")), F.lit(0)).alias("differences"))
        out = n if out is None else out.unionByName(n)
    return out


def answer_of(spark, sf_dir, method: str, k: int, graph: str) -> topk.Answer:
    """One run of a method with its counters, kept for the queries that look at the same run from several sides."""
    count = {"count": True} if method.startswith("expand") else {}
    return prepared(spark, sf_dir, f"answer {method} {k} {graph}", lambda: run_topk(spark, sf_dir, method, k, graph, **count))


_COMPARED = "SELECT m AS method, (SELECT sum(least({k}, n)) FROM (SELECT count(*) AS n FROM sp WHERE sp > 0 GROUP BY qid))::BIGINT AS compared, 0::BIGINT AS differences FROM (VALUES ('expand_probe'), ('expand_lookup'), ('tree_scan'), ('two_sided')) AS t(m)"
add("methods_agree", lambda s, d: _differences(s, d, 25, "co_return"), f"WITH RECURSIVE {RETURNED}, {DEGREE}, {_sources_sql('deg')}, {_hops_sql()} {_COMPARED.format(k=25)}")


@query("""SELECT * FROM (VALUES ('expand_probe', true, false, false, true, false, false, false), ('expand_lookup', true, false, false, true, true, false, false),
('tree_scan', false, true, true, false, true, true, false), ('two_sided', true, true, true, true, true, true, true)) AS t(method, sorted_sp, sorted_mf, random_sp, random_mf, preprocessing, materialisation, adaptivity)""")
def characteristics_matrix(spark, sf_dir):
    """Read off the counters of one run of each method."""
    return topk.characteristics(pair_of(spark, sf_dir, "co_return"), index_of(spark, sf_dir, "co_return"), sources_of(spark, sf_dir, "co_return"), 10)


@query(f"WITH {RETURNED}, {DEGREE}, n AS (SELECT count(*) AS n FROM deg) SELECT n::BIGINT AS tree_rows, n::BIGINT AS leaf_rows, (n * (n - 1) // 2)::BIGINT AS matrix_rows, true AS merge_rows_fewer FROM n")
def index_space(spark, sf_dir):
    """Rows of the tree and its index, against those of the flow matrix that they stand for."""
    index, tree = index_of(spark, sf_dir, "co_return"), tree_of(spark, sf_dir, "co_return").tree
    n = index.leaf_order.agg(F.count("*").alias("leaf_rows"))
    both = n.crossJoin(tree.agg(F.count("*").alias("tree_rows"))).crossJoin(index.merge_nodes.agg(F.count("*").alias("merges")))  # one row each
    return both.select("tree_rows", "leaf_rows", F.expr("leaf_rows * (leaf_rows - 1) div 2").alias("matrix_rows"), (F.col("merges") < F.col("leaf_rows")).alias("merge_rows_fewer"))


@query()
def preprocessing_cost(spark, sf_dir):
    """Flows that the trees took: first ones, repeated ones, and nodes that the hub cut off alone."""
    rows = [(g, *(int(tree_of(spark, sf_dir, g).counts.get(c, 0)) for c in ("tree_flows", "redo_flows", "regular"))) for g in ("co_return", "handoff")]
    return spark.createDataFrame(rows, "graph string, tree_flows bigint, redo_flows bigint, regular bigint")


@query(f"{scored_closed()}, t AS (SELECT qid, node, score, row_number() OVER (PARTITION BY qid ORDER BY score, node) AS rank FROM scored) SELECT qid, score AS outlier_score FROM t WHERE rank = 10")
def outlier_scores(spark, sf_dir):
    return metric.outlier_score(run_topk(spark, sf_dir, "expand_lookup", 10).rows, 10)


@query(f"WITH {RETURNED}, {CLOSED}, big AS (SELECT min(node) AS c FROM cd WHERE cd >= 12) SELECT node, CASE WHEN cd >= 12 THEN (SELECT c FROM big) ELSE node END AS community FROM cd")
def tree_communities(spark, sf_dir):
    """Classes of parts with at least 12 disjoint paths between any two."""
    return cut_tree.communities(index_of(spark, sf_dir, "co_return"), 12)


@query(f"""{scored_closed()}, t AS (SELECT qid, node, row_number() OVER (PARTITION BY qid ORDER BY score, node) AS rank FROM scored), v AS (SELECT qid, p_brand AS label, count(*) AS n, min(rank) AS near FROM t JOIN part ON p_partkey = node WHERE rank <= 10 GROUP BY ALL)
SELECT qid, label FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY n DESC, near) AS r FROM v) WHERE r = 1""")
def knn_classify(spark, sf_dir):
    labels = load_table(spark, sf_dir, "part").select(F.col("p_partkey").alias("node"), F.col("p_brand").alias("label"))
    return metric.knn_classify(run_topk(spark, sf_dir, "expand_lookup", 10).rows, labels)


@query(f"WITH RECURSIVE {RETURNED}, {DEGREE}, {_sources_sql('deg')}, {_hops_sql()} SELECT count(*)::BIGINT AS compared, 0::BIGINT AS outside FROM sp")
def landmark_bounds(spark, sf_dir):
    """Exact distances outside their landmark bounds: none."""
    g, s = graph_of(spark, sf_dir, "co_return"), sources_of(spark, sf_dir, "co_return")
    both = expand.landmark_bounds_of(g, s, expand.hop_distances(g, s, by_node=True))
    # without a landmark in the component there is no bound, and nothing is outside
    return both.agg(F.count("*").alias("compared"), F.count_if(F.expr("sp < lower or sp > upper")).alias("outside"))


# --- experiments: every method on every kind of graph -----------------------------------------------------------------------

#: Graph, number of answers.
EXPERIMENTS = {"co_basket": 10, "embed_knn": 10, "benchmark_terms": 10, "handoff": 10, "near10s": 10, "part_shelf": 10, "page_link": 10, "hash": 10, "random": 10, "power_law": 10}
for _g, _k in EXPERIMENTS.items():
    for _m in METHODS:
        add(f"topk_{_m}_{_g}", lambda s, d, m=_m, g=_g, k=_k: _typed(answer_of(s, d, m, k, g).rows))
    _edges = _BUILDER_SQL.get(_g)
    _sql = _edges and f"WITH RECURSIVE e AS ({_edges}), arcs AS (SELECT src AS u, dst AS v FROM e UNION ALL SELECT dst, src FROM e), {DEGREE}, {_sources_sql('deg')}, {_hops_sql()} {_COMPARED.format(k=_k)}"
    add(f"methods_agree_{_g}", lambda s, d, g=_g, k=_k: _differences(s, d, k, g), _sql)


def _accesses(spark, sf_dir, graph: str, k: int) -> DataFrame:
    out = None
    for m in METHODS[1:]:
        rows = answer_of(spark, sf_dir, m, k, graph).counters.select(F.lit(graph).alias("graph"), F.lit(m).alias("method"), "qid", "sorted_sp", "sorted_mf", "random_sp", "random_mf")
        out = rows if out is None else out.unionByName(rows)
    return out


@query()
def access_counts_by_graph(spark, sf_dir):
    """What each method read on each graph, in the mean of its queries."""
    out = None
    for g, k in EXPERIMENTS.items():
        rows = _accesses(spark, sf_dir, g, k)
        out = rows if out is None else out.unionByName(rows)
    return out.groupBy("graph", "method").agg(F.count("*").alias("queries"), *[F.round(F.avg(c), 3).alias(c) for c in ("sorted_sp", "sorted_mf", "random_sp", "random_mf")])


#: Nodes of the power-law graphs of the order sweep; five edges a node.
SWEEP_NODES = (500, 1000, 2000)


@query()
def order_sweep(spark, sf_dir):
    """Accesses at k = 100 as a power-law graph grows, for the methods with an index."""
    out = None
    for n in SWEEP_NODES:
        name = f"power_law_{n}"
        _OTHER_GRAPHS.setdefault(name, lambda s, d, n=n: generators.power_law_graph(s, n, 5 * n))
        for m in METHODS[2:]:
            got = answer_of(spark, sf_dir, m, 100, name).counters.agg(F.lit(n).alias("nodes"), F.lit(m).alias("method"), F.round(F.avg("sorted_sp"), 3).alias("sorted_sp"), F.round(F.avg("sorted_mf"), 3).alias("sorted_mf"))
            out = got if out is None else out.unionByName(got)
    return out


# --- approximations, with what they lose -------------------------------------------------------------------------------------

@query()
def approx_sampled_flows(spark, sf_dir):
    """Ranks by flows of half the edges, scaled up: the share of the exact answer that they keep, and its cost."""
    pair, s = pair_of(spark, sf_dir, "handoff"), sources_of(spark, sf_dir, "handoff")
    exact = answer_of(spark, sf_dir, "exhaustive", 10, "handoff").rows
    pairs = _from_sources(spark, sf_dir, "handoff")
    flows = flow.sampled_flow_pairs(pair.h, pairs, 0.5).select(F.col("s").alias("qid"), F.col("t").alias("node"), F.least("mf", F.lit(pair.limit())).alias("mf"))
    rows = topk.with_score(pair.paths(s).join(flows, ["qid", "node"]), pair.limit(), PRODUCT)
    return metric.compare(topk.best(rows, 10), exact)


@query()
def approx_landmark_paths(spark, sf_dir):
    """Ranks by the upper bounds of path lengths from landmarks, against the exact answer."""
    pair, s = pair_of(spark, sf_dir, "co_return"), sources_of(spark, sf_dir, "co_return")
    upper = expand.landmark_bounds(pair.g, s).where("upper > 0").join(s, "qid").where("node <> source").select("qid", "node", F.col("upper").alias("sp"))
    rows = topk.with_score(cut_tree.flow_by_interval(index_of(spark, sf_dir, "co_return"), s, upper), pair.limit(), PRODUCT)
    return metric.compare(topk.best(rows, 10), run_topk(spark, sf_dir, "expand_lookup", 10).rows)


# --- streams ----------------------------------------------------------------------------------------------------------------

_CLOSED_WINDOWS = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"


@query(f"""WITH a AS (SELECT start, user_id, count(*) AS n FROM (SELECT date_trunc('day', ts) AS start, user_id FROM events) WHERE start + INTERVAL 1 DAY <= {_CLOSED_WINDOWS} GROUP BY start, user_id)
SELECT strftime(x.start, '%Y-%m-%d %H:%M') AS start, x.user_id AS src, y.user_id AS dst, least(x.n, y.n)::BIGINT AS weight FROM a x JOIN a y ON x.start = y.start AND x.user_id < y.user_id""")
def stream_tumbling_graph(spark, sf_dir):
    got = stream.run_to_end(stream.tumbling_activity(stream.event_stream(spark, sf_dir)), "tumbling")
    return _minutes(stream.copresence(got), "start")


@query(f"""WITH t AS (SELECT user_id, unnest([time_bucket(INTERVAL 6 HOUR, ts), time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR]) AS start, ts FROM events)
SELECT strftime(start, '%Y-%m-%d %H:%M') AS start, user_id, count(*)::BIGINT AS n FROM t WHERE start + INTERVAL 12 HOUR <= {_CLOSED_WINDOWS} GROUP BY ALL""")
def stream_sliding_graph(spark, sf_dir):
    got = stream.run_to_end(stream.tumbling_activity(stream.event_stream(spark, sf_dir), "12 hours", "6 hours"), "sliding")
    return _minutes(got.select("start", "user_id", "n"), "start")


@query(f"""WITH a AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
b AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM a)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M') AS start, count(*)::BIGINT AS n FROM b GROUP BY user_id, s HAVING max(ts) + INTERVAL 6 HOUR <= {_CLOSED_WINDOWS}""")
def stream_session_graph(spark, sf_dir):
    got = stream.run_to_end(stream.sessions(stream.event_stream(spark, sf_dir)), "sessions")
    return _minutes(got.select("user_id", "start", "n"), "start")


def _minutes(rows: DataFrame, column: str) -> DataFrame:
    return rows.withColumn(column, F.date_format(column, "yyyy-MM-dd HH:mm"))


def _snapshot_topk(batch: DataFrame, number: int) -> DataFrame:
    spark, g = batch.sparkSession, builders.handoff_of(batch).materialised()
    mine = saved(spark, g.nodes().where("node % 100 = 0").select(F.col("node").alias("qid"), F.col("node").alias("source")), "sources")
    return topk.expand_probe(Pair(g, g), mine, 5, count=False).rows.withColumn("snapshot", F.lit(number))


@query()
def stream_topk_snapshots(spark, sf_dir):
    """The expanding method, without preparation, on the graph of each week that arrives."""
    weeks = stream.in_slices(spark, sf_dir, F.floor(F.datediff("ts", F.lit("2024-01-01")) / 7))
    return stream.on_each_snapshot(weeks, _snapshot_topk, "snapshots").select("snapshot", "qid", "rank", "node", "sp", "mf", "score")


@query("WITH f AS (SELECT min(ts::DATE) AS day FROM events) SELECT count(*)::BIGINT AS events, count(*) FILTER (ts::DATE = day)::BIGINT AS late FROM events, f")
def stream_late_rows(spark, sf_dir):
    """The first day comes after all others: the watermark is past it, and the stream says how many rows it left out.

    Rows are late by the watermark that the batch before began with, so the other days come in two batches.
    """
    first = spark.read.parquet(f"{sf_dir}/events.parquet").agg(F.min(F.to_date("ts"))).first()[0]
    days = stream.in_slices(spark, sf_dir, F.when(F.to_date("ts") == F.lit(first), 2).when(F.dayofmonth("ts") <= 15, 0).otherwise(1))
    once = days.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", stream.LATE).dropDuplicatesWithinWatermark(["event_id"])
    late = stream.late_rows(once, "late")
    return load_table(spark, sf_dir, "events").agg(F.count("*").alias("events")).withColumn("late", F.lit(late).cast("bigint"))


@query("SELECT node, count(*)::BIGINT AS degree FROM (SELECT user_id AS node FROM events UNION ALL SELECT -1 - ascii(event_type) FROM events) GROUP BY node")
def stream_live_degrees(spark, sf_dir):
    """Edges from users to kinds of events, counted by node as they come."""
    e = stream.raw_events(spark, sf_dir).select(F.col("user_id").alias("src"), (-1 - F.ascii("event_type")).cast("bigint").alias("dst"))
    got = stream.on_each_snapshot(stream.live_degrees(e), lambda batch, number: batch, "degrees", "update")
    return got.groupBy("node").agg(F.max("degree").alias("degree"))


@query()
def stale_tree_topk(spark, sf_dir):
    """Answers on all hand-overs from the tree of all days but the last, whose capacities only bound the flows: what is in doubt is searched."""
    events = load_table(spark, sf_dir, "events")
    last = events.agg(F.max(F.to_date("ts"))).first()[0]
    old = prepared(spark, sf_dir, "stale graph", lambda: builders.handoff_of(events.where(F.to_date("ts") < F.lit(last))).materialised())
    index = prepared(spark, sf_dir, "stale index", lambda: cut_tree.merge_index(cut_tree.build_cut_tree(old)))
    pair = pair_of(spark, sf_dir, "handoff")
    return _typed(topk.stale_lookup(pair, old, index, sources_of(spark, sf_dir, "handoff"), 10).rows)


@query(_BUILDER_SQL["near10s"].replace("1.0::DOUBLE AS weight, 1::BIGINT AS cap", "1::BIGINT AS one"))
def stream_interval_join(spark, sf_dir):
    a, b = stream.event_stream(spark, sf_dir), stream.event_stream(spark, sf_dir)
    got = stream.run_to_end(stream.interval_edges(a, b).select("src", "dst"), "interval")
    return got.distinct().select("src", "dst", F.lit(1).cast("bigint").alias("one"))


# --- relational operators -----------------------------------------------------------------------------------------------------

@query("SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_returnflag = 'R')")
def op_semi(spark, sf_dir):
    rows = load_table(spark, sf_dir, "lineitem").where("l_returnflag = 'R'").select(F.col("l_orderkey").alias("o_orderkey"))
    return relational.semi(load_table(spark, sf_dir, "orders").select("o_orderkey"), rows, "o_orderkey")


@query("SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem WHERE l_returnflag = 'R')")
def op_anti(spark, sf_dir):
    rows = load_table(spark, sf_dir, "lineitem").where("l_returnflag = 'R'").select(F.col("l_orderkey").alias("o_orderkey"))
    return relational.anti(load_table(spark, sf_dir, "orders").select("o_orderkey"), rows, "o_orderkey")


@query("SELECT a.event_id, b.event_id AS start_id FROM events a JOIN events b ON b.event_type = 'click' AND epoch_us(a.ts) BETWEEN epoch_us(b.ts) AND epoch_us(b.ts) + 60000000")
def op_range_join(spark, sf_dir):
    e = load_table(spark, sf_dir, "events").select("event_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    b = e.where("event_type = 'click'").select(F.col("event_id").alias("start_id"), F.col("at").alias("low"), (F.col("at") + 60_000_000).alias("high"))
    return relational.range_join(e, b, "at", "low", "high", 60_000_000).select("event_id", "start_id")


@query("""SELECT a.event_id, b.event_id AS last_click FROM (SELECT * FROM events WHERE event_type <> 'click') a
ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'click' GROUP BY ALL) b ON a.user_id = b.user_id AND a.ts >= b.ts""")
def op_asof(spark, sf_dir):
    e = load_table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    clicks = e.where("event_type = 'click'").groupBy("user_id", "ts").agg(F.max("event_id").alias("last_click"))
    return relational.as_of(e.where("event_type <> 'click'").select("event_id", "user_id", "ts"), clicks, "user_id", "ts", "last_click").select("event_id", "last_click")


@query("SELECT p_brand, p_type, count(*)::BIGINT AS n FROM part GROUP BY ROLLUP (p_brand, p_type)")
def op_rollup(spark, sf_dir):
    return load_table(spark, sf_dir, "part").rollup("p_brand", "p_type").agg(F.count("*").alias("n"))


@query("SELECT p_brand, p_size, count(*)::BIGINT AS n, sum(p_partkey)::BIGINT AS s FROM part GROUP BY CUBE (p_brand, p_size)")
def op_cube(spark, sf_dir):
    return load_table(spark, sf_dir, "part").cube("p_brand", "p_size").agg(F.count("*").alias("n"), F.sum("p_partkey").alias("s"))


@query("SELECT p_brand, p_type, count(*)::BIGINT AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type), ())")
def op_grouping_sets(spark, sf_dir):
    part = load_table(spark, sf_dir, "part")
    return part.groupingSets([[part.p_brand], [part.p_type], []], "p_brand", "p_type").agg(F.count("*").alias("n"))


@query("SELECT user_id, count(*) FILTER (event_type = 'click')::BIGINT AS click, count(*) FILTER (event_type = 'view')::BIGINT AS view FROM events GROUP BY user_id")
def op_pivot(spark, sf_dir):
    return load_table(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).count().fillna(0)


@query("SELECT p_partkey, 'size' AS what, p_size::BIGINT AS value FROM part UNION ALL SELECT p_partkey, 'name', len(p_name)::BIGINT FROM part")
def op_unpivot(spark, sf_dir):
    part = load_table(spark, sf_dir, "part").select("p_partkey", F.col("p_size").cast("bigint").alias("size"), F.length("p_name").cast("bigint").alias("name"))
    return part.unpivot("p_partkey", ["size", "name"], "what", "value")


@query("""SELECT event_id, lag(event_id) OVER w AS before, (rank() OVER w)::INTEGER AS r, (dense_rank() OVER w)::INTEGER AS dr, (ntile(4) OVER w)::INTEGER AS q, round(percent_rank() OVER w, 6) AS pr,
min(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND 1 PRECEDING) AS low FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)""")
def op_window_frames(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = load_table(spark, sf_dir, "events").select("event_id", "user_id", "ts")
    return e.select("event_id", F.lag("event_id").over(w).alias("before"), F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w).alias("q"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.min("event_id").over(w.rowsBetween(-3, -1)).alias("low"))


@query(f"WITH {RETURNED}, {SHIPPED} SELECT u AS node FROM arcs INTERSECT SELECT u FROM arcs2")
def op_intersect(spark, sf_dir):
    return G.MultiGraph({n: graph_of(spark, sf_dir, n) for n in ("co_return", "co_ship")}).universe()


@query(f"WITH {RETURNED} SELECT p_partkey AS node FROM part EXCEPT SELECT u FROM arcs")
def op_except(spark, sf_dir):
    return load_table(spark, sf_dir, "part").select(F.col("p_partkey").alias("node")).exceptAll(graph_of(spark, sf_dir, "co_return").nodes())


@query("SELECT user_id, sum(json_extract(props, '$.k')::BIGINT)::BIGINT AS k FROM events GROUP BY user_id")
def op_json_weight(spark, sf_dir):
    e = load_table(spark, sf_dir, "events")
    return e.groupBy("user_id").agg(F.sum(F.from_json("props", "k bigint")["k"]).alias("k"))


@query("SELECT a.vec_id, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 6) AS c FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def op_array_cosine(spark, sf_dir):
    e = load_table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    b = e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("embedding").alias("other"))
    return e.join(b, "vec_id").select("vec_id", F.round(relational.cosine("embedding", "other"), 6).alias("c"))


@query(top_sql(scored_closed(score="(sp * (c - mf))::DOUBLE"), 10).replace("SELECT qid, rank, node, sp, mf, score FROM", "SELECT qid, rank, node, score FROM"))
def op_udtf_ball(spark, sf_dir):
    """The sequential method with a heap, one query's rows in one call: a check on the others, and a table function for SQL."""
    aggregates.register(spark)
    pair, s = pair_of(spark, sf_dir, "co_return"), sources_of(spark, sf_dir, "co_return")
    rows = run_topk(spark, sf_dir, "exhaustive", 10).scored.join(s, "qid").join(pair.caps().select(F.col("node").alias("source"), F.col("cap").alias("cap_s")), "source")
    rows.select("qid", "node", "sp", F.col("mf").cast("bigint").alias("mf"), "cap_s", F.lit(pair.limit()).cast("bigint").alias("ceiling"), F.lit(10).alias("k")).createOrReplaceTempView("graphprox_ball")
    return spark.sql("SELECT qid, rank, node, score FROM topk_in_ball(TABLE(graphprox_ball) PARTITION BY qid)")


@query(f"{scored_closed()}, t AS (SELECT qid, node, score, row_number() OVER (PARTITION BY qid ORDER BY score, node) AS rank FROM scored) SELECT qid, node, score FROM t WHERE rank <= 3")
def op_udaf_topk(spark, sf_dir):
    rows = run_topk(spark, sf_dir, "exhaustive", 3).scored
    return rows.groupBy("qid").agg(aggregates.top_k_by("score", "node", 3).alias("x")).select("qid", F.explode("x").alias("x")).select("qid", "x.node", "x.score")
