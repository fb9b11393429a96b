"""Graphs as edge tables, and the statistics and reductions that need nothing but joins and aggregates."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .session import Scratch, release, saved

#: A node with more edges than this, and than a thousandth of all, is a hub in the rounds of :func:`star_components`; with fewer edges in all there is none.
HUB_EDGES = 100_000


@dataclass
class Graph:
    """``edges``: src, dst (long), weight (double), cap (long); undirected graphs hold each pair once, src < dst."""

    edges: DataFrame
    directed: bool = False

    @property
    def spark(self) -> SparkSession:
        return self.edges.sparkSession

    def arcs(self) -> DataFrame:
        """Both directions of each edge (one, if directed)."""
        if self.directed:
            return self.edges
        back = self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight", "cap")
        return self.edges.unionByName(back)

    def nodes(self) -> DataFrame:
        return self.edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct()

    def degrees(self) -> DataFrame:
        """node, degree (edges), cap (sum of capacities)."""
        return self.arcs().groupBy(F.col("src").alias("node")).agg(F.count("*").alias("degree"), F.sum("cap").alias("cap"))

    def materialised(self) -> Graph:
        return Graph(saved(self.spark, self.edges, "edges"), self.directed)


def from_edges(df: DataFrame, src: str = "src", dst: str = "dst", weight: str | None = None, cap: str | None = None, directed: bool = False) -> Graph:
    """Edges with null ends and loops dropped; parallel edges become one with their least weight and their summed capacity.

    Without columns for them weight and capacity are 1 and parallel edges count once.
    """
    a, b = F.col(src).cast("bigint"), F.col(dst).cast("bigint")
    w = F.col(weight).cast("double") if weight else F.lit(1.0)
    c = F.col(cap).cast("bigint") if cap else F.lit(1).cast("bigint")
    ends = (a.alias("src"), b.alias("dst")) if directed else (F.least(a, b).alias("src"), F.greatest(a, b).alias("dst"))
    rows = df.select(*ends, w.alias("weight"), c.alias("cap")).where("src is not null and dst is not null and src <> dst")
    total = F.sum("cap") if cap else F.max("cap")
    return Graph(rows.groupBy("src", "dst").agg(F.min("weight").alias("weight"), total.alias("cap")), directed)


def checked(graph: Graph) -> Graph:
    """The graph, if all weights and capacities are positive."""
    if not graph.edges.where("weight <= 0 or cap <= 0 or weight is null or cap is null").isEmpty():
        raise ValueError("weights and capacities must be positive")
    return graph


@dataclass
class MultiGraph:
    """Several graphs by name over one node set; nodes that one of them lacks are left out of answers."""

    graphs: dict[str, Graph]

    def universe(self) -> DataFrame:
        nodes = [g.nodes() for g in self.graphs.values()]
        out = nodes[0]
        for n in nodes[1:]:
            out = out.intersect(n)
        return out


def degree_stats(graph: Graph) -> DataFrame:
    return graph.degrees().agg(F.count("*").alias("nodes"), (F.sum("degree") / 2).cast("bigint").alias("edges"), F.min("degree").alias("min_degree"), F.max("degree").alias("max_degree"), F.round(F.avg("degree"), 6).alias("avg_degree"))


def degree_histogram(graph: Graph) -> DataFrame:
    return graph.degrees().groupBy("degree").agg(F.count("*").alias("nodes"))


def _star(scratch: Scratch, edges: DataFrame, large: bool, hub: int | None) -> DataFrame:
    """One round over edges (a, b), a > b: every neighbour (``large``: every larger one) of a node is linked to its least neighbour."""
    both = edges.select(F.col("a").alias("u"), F.col("b").alias("v"))
    if large:
        both = both.unionByName(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"), F.count("*").alias("n"))
    if hub is None:
        linked = both.join(least.select("u", "m"), "u")
    else:
        least = scratch.saved(least, "least")
        hubs = scratch.small(least.where(F.col("n") > hub).select("u", "m"), "hubs")  # at most 2 * edges / hub rows
        linked = both.join(hubs, "u").unionByName(both.join(hubs.select("u"), "u", "left_anti").join(least.where(F.col("n") <= hub).select("u", "m"), "u"))
    if large:
        got = linked.where("v > u").select(F.col("v").alias("a"), F.col("m").alias("b"))
    else:
        got = linked.select(F.col("v").alias("a"), F.col("m").alias("b")).unionByName(least.select(F.col("u").alias("a"), F.col("m").alias("b")))
    return got.where("a <> b").distinct()


def star_components(spark: SparkSession, edges: DataFrame) -> DataFrame:
    """(node, component), the smallest node reachable, of every node with an edge (a, b): alternating stars.

    Every round is two aggregations and two joins on the edges that are left; rounds grow with the logarithm of the
    longest chain, and each round's edges are a table in the shared folder. Nodes with many edges are few by arithmetic: at most two
    thousand have over a thousandth of all edges each. Their rows meet the one row of their node by broadcast and stay in the tasks where they are.
    """
    held = Scratch(spark)
    now = held.saved(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    before = None
    while True:
        mark = tuple(now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if mark == before:
            break
        before, was, held = mark, held, Scratch(spark)
        hub = max(HUB_EDGES, mark[0] // 1000) if 2 * mark[0] > HUB_EDGES else None  # with fewer edges there is no hub
        between = Scratch(spark)
        first = _star(between, now, True, hub)
        if hub is not None:
            first = between.saved(first, "edges")
        now = held.saved(_star(between, first, False, hub), "edges")
        between.clear()
        was.clear()
        if hub is not None:
            release(spark)
    out = now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
    out = saved(spark, out, "components")
    held.clear()
    return out


def connected_components(graph: Graph) -> DataFrame:
    """node, component (its smallest node)."""
    return star_components(graph.spark, graph.edges.select(F.col("src").alias("a"), F.col("dst").alias("b")))


def largest_component(graph: Graph) -> Graph:
    """The component with most nodes; of equal ones that with the smallest node."""
    comp = connected_components(graph)
    best = comp.groupBy("component").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "component").limit(1)
    members = comp.join(F.broadcast(best), "component").select(F.col("node").alias("src"))
    return Graph(graph.edges.join(members, "src", "left_semi"), graph.directed)


def peel_leaves(graph: Graph) -> tuple[Graph, DataFrame]:
    """(the graph without nodes of one edge, again and again; (node, parent, flow) of what was peeled).

    A node with one edge has flow min(its capacity, the neighbour's flow) to any other: it hangs on a ready tree edge.
    """
    spark, edges, peeled = graph.spark, graph.edges, None
    while True:
        now = Graph(edges)
        leaves = now.degrees().where("degree = 1").select("node")
        arcs = now.arcs().join(leaves, F.col("src") == F.col("node"), "left_semi").select(F.col("src").alias("node"), F.col("dst").alias("parent"), F.col("cap").alias("flow"))
        # of two leaves joined by their only edge, the larger one is peeled
        pair = arcs.alias("x").join(leaves.alias("y"), F.col("x.parent") == F.col("y.node"), "left")
        arcs = saved(spark, pair.where(F.col("y.node").isNull() | (F.col("x.node") > F.col("y.node"))).select("x.node", "x.parent", "x.flow"))
        if arcs.isEmpty():
            break
        peeled = arcs if peeled is None else peeled.unionByName(arcs)
        gone = arcs.select(F.least("node", "parent").alias("src"), F.greatest("node", "parent").alias("dst"))
        edges = saved(spark, edges.join(gone, ["src", "dst"], "left_anti"))
    if peeled is None:
        peeled = spark.createDataFrame([], "node bigint, parent bigint, flow bigint")
    return Graph(edges), peeled


def sample_sources(nodes: DataFrame, n: int) -> DataFrame:
    """(qid, source): a fixed pseudo-random order of the nodes, its first ``n``."""
    first = nodes.select("node", F.expr("(node * 7919) % 10007").alias("h")).orderBy("h", "node").limit(n)
    return first.select((F.row_number().over(Window.orderBy("h", "node")) - 1).cast("bigint").alias("qid"), F.col("node").alias("source"))


def numbered(keys: DataFrame, key: str = "key") -> DataFrame:
    """(key, node): distinct keys in order, numbered from 0 without bringing them into one partition."""
    spark = keys.sparkSession
    ordered = saved(spark, keys.select(key).where(F.col(key).isNotNull()).distinct().repartitionByRange(key).sortWithinPartitions(key).select(key, F.spark_partition_id().alias("part"), F.monotonically_increasing_id().alias("mid")))
    starts = ordered.groupBy("part").agg(F.count("*").alias("n"), F.min("mid").alias("base"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    # one row for each partition
    starts = starts.select("part", "base", before.alias("before"))
    return ordered.join(F.broadcast(starts), "part").select(F.col(key).alias("key"), (F.col("mid") - F.col("base") + F.col("before")).alias("node"))
