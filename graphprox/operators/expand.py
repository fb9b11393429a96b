"""Sorted access on a distance graph: levels by hops, buckets by weight, restart walks."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph, numbered
from ..session import LOCAL_ROWS, Scratch, release, saved

#: Frontier rows from which a level's shuffle files are given back at once, and levels stay as they are in place of a table of all distances.
MANY_ROWS = 1_000_000


class Expansion:
    """Nodes around a batch of sources, nearest first and batch by batch; the sources themselves are not among them.

    Without ``weight`` a batch is a level of hops, with it a bucket of path weights of width ``delta`` (the mean weight if not
    given), settled before it is returned. Arcs are bucketed by their start, so a step exchanges the frontier alone; each batch is a table in the shared folder.

    Hops of up to 64 queries go together: a frontier row is (part, node, bits), one bit for each query of the part that is at the
    node, so an arc is followed once for all of them, and bits of one node are joined by or.
    """

    def __init__(self, graph: Graph, sources: DataFrame, weight: str | None = None, delta: float | None = None):
        self.graph, self.weight, self.scratch = graph, weight, Scratch(graph.spark)
        self.bound: float = 0
        self.sources = sources
        self._slots: DataFrame | None = None
        self.levels, self.held, self.rows_held = [], Scratch(graph.spark), 0
        start = sources.select("qid", F.col("source").alias("node"))
        if weight is None:
            self.arcs = self.scratch.bucketed(graph.arcs().select("src", "dst"), "src", "arcs")
            self.kind = "bigint"
            self.before, self.frontier = None, self.held.saved(self._bits(start), "level")
        else:
            self.kind = graph.edges.schema[weight].dataType.simpleString()
            self.arcs = self.scratch.bucketed(graph.arcs().select("src", "dst", F.col(weight).alias("w")), "src", "arcs")
            self.delta = delta or float(self.arcs.agg(F.avg("w")).first()[0] or 1.0)
            self.dist = self.scratch.saved(start.select("qid", "node", F.lit(0).cast(self.kind).alias("sp"), F.lit(True).alias("fresh")), "distances")
            self.rounds = 0

    def step(self, active: DataFrame | None = None, max_rounds: int | None = None) -> DataFrame | None:
        """The next batch (qid, node, sp), of the queries in ``active`` alone if given, or None where nothing is left."""
        return self._level(active) if self.weight is None else self._bucket(active, max_rounds)

    def slots(self) -> DataFrame:
        """(qid, part, bit): the place of each query, 64 of them a part, in the order of their ids."""
        if self._slots is None:
            ids = self.sources.select(F.col("qid").alias("key")).distinct()
            few = ids.limit(LOCAL_ROWS + 1).toArrow()
            if few.num_rows > LOCAL_ROWS:
                rows = numbered(ids)
            else:
                table = few.sort_by("key")
                rows = self.graph.spark.createDataFrame(table.append_column("node", pa.array(range(table.num_rows), pa.int64())))
            rows = rows.select(F.col("key").alias("qid"), F.expr("node div 64").alias("part"), F.expr("shiftleft(1L, cast(node % 64 as int))").alias("bit"))
            self._slots = F.broadcast(rows) if few.num_rows <= LOCAL_ROWS else self.held.saved(rows, "slots")
        return self._slots

    def _bits(self, rows: DataFrame) -> DataFrame:
        """(part, node, bits) of (qid, node)."""
        return rows.join(self.slots(), "qid").groupBy("part", "node").agg(F.bit_or("bit").alias("bits"))

    def _level(self, active: DataFrame | None) -> DataFrame | None:
        front = self.frontier
        if active is not None:
            live = active.select("qid").join(self.slots(), "qid").groupBy("part").agg(F.bit_or("bit").alias("live"))
            front = front.join(live, "part").select("part", "node", F.expr("bits & live").alias("bits")).where("bits <> 0")
        found = front.join(self.arcs, F.col("node") == F.col("src")).select("part", F.col("dst").alias("node"), "bits", F.lit(0).cast("bigint").alias("old"))
        # an undirected graph's next level touches this one and the one before, no other
        known = self.frontier if self.before is None else self.frontier.unionByName(self.before)
        level = self.held.saved(self._fresh(found, known), "level")
        n = level.count()
        if n >= MANY_ROWS:
            del found
            release(self.graph.spark)
        if not n:
            return None
        self.before = known if self.graph.directed else self.frontier
        self.frontier = level
        self.bound += 1
        self.levels.append(level.withColumn("sp", F.lit(self.bound).cast("bigint")))
        self.rows_held += n
        return self._dealt(self.levels[-1])

    def _dealt(self, level: DataFrame) -> DataFrame:
        """(qid, node, sp) of (part, node, bits, sp)."""
        return level.join(self.slots(), "part").where("bits & bit <> 0").select("qid", "node", "sp")

    def all_levels(self, by_node: bool) -> DataFrame:
        """(qid, node, sp) of all levels so far, made where it is read; with ``by_node`` all rows of a node in one task, for which a row of 64 queries moves as one."""
        rows = self.levels[0]
        for level in self.levels[1:]:
            rows = rows.unionByName(level)
        return self._dealt(rows.repartition(4 * self.graph.spark.sparkContext.defaultParallelism, "node") if by_node else rows)

    @staticmethod
    def _fresh(found: DataFrame, known: DataFrame) -> DataFrame:
        """(part, node, bits) of ``found`` (with ``old``: no bits) without the bits of ``known``."""
        both = found.unionByName(known.select("part", "node", F.lit(0).cast("bigint").alias("bits"), F.col("bits").alias("old")))
        return both.groupBy("part", "node").agg(F.bit_or("bits").alias("bits"), F.bit_or("old").alias("old")).select("part", "node", F.expr("bits & ~old").alias("bits")).where("bits <> 0")

    def _bucket(self, active: DataFrame | None, max_rounds: int | None) -> DataFrame | None:
        if active is not None:
            self.dist = self.dist.join(active.select("qid"), "qid", "left_semi")
        low, high = self.bound, None
        while True:
            least = self.dist.where("fresh").agg(F.min("sp")).first()[0]
            if high is None:
                if least is None:
                    return None
                high = (int(least / self.delta) + 1) * self.delta
            if least is None or least >= high:
                rows = self.scratch.saved(self.dist.where((F.col("sp") >= low) & (F.col("sp") < high) & (F.col("sp") > 0)).select("qid", "node", "sp"), "bucket")
                self.bound = high if least is None else least
                if not rows.isEmpty():
                    return rows
                if least is None:
                    return None
                low, high = self.bound, (int(least / self.delta) + 1) * self.delta
                continue
            if max_rounds is not None and self.rounds >= max_rounds:
                raise RuntimeError(f"distances are not settled after {max_rounds} rounds")
            self.rounds += 1
            now = self.dist.where(F.col("fresh") & (F.col("sp") < high))
            found = now.join(self.arcs, F.col("node") == F.col("src")).select("qid", F.col("dst").alias("node"), (F.col("sp") + F.col("w")).cast(self.kind).alias("sp"), F.lit(True).alias("fresh"))
            kept = self.dist.withColumn("fresh", F.col("fresh") & (F.col("sp") >= high))
            # of equal distances the settled one wins, so a node is relaxed again only if it came nearer
            both = kept.unionByName(found).groupBy("qid", "node").agg(F.min(F.struct("sp", "fresh")).alias("x"))
            self.dist = self.scratch.saved(both.select("qid", "node", "x.sp", "x.fresh"), "distances")

    def least_left(self) -> float:
        """The least distance that a node not yet returned can have."""
        return self.bound + 1 if self.weight is None else self.bound

    def beyond(self, front: DataFrame, seen: DataFrame, nodes: DataFrame | None = None) -> DataFrame:
        """(qid) of queries with a neighbour of ``front`` (qid, node), among ``nodes`` if given, that is not in ``seen`` (qid, node)."""
        found = self._bits(front).join(self.arcs, F.col("node") == F.col("src")).select("part", F.col("dst").alias("node"), "bits", F.lit(0).cast("bigint").alias("old"))
        if nodes is not None:
            found = found.join(nodes.select("node"), "node", "left_semi")
        left = self._fresh(found, self._bits(seen)).groupBy("part").agg(F.bit_or("bits").alias("bits"))
        return left.join(self.slots(), "part").where("bits & bit <> 0").select("qid")

    def close(self, levels: bool = True) -> None:
        """Delete the tables of the arcs and of all batches; without ``levels`` keep those of the levels."""
        self.scratch.clear()
        if levels:
            self.held.clear()


def distances(graph: Graph, sources: DataFrame, weight: str | None = None, delta: float | None = None, most: float | None = None, max_rounds: int | None = None, by_node: bool = False) -> DataFrame:
    """(qid, node, sp) of every node reachable, the source at 0; with ``most`` of those no farther than that.

    Goes on until every node is settled; with ``max_rounds``, nodes open after so many rounds of relaxation are an error. Many hop
    distances are no table of their own: the levels' rows, of 64 queries each, stay and are dealt to the queries as they are read.
    With ``by_node`` these lie by node, so a join by node moves none of them.
    """
    run = Expansion(graph, sources, weight, delta)
    start = out = sources.select("qid", F.col("source").alias("node"), F.lit(0).cast(run.kind).alias("sp"))
    while most is None or run.least_left() <= most:
        rows = run.step(max_rounds=max_rounds)
        if rows is None:
            break
        out = out.unionByName(rows)
    if run.rows_held >= MANY_ROWS:
        run.levels.insert(0, run._bits(start).withColumn("sp", F.lit(0).cast("bigint")))
        run.close(levels=False)
        return run.all_levels(by_node).where("true" if most is None else F.col("sp") <= most)
    if most is not None:
        out = out.where(F.col("sp") <= most)
    out = saved(graph.spark, out, "distances")
    run.close()
    return out


def hop_distances(graph: Graph, sources: DataFrame, max_depth: int | None = None, by_node: bool = False) -> DataFrame:
    """(qid, node, sp) by the fewest edges."""
    return distances(graph, sources, most=max_depth, by_node=by_node)


def weighted_distances(graph: Graph, sources: DataFrame, weight: str = "weight", delta: float | None = None, max_rounds: int | None = None) -> DataFrame:
    """(qid, node, sp) by the least path weight. Integral weights stay integral."""
    return distances(graph, sources, weight, delta, max_rounds=max_rounds)


def one_to_one(graph: Graph, pairs: DataFrame, weight: str | None = None) -> DataFrame:
    """(s, t, sp) of given pairs, each by an expansion of its own that ends once its target is settled; unreachable pairs are left out."""
    wanted = saved(graph.spark, pairs.select("s", "t").distinct().select(F.xxhash64("s", "t").alias("qid"), "s", "t"), "pairs")
    run = Expansion(graph, wanted.select("qid", F.col("s").alias("source")), weight)
    out, active = wanted.where("s = t").select("s", "t", F.lit(0).cast(run.kind).alias("sp")), wanted.where("s <> t")
    while not active.isEmpty():
        rows = run.step(active)
        if rows is None:
            break
        met = saved(graph.spark, active.join(rows.withColumnRenamed("node", "t"), ["qid", "t"]).select("qid", "s", "t", "sp"), "met")
        out = out.unionByName(met.select("s", "t", "sp"))
        active = saved(graph.spark, active.join(met.select("qid"), "qid", "left_anti"), "open")
    run.close()
    return out


def restart_walk(graph: Graph, sources: DataFrame, restart: float = 0.15, iters: int = 10, tol: float = 0.0) -> DataFrame:
    """(qid, node, p) of a random walk that goes back to the source with probability ``restart``; arcs weigh ``cap``."""
    spark, scratch = graph.spark, Scratch(graph.spark)
    total = graph.degrees().select(F.col("node").alias("src"), F.col("cap").alias("total"))
    arcs = scratch.bucketed(graph.arcs().join(total, "src").select("src", "dst", (F.col("cap") / F.col("total")).alias("w")), "src", "arcs")
    start = scratch.saved(sources.select("qid", F.col("source").alias("node"), F.lit(1.0).alias("p")), "walk")
    now = start
    for _ in range(iters):
        moved = now.join(arcs, F.col("node") == F.col("src")).select("qid", F.col("dst").alias("node"), (F.col("p") * F.col("w") * (1 - restart)).alias("p"))
        was, now = now, scratch.saved(moved.unionByName(start.withColumn("p", F.lit(restart))).groupBy("qid", "node").agg(F.sum("p").alias("p")), "walk")
        if tol:
            change = now.join(was.withColumnRenamed("p", "q"), ["qid", "node"], "full").agg(F.max(F.abs(F.coalesce("p", F.lit(0.0)) - F.coalesce("q", F.lit(0.0))))).first()[0]
            if change < tol:
                break
    out = saved(spark, now, "walk")
    scratch.clear()
    return out


#: Nodes whose distances to the landmarks may be broadcast.
MAX_LOCAL_MARKED = 1_000_000


def _marked(graph: Graph, landmarks: int) -> tuple[DataFrame, list[str], bool]:
    """(node and a column for each landmark with the hops to it, null in another component; those columns; whether the table may be broadcast)."""
    from ..graph import sample_sources

    d = hop_distances(graph, sample_sources(graph.nodes(), landmarks))
    columns = [f"m{i}" for i in range(landmarks)]
    table = saved(graph.spark, d.groupBy("node").agg(*[F.min(F.when(F.col("qid") == i, F.col("sp"))).alias(c) for i, c in enumerate(columns)]), "marked")
    return table, columns, table.count() <= MAX_LOCAL_MARKED


def _with_bounds(rows: DataFrame, columns: list[str]) -> DataFrame:
    """``rows`` with m0, m1 ... of the node and s0, s1 ... of the source, and ``lower`` and ``upper`` from them, in generated code; null without a common landmark."""
    gaps = [F.abs(F.col(c) - F.col("s" + c[1:])) for c in columns]
    sums = [F.col(c) + F.col("s" + c[1:]) for c in columns]
    one = lambda f, x: f(*x) if len(x) > 1 else x[0]
    return rows.withColumns({"lower": one(F.greatest, gaps), "upper": one(F.least, sums)})


def _marked_sources(table: DataFrame, columns: list[str], sources: DataFrame) -> DataFrame:
    return sources.join(table.withColumnRenamed("node", "source"), "source").select("qid", *[F.col(c).alias("s" + c[1:]) for c in columns])


def landmark_bounds(graph: Graph, sources: DataFrame, landmarks: int = 8) -> DataFrame:
    """(qid, node, lower, upper) bounds of hop distances from distances to landmarks; approximate, off unless asked for.

    Nodes of one component reach the same landmarks, so a pair that has one meets by the first of them, and once.
    """
    table, columns, local = _marked(graph, landmarks)
    first = lambda p: F.coalesce(*[F.when(F.col(f"{p}{c[1:]}").isNotNull(), F.lit(i)) for i, c in enumerate(columns)]).alias("_first")
    n = 4 * graph.spark.sparkContext.defaultParallelism
    mine = _marked_sources(table, columns, sources).select("*", first("s"))
    rows = table.repartition(n).select("*", first("m")).join(F.broadcast(mine) if local else mine, "_first")
    return _with_bounds(rows, columns).select("qid", "node", "lower", "upper")


def landmark_bounds_of(graph: Graph, sources: DataFrame, rows: DataFrame, landmarks: int = 8) -> DataFrame:
    """``rows`` (qid, node, ...) with ``lower`` and ``upper`` of :func:`landmark_bounds`, null without a landmark in the component: rows meet their node and their query, not all pairs."""
    table, columns, local = _marked(graph, landmarks)
    mine = Scratch(graph.spark).small(_marked_sources(table, columns, sources), "marked-sources")
    # a table that is not broadcast is hashed, part by part: rows that lie by node are neither moved nor sorted
    both = rows.join(F.broadcast(table) if local else table.hint("shuffle_hash"), "node", "left").join(mine, "qid", "left")
    return _with_bounds(both, columns).select(*rows.columns, "lower", "upper")
