"""Top-k by a monotone score of a path distance on one graph and a flow distance on another: an exhaustive method and four with early stop.

All take a batch of queries (qid, source) and give (qid, rank, node, sp, mf, score), ordered by score and node. The expanding
methods go level by level, the scanning ones by prefixes that double; both drop a query once it has stopped. The counters are those of
an execution that takes one node at a time, recovered from the prefixes pulled by :func:`stops`.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.scorers import PRODUCT, Scorer
from ..graph import Graph
from ..session import Scratch, saved
from .cut_tree import CutTree, MergeIndex, ancestors, flow_by_nca, flow_by_path, held_ancestors, with_flow
from .expand import Expansion, distances, one_to_one
from .flow import flow_pairs, holder
from .relational import range_join

#: Rows of each order that a scanning method takes at first.
FIRST_PREFIX = 64


@dataclass
class Pair:
    """The two graphs of a query: paths on ``g``, flows on ``h``. ``ceiling`` turns a flow into the distance ceiling - flow.

    ``weight``: the column of path weights in ``g``; hops without it. ``missing``: nodes that ``h`` lacks are left out
    ("exclude") or have no flow to any other ("zero_flow").
    """

    g: Graph
    h: Graph
    ceiling: int | None = None
    missing: str = "exclude"
    weight: str | None = None
    _caps: DataFrame | None = field(default=None, repr=False)

    def caps(self) -> DataFrame:
        if self._caps is None:
            self._caps = saved(self.h.spark, self.h.degrees().select("node", "cap"), "caps")
        return self._caps

    @property
    def how(self) -> str:
        return "left" if self.missing == "zero_flow" else "inner"

    def limit(self) -> int:
        """The given ceiling, or the node count, or with capacities one over the largest node capacity if that is more."""
        n, most = self.caps().agg(F.count("*"), F.max("cap")).first()
        if self.ceiling is None:
            self.ceiling = max(n, 1 + most) if most is not None and most >= n else n
        if most is not None and self.ceiling < most:
            raise ValueError("the flow ceiling is below a node's capacity")
        return self.ceiling

    def paths(self, sources: DataFrame, most: float | None = None) -> DataFrame:
        """(qid, node, sp) of all nodes reachable but the source."""
        return distances(self.g, sources, self.weight, most=most).where("sp > 0")

    def expansion_kind(self) -> str:
        """Type of the path distances."""
        return "bigint" if self.weight is None else self.g.edges.schema[self.weight].dataType.simpleString()

    def expansion(self, sources: DataFrame) -> Expansion:
        return Expansion(self.g, sources, self.weight)


@dataclass
class Answer:
    """``rows``: the result; ``scored``: every (qid, node, sp, mf, score) that was looked at; ``counters``: accesses by query.

    Every method counts sorted_sp, sorted_mf, random_sp and random_mf, as if it took one node at a time. ``notes``: what it chose as it ran.
    """

    rows: DataFrame
    scored: DataFrame
    counters: DataFrame | None
    notes: dict = field(default_factory=dict)


def best(scored: DataFrame, k: int | None) -> DataFrame:
    """The ``k`` best rows of each query, all of them where ``k`` is None."""
    w = Window.partitionBy("qid").orderBy("score", "node")
    ranked = scored.withColumn("rank", F.row_number().over(w)).where(F.lit(True) if k is None else F.col("rank") <= k)
    return ranked.select("qid", "rank", "node", "sp", "mf", "score")


def with_score(rows: DataFrame, ceiling: int, scorer: Scorer) -> DataFrame:
    return rows.withColumn("fd", F.lit(ceiling) - F.col("mf")).withColumn("score", scorer.of("sp", "fd")).select("qid", "node", "sp", "mf", "score")


def stops(scored: DataFrame, bounds: DataFrame, k: int | None) -> DataFrame:
    """(qid, at): the first rank r at which k rows seen by then score below bound r; no row for a query that has none.

    ``scored``: qid, seen (rank at which the row counts), score; ``bounds``: qid, r, bound, which never falls along r. A row
    counts from the later of its own rank and the first bound above its score, so the answer is the k-th smallest of these.
    """
    rows = scored.select("qid", F.col("score").cast("double").alias("v"), F.lit(0).alias("is_bound"), F.col("seen").cast("bigint").alias("r"))
    lines = bounds.select("qid", F.col("bound").cast("double").alias("v"), F.lit(1).alias("is_bound"), F.col("r").cast("bigint").alias("r"))
    # descending in value; at equal value rows come first, so that they see only larger bounds
    above = Window.partitionBy("qid").orderBy(F.desc("v"), "is_bound").rowsBetween(Window.unboundedPreceding, -1)
    met = rows.unionByName(lines).withColumn("first", F.min(F.when(F.col("is_bound") == 1, F.col("r"))).over(above)).where("is_bound = 0 and first is not null")
    at = met.select("qid", F.greatest("r", "first").alias("at")).withColumn("n", F.row_number().over(Window.partitionBy("qid").orderBy("at")))
    last = bounds.groupBy("qid").agg(F.max("r").alias("last"))
    return at.where(F.col("n") == F.lit(k)).join(last, "qid").where("at <= last").select("qid", "at")


def exhaustive(pair: Pair, sources: DataFrame, k: int | None, scorer: Scorer = PRODUCT, index: MergeIndex | None = None) -> Answer:
    """Every node that both graphs hold and the source reaches is scored."""
    scratch = Scratch(pair.g.spark)
    sp = pair.paths(sources)
    if index:
        anc = held_ancestors(index, ancestors(index, sources).drop("anc"), scratch)
        flows = with_flow(index, sp.join(index.leaf_order.select("node", "pos"), "node", pair.how).join(anc, "qid", pair.how))
    else:
        flows = _probe(pair, sources, sp)
    scored = saved(pair.g.spark, with_score(flows, pair.limit(), scorer), "scored")
    scratch.clear()
    n, none = F.count("*"), F.lit(0).cast("bigint")
    counters = scored.groupBy("qid").agg(n.alias("sorted_accesses"), n.alias("flow_probes"), none.alias("sorted_sp"), none.alias("sorted_mf"), n.alias("random_sp"), n.alias("random_mf"))
    return Answer(best(scored, k), scored, counters)


def _probe(pair: Pair, sources: DataFrame, rows: DataFrame, held=None) -> DataFrame:
    """Real flows; nodes that the flow graph lacks go."""
    inside = rows.join(sources, "qid")
    if pair.missing == "exclude":
        inside = inside.join(pair.caps().select("node"), "node", "left_semi").join(pair.caps().select(F.col("node").alias("source")), "source", "left_semi")
    pairs = inside.select(F.least("source", "node").alias("s"), F.greatest("source", "node").alias("t"))
    flows = flow_pairs(pair.h, pairs, held=held)
    keyed = inside.withColumn("s", F.least("source", "node")).withColumn("t", F.greatest("source", "node"))
    return keyed.join(flows, ["s", "t"]).select("qid", "node", "sp", "mf")


def _expand(pair: Pair, sources: DataFrame, k: int | None, scorer: Scorer, flows, skip_bound: bool, radius: float | None = None, most: DataFrame | None = None, count: bool = True) -> Answer:
    """The common loop of the expanding methods; ``flows`` gives mf for (qid, node, sp) rows of one batch of the expansion.

    ``most`` (qid, cap_s): a bound on all flows of a query's source, instead of its capacity. Without ``count`` there are no counters.
    """
    spark, ceiling, scratch = pair.g.spark, pair.limit(), Scratch(pair.g.spark)
    caps = pair.caps()
    mine = sources.join(caps, F.col("source") == F.col("node"), pair.how).select("qid", "source", F.coalesce("cap", F.lit(0)).alias("cap_s"))
    if most is not None:
        mine = mine.drop("cap_s").join(most, "qid")
    mine = scratch.small(mine, "queries")
    run = pair.expansion(mine.select("qid", "source"))
    scored, top, kth, visited, returned, ended = None, None, None, None, None, None
    skipped = spark.createDataFrame([], "qid bigint, skipped bigint")
    active = mine.select("qid")
    while True:
        batch = run.step(active)
        if batch is None:
            break
        rows = batch.join(caps, "node", pair.how).fillna(0, ["cap"])
        returned = batch if returned is None else returned.unionByName(batch)
        visited = rows.select("qid", "node", "sp") if visited is None else visited.unionByName(rows.select("qid", "node", "sp"))
        if skip_bound and kth is not None:
            floor = scorer.of(F.col("sp"), F.lit(ceiling) - F.least("cap", "cap_s"))
            tried = rows.join(mine, "qid").join(kth, "qid", "left").withColumn("skip", F.coalesce(floor > F.col("kth"), F.lit(False)))
            tried = scratch.saved(tried.select("qid", "node", "sp", "skip"), "tried")
            skipped = skipped.unionByName(tried.where("skip").groupBy("qid").agg(F.count("*").alias("skipped")))
            rows = tried.where("not skip")
        got = saved(spark, with_score(flows(rows.select("qid", "node", "sp")), ceiling, scorer), "scored")
        scored = got if scored is None else scored.unionByName(got)
        bound = scorer.of(F.lit(run.least_left()).cast(run.kind), F.lit(ceiling) - F.col("cap_s"))
        if radius is not None:
            going = mine.where(bound <= radius)
        else:
            # what ranks among the k so far is all that a later batch can change
            top = scratch.small(best(got if top is None else top.drop("rank").unionByName(got), k), "top")
            kth = top.groupBy("qid").agg(F.count("*").alias("n"), F.max("score").alias("kth")).where(F.col("n") == F.lit(k)).select("qid", "kth")
            going = mine.join(kth, "qid", "left").where(F.col("kth").isNull() | (bound <= F.col("kth")))
        was, active = active, scratch.small(going.join(active, "qid", "left_semi").select("qid"), "active")
        stopped = mine.join(was, "qid", "left_semi").join(active, "qid", "left_anti").select("qid", bound.alias("bound"))
        front = (batch if pair.weight is None else returned).join(stopped, "qid").select("qid", "node", "bound")
        ended = front if ended is None else ended.unionByName(front)
        if active.isEmpty():
            break
    if scored is None:
        run.close()
        scratch.clear()
        empty = spark.createDataFrame([], "qid bigint, node bigint, sp bigint, mf bigint, score bigint")
        names = ("sorted_accesses", "probes", "flow_probes", "skipped_by_degree", "sorted_sp", "sorted_mf", "random_sp", "random_mf")
        return Answer(best(empty, k), empty, spark.createDataFrame([], "qid bigint, " + ", ".join(f"{n} bigint" for n in names)))
    if not count:
        rows = scored.where(F.col("score") <= radius) if radius is not None else saved(spark, top, "answer")
        run.close()
        scratch.clear()
        return Answer(rows, scored, None)
    if radius is not None:
        pulls = visited.groupBy("qid").agg(F.count("*").alias("sorted_accesses")).withColumn("probes", F.col("sorted_accesses"))
    else:
        order = Window.partitionBy("qid").orderBy("sp", "node")
        ranked = scratch.saved(visited.withColumn("r", F.row_number().over(order)), "ranked")
        lines = ranked.join(mine, "qid").select("qid", "r", scorer.of(F.col("sp"), F.lit(ceiling) - F.col("cap_s")).alias("bound"))
        # the first node of the next batch, where there is one, is pulled too: it triggers the stop
        known = ranked.select("qid", "node").unionByName(mine.select("qid", F.col("source").alias("node")))
        beyond = run.beyond(ended.select("qid", "node"), known, caps if pair.missing == "exclude" else None)
        beyond = beyond.join(ended.select("qid", "bound").distinct(), "qid")
        last = ranked.groupBy("qid").agg(F.max("r").alias("n"))
        lines = (lines.unionByName(beyond.join(last, "qid").select("qid", (F.col("n") + 1).alias("r"), "bound")))
        seen = scored.join(ranked.select("qid", "node", "r"), ["qid", "node"]).select("qid", (F.col("r") + 1).alias("seen"), "score")
        # the node that triggers the stop is pulled but not probed
        pulls = last.join(stops(seen, lines, k), "qid", "left").select("qid", F.coalesce("at", "n").cast("bigint").alias("sorted_accesses"), F.coalesce(F.col("at") - 1, "n").cast("bigint").alias("probes"))
    counts = pulls.join(scored.groupBy("qid").agg(F.count("*").alias("flow_probes")), "qid").join(skipped.groupBy("qid").agg(F.sum("skipped").alias("skipped")), "qid", "left")
    none = F.lit(0).cast("bigint")
    counts = counts.select("qid", "sorted_accesses", "probes", "flow_probes", F.coalesce("skipped", none).alias("skipped_by_degree"), F.col("sorted_accesses").alias("sorted_sp"), none.alias("sorted_mf"), none.alias("random_sp"), F.col("probes").alias("random_mf"))
    counts = saved(spark, counts, "counters")
    rows = scored.where(F.col("score") <= radius) if radius is not None else saved(spark, top, "answer")
    run.close()
    scratch.clear()
    return Answer(rows, scored, counts)


def expand_probe(pair: Pair, sources: DataFrame, k: int | None, scorer: Scorer = PRODUCT, skip_bound: bool = False, count: bool = True) -> Answer:
    """Nearest nodes first, a real flow for each; no preparation but degrees. Stops once no farther node can score below the k-th.

    The flow graph is broadcast where it is small enough, and searched by supersteps of joins otherwise. ``skip_bound`` leaves
    out flows that the two degrees already rule out; the sequential counters then no longer apply.
    """
    held = holder(pair.h)
    return _expand(pair, sources, k, scorer, lambda rows: _probe(pair, sources, rows, held), skip_bound, count=count)


def expand_lookup(pair: Pair, index: MergeIndex, sources: DataFrame, k: int | None, scorer: Scorer = PRODUCT, bound: str = "degree", lookup: str = "interval", tree: CutTree | None = None, matrix: DataFrame | None = None, count: bool = True) -> Answer:
    """As :func:`expand_probe`, with flows read off an index: no flow is computed.

    ``lookup``: "interval" (a column over the source's intervals, no Python), "nca" (pairs against the merge tree), "path" (a walk on
    ``tree``) or "matrix" (a join with all pairs' flows s < t). ``bound="tree"`` stops by the source's largest flow to any
    node, at most its capacity: the pulls can only become fewer.
    """
    scratch = Scratch(pair.g.spark)
    anc = held_ancestors(index, ancestors(index, sources), scratch)
    look = anc.drop("anc")
    leaf = index.leaf_order.select("node", "pos")

    def by_interval(rows: DataFrame) -> DataFrame:
        return with_flow(index, rows.join(leaf, "node", pair.how).join(look, "qid", pair.how)).select("qid", "node", "sp", "mf")

    def by_pairs(rows: DataFrame) -> DataFrame:
        keyed = rows.join(sources, "qid").select("qid", "node", "sp", F.least("source", "node").alias("s"), F.greatest("source", "node").alias("t"))
        asked = keyed.select("s", "t").distinct()
        flows = matrix if lookup == "matrix" else flow_by_path(tree, asked) if lookup == "path" else flow_by_nca(index, asked)
        known = keyed.join(flows, ["s", "t"], pair.how)
        return known.select("qid", "node", "sp", F.coalesce("mf", F.lit(0)).cast("bigint").alias("mf"))

    most = None
    if bound == "tree":
        most = sources.select("qid").join(anc, "qid", "left").select("qid", F.coalesce(F.array_max(F.transform("anc", lambda a: a["flow"])), F.lit(0)).alias("cap_s"))
    got = _expand(pair, sources, k, scorer, by_interval if lookup == "interval" else by_pairs, False, most=most, count=count)
    scratch.clear()
    return got


def within(pair: Pair, index: MergeIndex, sources: DataFrame, radius: float, scorer: Scorer = PRODUCT) -> DataFrame:
    """(qid, node, sp, mf, score) of all nodes with a score of at most ``radius``: the same expansion with a fixed threshold."""
    scratch = Scratch(pair.g.spark)
    anc, leaf = held_ancestors(index, ancestors(index, sources).drop("anc"), scratch), index.leaf_order.select("node", "pos")
    flows = lambda rows: with_flow(index, rows.join(leaf, "node", pair.how).join(anc, "qid", pair.how)).select("qid", "node", "sp", "mf")
    rows = _expand(pair, sources, 1, scorer, flows, False, radius, count=False).rows
    scratch.clear()
    return rows


def _rings(anc: DataFrame) -> DataFrame:
    """(qid, flow, lo, hi, before, next_flow): each source's intervals from the inside out, the positions inside, and the flow of the interval around it."""
    rows = anc.select("qid", F.explode("anc").alias("a")).select("qid", "a.flow", "a.lo", "a.hi").withColumn("size", F.col("hi") - F.col("lo"))
    w = Window.partitionBy("qid").orderBy("size")
    return rows.select("qid", "flow", "lo", "hi", F.coalesce(F.lag("size").over(w), F.lit(0)).alias("before"), F.coalesce(F.lead("flow").over(w), F.lit(0)).alias("next_flow"))


def _flow_cut(rings: DataFrame, active: DataFrame, size: int) -> DataFrame:
    """(qid, lo, hi, next_flow): of each query the innermost interval with at least ``size`` positions, or all positions and a flow of -1 beyond."""
    wide = rings.where(F.col("hi") - F.col("lo") >= size).groupBy("qid").agg(F.min_by(F.struct("lo", "hi", "next_flow"), F.col("hi") - F.col("lo")).alias("x"))
    return active.select("qid").join(wide, "qid", "left").select("qid", F.coalesce("x.lo", F.lit(-1)).cast("bigint").alias("lo"), F.coalesce("x.hi", F.lit(1 << 62)).cast("bigint").alias("hi"), F.coalesce("x.next_flow", F.lit(-1)).cast("bigint").alias("next_flow"))


def _placed(pair: Pair, index: MergeIndex, sources: DataFrame, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """(paths of all nodes reachable, with their positions in the index, (qid, anc) of all queries that have a node)."""
    known = sources if pair.missing == "zero_flow" else sources.join(index.leaf_order.select(F.col("node").alias("source")), "source", "left_semi")
    paths = scratch.saved(pair.paths(known).join(index.leaf_order.select("node", "pos"), "node", pair.how).select("qid", "node", "sp", "pos"), "paths")
    anc = held_ancestors(index, known.select("qid").join(ancestors(index, known), "qid", "left"), scratch)
    return paths, anc


def _gathered(spark, parts: list[DataFrame], schema: str) -> DataFrame:
    out = spark.createDataFrame([], schema) if not parts else parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


_INSIDE = "(pos between lo and hi or (pos is null and next_flow < 0))"


def tree_scan(pair: Pair, index: MergeIndex, sources: DataFrame, k: int | None, scorer: Scorer = PRODUCT, sp_floor: str = "nearest_unseen", sp_mode: str = "materialise") -> Answer:
    """Strongest flows first: prefixes of the tree's order around the source, which are intervals of positions; paths from the one-to-all table.

    Stops once the least path distance left (``nearest_unseen``; or of all nodes: ``nearest``) with the last flow cannot score
    below the k-th. ``sp_mode="on_demand"`` has no such table: each node pulled gets an expansion of its own, and the floor is the least weight.
    """
    spark, ceiling, scratch = pair.g.spark, pair.limit(), Scratch(pair.g.spark)
    lazy = sp_mode == "on_demand"
    if lazy:
        positions = index.leaf_order.count()
        known = sources.join(index.leaf_order.select(F.col("node").alias("source")), "source", "left_semi")
        paths, anc = None, held_ancestors(index, known.select("qid").join(ancestors(index, known), "qid", "left"), scratch)
        least = F.lit(1).cast("bigint") if pair.weight is None else F.lit(pair.g.edges.agg(F.min(pair.weight)).first()[0])
    else:
        paths, anc = _placed(pair, index, sources, scratch)
    rings = scratch.small(_rings(anc), "rings")
    active = anc.select("qid") if lazy else scratch.small(paths.select("qid").distinct(), "active")
    size, answers, counted, looked = FIRST_PREFIX, [], [], []
    while not active.isEmpty():
        cut = scratch.small(_flow_cut(rings, active, size), "cuts")
        if lazy:
            # only the positions inside are looked at; none of the others is known
            near = cut.withColumn("lo", F.greatest("lo", F.lit(0))).withColumn("hi", F.least("hi", F.lit(positions - 1)))
            rows = range_join(index.leaf_order.select("node", "pos"), near, "pos", "lo", "hi", 1024).join(sources, "qid").where("node <> source")
            found = one_to_one(pair.g, rows.select(F.col("source").alias("s"), F.col("node").alias("t")), pair.weight)
            inside = rows.select("qid", "source", "node", "pos").join(found.select(F.col("s").alias("source"), F.col("t").alias("node"), "sp"), ["source", "node"]).drop("source")
            left = cut.where("next_flow >= 0").select("qid", least.alias("floor"))
        else:
            marked = paths.join(cut, "qid")
            inside = marked.where(_INSIDE).select("qid", "node", "sp", "pos")
            left = marked.where(f"not {_INSIDE}").groupBy("qid").agg(F.min("sp").alias("floor"))
        rows = with_score(with_flow(index, inside.join(anc.drop("anc"), "qid")), ceiling, scorer).withColumn("fd", F.lit(ceiling) - F.col("mf"))
        w = Window.partitionBy("qid").orderBy("fd", "node")
        rows = scratch.saved(rows.withColumn("rb", F.row_number().over(w)), "prefix")
        left = scratch.small(left.join(cut.select("qid", "next_flow"), "qid"), "left")
        after = F.min("sp").over(Window.partitionBy("qid").orderBy(F.desc("rb")).rowsBetween(Window.unboundedPreceding, 0))
        lines = rows.join(left.select("qid", "floor"), "qid", "left")
        if lazy:
            floor = least
        elif sp_floor == "nearest_unseen":
            floor = F.least(after, F.coalesce("floor", after))
        else:
            every = Window.partitionBy("qid")
            floor = F.min(F.least("sp", F.coalesce("floor", "sp"))).over(every)
        lines = lines.withColumn("f", floor).select("qid", F.col("rb").alias("r"), scorer.of("f", "fd").alias("bound"), F.col("f"))
        pulled = rows.groupBy("qid").agg(F.max("rb").alias("n"), F.min("sp").alias("near"))
        beyond = left.join(pulled, "qid", "left").fillna(0, ["n"])
        past = F.col("floor") if sp_floor == "nearest_unseen" or lazy else F.least("floor", F.coalesce("near", "floor"))
        beyond = beyond.select("qid", (F.col("n") + 1).alias("r"), scorer.of(past, F.lit(ceiling) - F.greatest("next_flow", F.lit(0))).alias("bound"))
        at = stops(rows.withColumn("seen", F.col("rb") + 1), lines.select("qid", "r", "bound").unionByName(beyond), k)
        state = active.join(pulled.select("qid", "n"), "qid", "left").join(at, "qid", "left").join(left.select("qid", F.lit(True).alias("more")), "qid", "left")
        state = scratch.small(state, "state")
        done = state.where("at is not null or more is null")
        answers.append(saved(spark, best(rows.join(done.select("qid"), "qid", "left_semi"), k), "answer"))
        looked.append(saved(spark, rows.join(done.select("qid"), "qid", "left_semi").select("qid", "node", "sp", "mf", "score"), "scored"))
        pulls, probes = F.coalesce("at", "n", F.lit(0)).cast("bigint"), F.coalesce(F.col("at") - 1, "n", F.lit(0)).cast("bigint")
        none = F.lit(0).cast("bigint")
        counted.append(saved(spark, done.select("qid", pulls.alias("sorted_accesses"), none.alias("sorted_sp"), pulls.alias("sorted_mf"), probes.alias("random_sp"), none.alias("random_mf")), "counters"))
        active, size = state.where("at is null and more").select("qid"), 4 * size
    scratch.clear()
    kind = pair.expansion_kind()
    return Answer(
        _gathered(spark, answers, f"qid bigint, rank int, node bigint, sp {kind}, mf bigint, score {kind}"),
        _gathered(spark, looked, f"qid bigint, node bigint, sp {kind}, mf bigint, score {kind}"),
        _gathered(spark, counted, "qid bigint, sorted_accesses bigint, sorted_sp bigint, sorted_mf bigint, random_sp bigint, random_mf bigint"),
    )


def two_sided(pair: Pair, index: MergeIndex, sources: DataFrame, k: int | None, scorer: Scorer = PRODUCT, schedule: tuple[int, int] | str = (1, 1)) -> Answer:
    """Both orders in step; the threshold is the score of the last distance of each.

    ``schedule``: rows taken a round from the path order and the flow order; (1, 0) behaves as the expanding method, (0, 1) as the tree scan.
    "adaptive" times a first prefix of each order and measures how far its distances climb, and gives the side with more climb a
    second up to four rows to one. The answer never depends on it.
    """
    spark, ceiling, scratch = pair.g.spark, pair.limit(), Scratch(pair.g.spark)
    paths, anc = _placed(pair, index, sources, scratch)
    rings = scratch.small(_rings(anc), "rings")
    steps = paths.groupBy("qid", "sp").agg(F.count("*").alias("n"))
    order = Window.partitionBy("qid").orderBy("sp").rowsBetween(Window.unboundedPreceding, 0)
    steps = scratch.small(steps.withColumn("upto", F.sum("n").over(order)), "path-steps")
    ends = scratch.small(steps.groupBy("qid").agg(F.min("sp").alias("sp0"), F.sum("n").alias("total")).join(anc, "qid").select("qid", "sp0", "total", (F.lit(ceiling) - F.coalesce(F.array_max(F.transform("anc", lambda a: a["flow"])), F.lit(0))).alias("fd0")), "ends")
    notes: dict = {}
    if schedule == "adaptive":
        schedule, notes = _measured_schedule(index, paths, anc, rings, steps, ends, ceiling)
    x, y = schedule
    active = ends.select("qid")
    rounds, answers, counted, looked = FIRST_PREFIX, [], [], []
    while not active.isEmpty():
        flow_cut = _flow_cut(rings, active, y * rounds) if y else active.select("qid", F.lit(0).cast("bigint").alias("lo"), F.lit(-1).cast("bigint").alias("hi"), F.lit(0).cast("bigint").alias("next_flow"))
        far = steps.where(F.col("upto") - F.col("n") < x * rounds).groupBy("qid").agg(F.max("sp").alias("far")) if x else active.select("qid", F.lit(-1).alias("far"))
        cut = scratch.small(flow_cut.join(far, "qid"), "cuts")
        marked = paths.join(cut, "qid").withColumn("in_a", F.col("sp") <= F.col("far")).withColumn("in_b", F.coalesce(F.expr(_INSIDE), F.lit(False)))
        inside = with_flow(index, marked.where("in_a or in_b").join(anc.drop("anc"), "qid")).withColumn("fd", F.lit(ceiling) - F.col("mf")).withColumn("score", scorer.of("sp", "fd"))
        rank = lambda flag, c: F.when(F.col(flag), F.row_number().over(Window.partitionBy("qid", flag).orderBy(c, "node")))
        rows = scratch.saved(inside.select("qid", "node", "sp", "mf", "fd", "score", "in_a", "in_b").withColumn("ra", rank("in_a", "sp")).withColumn("rb", rank("in_b", "fd")), "prefix")
        turn = lambda c, used: F.when(F.col(c).isNotNull(), F.ceil(F.col(c) / F.lit(used)).cast("bigint")) if used else F.lit(None).cast("bigint")
        rows = rows.withColumn("on_a", turn("ra", x)).withColumn("on_b", turn("rb", y))
        held = rows.groupBy("qid").agg(F.max("ra").alias("na"), F.max("rb").alias("nb")).join(ends, "qid").fillna(0, ["na", "nb"])
        whole_a, whole_b = F.col("na") == F.col("total"), F.col("nb") == F.col("total")
        # rounds in which both orders are known, and whether an order ends in them
        turns = lambda n, used, whole: F.when(whole, F.ceil(F.col(n) / F.lit(max(used, 1)))).otherwise(F.floor(F.col(n) / F.lit(max(used, 1)))).cast("bigint") if used else F.lit(1 << 60)
        held = held.withColumn("ta", turns("na", x, whole_a)).withColumn("tb", turns("nb", y, whole_b)).withColumn("known", F.least("ta", "tb"))
        held = scratch.small(held.withColumn("ends", (whole_a & (F.col("ta") == F.col("known"))) | (whole_b & (F.col("tb") == F.col("known")))), "held")
        a = rows.where("on_a is not null").groupBy("qid", F.col("on_a").alias("r")).agg(F.max("sp").alias("sp"))
        b = rows.where("on_b is not null").groupBy("qid", F.col("on_b").alias("r")).agg(F.max("fd").alias("fd"))
        lines = a.join(b, ["qid", "r"]) if x and y else a.join(ends.select("qid", F.col("fd0").alias("fd")), "qid") if x else b.join(ends.select("qid", F.col("sp0").alias("sp")), "qid")
        lines = lines.join(held.select("qid", "known"), "qid").where("r <= known").select("qid", "r", scorer.of("sp", "fd").alias("bound"))
        at = stops(rows.withColumn("seen", F.least("on_a", "on_b")), lines, k)
        state = scratch.small(held.join(at, "qid", "left").select("qid", "known", "ends", "at", "total"), "state")
        done = state.where("at is not null or ends").withColumn("rounds", F.coalesce("at", "known"))
        # a list that ends has shown every node
        shown = rows.join(done, "qid").where("at is null or least(on_a, on_b) <= at")
        answers.append(saved(spark, best(shown.select("qid", "node", "sp", "mf", "score"), k), "answer"))
        looked.append(saved(spark, shown.select("qid", "node", "sp", "mf", "score"), "scored"))
        at_a, at_b = F.coalesce(F.col("on_a"), F.lit(1 << 60)), F.coalesce(F.col("on_b"), F.lit(1 << 60))
        asked = shown.groupBy("qid").agg(F.count_if((at_a <= F.col("rounds")) & (at_a < at_b)).alias("random_mf"), F.count_if((at_b <= F.col("rounds")) & (at_b < at_a)).alias("random_sp"))
        counted.append(saved(spark, done.join(asked, "qid").select("qid", F.col("rounds"), F.least(F.col("rounds") * x, "total").cast("bigint").alias("sorted_sp"), F.least(F.col("rounds") * y, "total").cast("bigint").alias("sorted_mf"), "random_sp", "random_mf"), "counters"))
        active, rounds = state.where("at is null and not ends").select("qid"), 4 * rounds
    scratch.clear()
    kind = pair.expansion_kind()
    return Answer(
        _gathered(spark, answers, f"qid bigint, rank int, node bigint, sp {kind}, mf bigint, score {kind}"),
        _gathered(spark, looked, f"qid bigint, node bigint, sp {kind}, mf bigint, score {kind}"),
        _gathered(spark, counted, "qid bigint, rounds bigint, sorted_sp bigint, sorted_mf bigint, random_sp bigint, random_mf bigint"),
        notes,
    )


def _measured_schedule(index: MergeIndex, paths: DataFrame, anc: DataFrame, rings: DataFrame, steps: DataFrame, ends: DataFrame, ceiling: int) -> tuple[tuple[int, int], dict]:
    """A schedule from the seconds that a first prefix of each order takes and the share by which its distances climb in it."""
    far = steps.where(F.col("upto") - F.col("n") < FIRST_PREFIX).groupBy("qid").agg(F.max("sp").alias("far"))
    t = time.monotonic()
    a = paths.join(far, "qid").where("sp <= far").join(ends, "qid").agg(F.count("*"), F.avg(F.col("far") / F.col("sp0"))).first()
    seconds_a = time.monotonic() - t
    t = time.monotonic()
    inside = with_flow(index, paths.join(_flow_cut(rings, ends, FIRST_PREFIX), "qid").where(_INSIDE).join(anc.drop("anc"), "qid")).withColumn("fd", F.lit(ceiling) - F.col("mf"))
    b = inside.groupBy("qid").agg(F.max("fd").alias("high"), F.count("*").alias("n")).join(ends, "qid").agg(F.sum("n"), F.avg(F.col("high") / F.greatest("fd0", F.lit(1)))).first()
    seconds_b = time.monotonic() - t
    gain = lambda n, climb, seconds: max((climb or 1.0) - 1.0, 1e-6) * max(n or 0, 1) / max(seconds, 1e-6)
    ratio = gain(a[0], a[1], seconds_a) / gain(b[0], b[1], seconds_b)
    schedule = (4, 1) if ratio >= 3 else (2, 1) if ratio >= 1.5 else (1, 4) if ratio <= 1 / 3 else (1, 2) if ratio <= 1 / 1.5 else (1, 1)
    return schedule, {"schedule": schedule, "ratio": ratio, "seconds": (seconds_a, seconds_b)}


def threshold_merge(lists: dict[str, DataFrame], k: int, scorer: Scorer, random_access: bool = True) -> DataFrame:
    """(qid, rank, node, score) over any number of (qid, node, d) lists: the classical threshold stop on all of them in step.

    A node must be in every list. Prefixes of the lists double until every query has stopped, so a list is read in order no
    farther than that. Without random access a node counts once every list has shown it, and one that is hidden in a single
    list may be first in all others, so the stop waits for the least score of that kind.
    """
    names = list(lists)
    spark, m = lists[names[0]].sparkSession, len(names)
    scratch = Scratch(spark)
    held = [scratch.saved(lists[n].select("qid", "node", F.col("d").alias(f"v{i}")), "list") for i, n in enumerate(names)]
    sizes = held[0].groupBy("qid").agg(F.count("*").alias("n0"), F.min("v0").alias("f0"))
    for i in range(1, m):
        sizes = sizes.join(held[i].groupBy("qid").agg(F.count("*").alias(f"n{i}"), F.min(f"v{i}").alias(f"f{i}")), "qid")
    sizes = scratch.small(sizes, "sizes")
    active, size, answers = sizes.select("qid"), FIRST_PREFIX, []
    while not active.isEmpty():
        prefix = []
        for i in range(m):
            w = Window.partitionBy("qid").orderBy(f"v{i}", "node")
            prefix.append(scratch.saved(held[i].join(active, "qid", "left_semi").withColumn(f"r{i}", F.row_number().over(w)).where(F.col(f"r{i}") <= size), "prefix"))
        shown = prefix[0].select("qid", "node")
        for p in prefix[1:]:
            shown = shown.unionByName(p.select("qid", "node"))
        rows = shown.distinct()
        for i in range(m):
            rows = rows.join(held[i], ["qid", "node"]).join(prefix[i].select("qid", "node", f"r{i}"), ["qid", "node"], "left" if random_access else "inner")
        ranks = [F.col(f"r{i}") for i in range(m)]
        rows = rows.withColumn("score", scorer.of(*[f"v{i}" for i in range(m)])).withColumn("seen", (F.least if random_access else F.greatest)(*ranks) if m > 1 else ranks[0])
        rows = scratch.saved(rows.select("qid", "node", "score", "seen"), "shown")
        lines = prefix[0].select("qid", F.col("r0").alias("r"), F.col("v0").alias("w0"))
        for i in range(1, m):
            lines = lines.join(prefix[i].select("qid", F.col(f"r{i}").alias("r"), F.col(f"v{i}").alias(f"w{i}")), ["qid", "r"])
        last = [f"w{i}" for i in range(m)]
        if random_access or m == 1:
            bound = scorer.of(*last)
        else:
            lines = lines.join(sizes, "qid")
            bound = F.least(*[scorer.of(*[f"w{j}" if j == i else f"f{j}" for j in range(m)]) for i in range(m)])
        at = stops(rows, lines.select("qid", "r", bound.alias("bound")), k)
        counts = [F.col(f"n{i}") for i in range(m)]
        # one list that has ended has shown every common node; without random access the others must show it too
        enough = ((F.least if random_access else F.greatest)(*counts) if m > 1 else counts[0]) <= size
        state = scratch.small(sizes.join(active, "qid", "left_semi").join(at, "qid", "left").select("qid", "at", enough.alias("enough")), "state")
        done = state.where("at is not null or enough")
        w = Window.partitionBy("qid").orderBy("score", "node")
        kept = rows.join(done, "qid").where("at is null or seen <= at")
        answers.append(saved(spark, kept.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("qid", "rank", "node", "score"), "answer"))
        active, size = state.where("at is null and not enough").select("qid"), 4 * size
    scratch.clear()
    return _gathered(spark, answers, "qid bigint, rank int, node bigint, score double")


def pair_proximity(pair: Pair, pairs: DataFrame, scorer: Scorer = PRODUCT) -> DataFrame:
    """(qid, node, sp, mf, score) of given (qid, source, node) pairs alone; an expansion goes on while a pair of its source is open."""
    spark, scratch = pair.g.spark, Scratch(pair.g.spark)
    pairs = scratch.saved(pairs.select("qid", "source", "node").where("source <> node").distinct(), "pairs")
    sources = scratch.saved(pairs.select("qid", "source").distinct(), "sources")
    run, left, met = pair.expansion(sources), pairs.select("qid", "node"), []
    while not left.isEmpty():
        batch = run.step(scratch.small(left.select("qid").distinct(), "active"))
        if batch is None:
            break
        met.append(scratch.saved(batch.join(left, ["qid", "node"], "left_semi"), "met"))
        left = scratch.saved(left.join(met[-1], ["qid", "node"], "left_anti"), "open")
    sp = _gathered(spark, met, f"qid bigint, node bigint, sp {run.kind}")
    out = saved(spark, with_score(_probe(pair, sources, sp), pair.limit(), scorer), "pairs")
    run.close()
    scratch.clear()
    return out


def stale_lookup(pair: Pair, old: Graph, index: MergeIndex, sources: DataFrame, k: int, scorer: Scorer = PRODUCT) -> Answer:
    """The k best on ``pair`` with the index of an ``old`` flow graph, exactly.

    A flow has risen by no more than all capacity that came, and by no more than its ends' capacities allow, and has
    fallen by no more than all that went. Flows are searched only for nodes that these bounds leave in doubt.
    """
    spark, ceiling, scratch = pair.g.spark, pair.limit(), Scratch(pair.g.spark)
    was, now = old.edges.select("src", "dst", F.col("cap").alias("was")), pair.h.edges.select("src", "dst", F.col("cap").alias("now"))
    step = F.coalesce("now", F.lit(0)) - F.coalesce("was", F.lit(0))
    added, removed = was.join(now, ["src", "dst"], "full").agg(F.coalesce(F.sum(F.greatest(step, F.lit(0))), F.lit(0)), F.coalesce(F.sum(F.greatest(-step, F.lit(0))), F.lit(0))).first()
    anc = held_ancestors(index, ancestors(index, sources).drop("anc"), scratch)
    mine = scratch.small(sources.join(pair.caps().select(F.col("node").alias("source"), F.col("cap").alias("cap_s")), "source", pair.how).fillna(0, ["cap_s"]), "queries")
    rows = pair.paths(mine.select("qid", "source")).join(pair.caps(), "node", pair.how).fillna(0, ["cap"]).join(mine, "qid")
    rows = with_flow(index, rows.join(index.leaf_order.select("node", "pos"), "node", "left").join(anc, "qid", "left")).withColumnRenamed("mf", "stale")
    rows = rows.withColumn("low", F.greatest(F.col("stale") - removed, F.lit(0))).withColumn("high", F.least(F.col("stale") + added, "cap", "cap_s"))
    rows = scratch.saved(rows.select("qid", "node", "sp", "low", "high", scorer.of("sp", F.lit(ceiling) - F.col("low")).alias("worst"), scorer.of("sp", F.lit(ceiling) - F.col("high")).alias("least")), "bounded")
    w = Window.partitionBy("qid").orderBy("worst")
    kth = scratch.small(rows.withColumn("r", F.row_number().over(w)).where(F.col("r") == k).select("qid", F.col("worst").alias("kth")), "kth")
    left = scratch.saved(rows.join(kth, "qid", "left").where("kth is null or least <= kth").select("qid", "node", "sp", "low", "high"), "doubt")
    sure = left.where("low = high").select("qid", "node", "sp", F.col("low").cast("bigint").alias("mf"))
    tested = _probe(pair, sources, left.where("low < high").select("qid", "node", "sp"), holder(pair.h))
    scored = saved(spark, with_score(sure.unionByName(tested), ceiling, scorer), "scored")
    counters = saved(spark, rows.groupBy("qid").agg(F.count("*").alias("nodes")).join(left.groupBy("qid").agg(F.count_if(F.expr("low < high")).alias("flow_probes")), "qid", "left"), "counters")
    scratch.clear()
    return Answer(best(scored, k), scored, counters)


#: The methods by name, and what each needs before a query comes.
METHODS: dict[str, tuple[Callable, bool]] = {"expand_probe": (expand_probe, False), "expand_lookup": (expand_lookup, True), "tree_scan": (tree_scan, True), "two_sided": (two_sided, True)}


def run_method(name: str, pair: Pair, index: MergeIndex | None, sources: DataFrame, k: int | None, scorer: Scorer = PRODUCT, **options) -> Answer:
    """One of the five methods by name."""
    if name == "exhaustive":
        return exhaustive(pair, sources, k, scorer, index)
    method, indexed = METHODS[name]
    return method(pair, index, sources, k, scorer, **options) if indexed else method(pair, sources, k, scorer, **options)


def characteristics(pair: Pair, index: MergeIndex, sources: DataFrame, k: int) -> DataFrame:
    """What each method reads in order and what it probes, from the counters of a run; what it needs beforehand, from its signature.

    A method that probes paths at random does so in a one-to-all table: it materialises. One with a schedule can adapt.
    """
    import inspect

    out = None
    for name, (method, indexed) in METHODS.items():
        counters = run_method(name, pair, index, sources, k).counters
        used = [(F.max(c) > 0).alias(c) for c in ("sorted_sp", "sorted_mf", "random_sp", "random_mf")]
        row = counters.agg(*used).select(F.lit(name).alias("method"), "*", F.lit(indexed).alias("preprocessing"), F.col("random_sp").alias("materialisation"), F.lit("schedule" in inspect.signature(method).parameters).alias("adaptivity"))
        out = row if out is None else out.unionByName(row)
    return out

