"""The flow-equivalent tree of a graph, its merge index, and lookups.

Every pair's maximum flow is the least edge on its tree path. The merge index joins tree edges from the largest flow down;
a node's leaves take a range of positions, so the flow of two leaves is that of the deepest interval that holds both.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Graph, connected_components, peel_leaves
from ..session import Scratch, saved
from .flow import MAX_BROADCAST_EDGES, _ends, _totals, broadcast_net, flow_supersteps, hub_flows, net_of
from .relational import stab_join

#: Nodes whose parents the driver may hold while it builds a tree.
MAX_DRIVER_NODES = 10_000_000


@dataclass
class CutTree:
    """``tree``: node, parent (null at a root), flow, component. ``counts``: flows run, flows redone, regular nodes."""

    tree: DataFrame
    counts: dict


@dataclass
class MergeIndex:
    """``merge_nodes``: mnode, parent, flow, lo, hi, depth; ``leaf_order``: node, pos, mnode."""

    merge_nodes: DataFrame
    leaf_order: DataFrame
    _size: int | None = None
    _height: int | None = None

    def size(self) -> int:
        """Positions in the index."""
        if self._size is None:
            self._size = self.leaf_order.count()
        return self._size

    def height(self) -> int:
        """Merge nodes on the longest way up: no leaf has more intervals."""
        if self._height is None:
            self._height = 1 + (self.merge_nodes.agg(F.max("depth")).first()[0] or 0)
        return self._height


def _solve_batch(spark, held, jobs: list[tuple[int, int]], side: bool) -> dict[int, tuple[int, list[int]]]:
    """Flows of many (node, parent) pairs in parallel; node numbers of the net."""
    if not jobs:
        return {}
    def run(batches):
        net = net_of(held)
        for p in batches:
            got = [net.solve(int(s), int(t), side=side) for s, t in zip(p["s"], p["t"])]
            yield pd.DataFrame({"s": p["s"], "mf": [g[0] for g in got], "cut": [g[1] for g in got]})

    n = min(len(jobs), 4 * spark.sparkContext.defaultParallelism)
    frame = spark.createDataFrame(pd.DataFrame(jobs, columns=["s", "t"])).repartition(n)
    return {int(r.s): (int(r.mf), list(r.cut)) for r in frame.mapInPandas(run, "s bigint, mf bigint, cut array<bigint>").toLocalIterator()}


def _components(src: np.ndarray, dst: np.ndarray) -> dict[int, int]:
    """Each node's component as a dictionary, see :func:`_labels`."""
    return dict(zip(*(x.tolist() for x in _labels(src, dst))))


def _labels(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes in order, the component of each: its smallest node), for edges held on the driver: ends take the lesser label, labels are followed to their own."""
    names, a, b = _ends(src, dst)
    label = np.arange(len(names), dtype=np.int32)
    while True:
        low = np.minimum(label[a], label[b])
        now = label.copy()
        for k in (a, b, label[a], label[b]):
            np.minimum.at(now, k, low)
        while not np.array_equal(now, now[now]):
            now = now[now]
        if np.array_equal(now, label):
            return names, names[label]
        label = now


def build_cut_tree(graph: Graph, batch: int = 256, star: bool = True, peel: bool = True, root: int | None = None) -> CutTree:
    """Flow-equivalent tree by successive cuts on the original graph, in speculative batches; same values as one by one.

    The flows of the next ``batch`` nodes against their parents of now run in parallel and are committed in order; a node
    whose parent has moved is run again. With ``star`` all nodes are first tried against the node of largest capacity: a node
    whose flow there is its own capacity is cut off alone, so it moves nobody and keeps the hub as parent unless a
    node with a smaller flow moves it. With ``peel`` nodes of one edge hang on it. Disconnected graphs give a forest.
    """
    spark = graph.spark
    if graph.nodes().count() > MAX_DRIVER_NODES or graph.edges.count() > MAX_BROADCAST_EDGES:
        raise ValueError(f"a tree is built from the driver for at most {MAX_DRIVER_NODES} nodes and {MAX_BROADCAST_EDGES} edges; star_tree has no such bounds, expand_probe needs no tree")
    core, peeled = peel_leaves(graph) if peel else (graph, None)
    counts = {"tree_flows": 0, "redo_flows": 0, "regular": 0}
    held = broadcast_net(core)
    extra = peeled.select("node", "parent", "flow").toArrow() if peeled is not None else pa.table({c: pa.array([], pa.int64()) for c in ("node", "parent", "flow")})
    hung, hooks, hung_flow = (extra[c].to_numpy().astype(np.int64) for c in ("node", "parent", "flow"))
    every, comp = _labels(np.concatenate([held.value[0], hung]), np.concatenate([held.value[1], hooks]))
    names, total = _totals(held)
    flow, number = np.zeros(len(names), np.int64), np.arange(len(names))
    parent = number.copy()
    if len(names):
        mine = comp[np.searchsorted(every, names)]
        first = np.lexsort((number, -total, mine) if star else (number, mine))
        kinds, at = np.unique(mine[first], return_index=True)
        hubs = first[at]
        spot = int(np.searchsorted(names, root)) if root is not None else len(names)
        if spot < len(names) and names[spot] == root:
            hubs[np.searchsorted(kinds, mine[spot])] = spot
        hub_of = hubs[np.searchsorted(kinds, mine)]
        parent = hub_of.copy()
        todo = np.flatnonzero(parent != number)
        flows, cuts, regular = flow, {}, np.zeros(len(names), bool)
        if star:
            flows, cuts = hub_flows(spark, held, todo, hub_of, total, True)
            flow = flows.copy()
            counts["tree_flows"] += len(todo)
            regular[todo] = flows[todo] == total[todo]
            counts["regular"] = int(regular.sum())

        place = np.full(len(names), -1)
        place[todo[np.argsort(regular[todo], kind="stable")]] = np.arange(len(todo))

        def commit(order: list[int]) -> None:
            for at in range(0, len(order), batch):
                part = order[at : at + batch]
                ready = {i: (parent[i], flows[i], cuts.get(i, [i])) for i in part if star and parent[i] == hub_of[i]}
                need = [i for i in part if i not in ready]
                got = _solve_batch(spark, held, [(i, int(parent[i])) for i in need], True)
                counts["redo_flows" if star else "tree_flows"] += len(got)
                ready |= {i: (parent[i], *got[i]) for i in need}
                for i in part:
                    if ready[i][0] != parent[i]:
                        ready[i] = (parent[i], *net_of(held).solve(i, int(parent[i]), side=True))
                        counts["redo_flows"] += 1
                    _, flow[i], cut = ready[i]
                    if len(cut) > 1:
                        cut = np.array(cut)
                        parent[cut[(place[cut] > place[i]) & (parent[cut] == parent[i])]] = i

        commit(todo[~regular[todo]].tolist())
        # a node cut off alone moves nobody: only those that were moved are left to do
        commit(todo[regular[todo] & (parent[todo] != hub_of[todo])].tolist())
    alone = np.setdiff1d(hooks, np.concatenate([names, hung]))
    node = np.concatenate([names, hung, alone]).astype(np.int64)
    up = np.concatenate([names[parent], hooks, alone]).astype(np.int64)
    table = pa.table({"node": node, "parent": pa.array(up, pa.int64(), mask=up == node), "flow": np.concatenate([flow, hung_flow, np.zeros(len(alone), np.int64)]), "component": comp[np.searchsorted(every, node)]})
    return CutTree(saved(spark, spark.createDataFrame(table, "node bigint, parent bigint, flow bigint, component bigint"), "cut-tree"), counts)


def star_tree(graph: Graph) -> tuple[CutTree, DataFrame]:
    """(tree, nodes that break it): for a graph of any size, the star around each component's hub, by supersteps of joins.

    A node whose flow to the hub is its whole capacity hangs on the hub, whatever the others do. If all are such, the star is the
    tree; if some are not, they are returned with their flows, and the star gives upper bounds for their pairs.
    """
    spark = graph.spark
    hubs = graph.degrees().join(connected_components(graph), "node")
    first = hubs.groupBy("component").agg(F.max_by("node", F.struct("cap", -F.col("node"))).alias("hub"))
    rest = saved(spark, hubs.join(first, "component"), "star-nodes")
    flows = flow_supersteps(graph, rest.where("node <> hub").select(F.col("node").alias("s"), F.col("hub").alias("t")))
    tree = rest.join(flows.select(F.col("s").alias("node"), "mf"), "node", "left").select("node", F.when(F.col("node") != F.col("hub"), F.col("hub")).alias("parent"), F.coalesce("mf", F.lit(0)).alias("flow"), "component", "cap")
    tree = saved(spark, tree, "star-tree")
    odd = tree.where("parent is not null and flow < cap").select("node", "cap", F.col("flow").alias("mf"))
    return CutTree(tree.drop("cap"), {"regular": tree.where("parent is not null and flow = cap").count()}), odd


def star_certificate(graph: Graph) -> DataFrame:
    """(node, cap, mf, regular): each node's flow to the hub, and whether it is the node's whole capacity."""
    spark = graph.spark
    held = broadcast_net(graph)
    names, total = _totals(held)
    comp = _labels(*held.value[:2])[1]
    hub = int(np.argmax(total))
    mine = comp == comp[hub]
    flows, _ = hub_flows(spark, held, np.flatnonzero(mine), np.full(len(total), hub), total)  # none to a hub elsewhere
    rest = np.arange(len(total)) != hub
    table = pa.table({"node": names[rest].astype(np.int64), "cap": total[rest], "mf": flows[rest], "regular": (flows == total)[rest]})
    return spark.createDataFrame(table, "node bigint, cap bigint, mf bigint, regular boolean")


def merge_component(tree: pd.DataFrame) -> tuple[list[tuple], list[tuple]]:
    """(merge nodes (mnode, parent, flow, lo, hi, depth), leaves (node, pos, mnode)) of one component; positions from 0."""
    nodes = sorted(tree["node"].tolist())
    edges = sorted(((int(f), int(n), int(p)) for n, p, f in zip(tree["node"], tree["parent"], tree["flow"]) if not pd.isna(p)), key=lambda e: -e[0])
    lead = {n: n for n in nodes}
    def find(x):
        while lead[x] != x:
            lead[x] = lead[lead[x]]
            x = lead[x]
        return x
    top: dict[int, tuple] = {n: ("leaf", n, n) for n in nodes}  # of each set: (kind, least leaf, leaf or [flow, children])
    for f, a, b in edges:
        x, y = find(a), find(b)
        p, q = top.pop(x), top.pop(y)
        # equal flows join in one node; the shorter list goes into the longer one
        children, others = sorted((part[2][1] if part[0] == "node" and part[2][0] == f else [part] for part in (p, q)), key=len, reverse=True)
        children += others
        lead[x] = y
        top[y] = ("node", min(p[1], q[1]), (f, children))
    merges, leaves, count = [], [], 0
    (whole,) = top.values()
    stack = [(whole, None, 0)]
    pos = 0
    while stack:
        item, parent, depth = stack.pop()
        if item == "close":
            merges[parent][4] = pos - 1
            continue
        if item[0] == "leaf":
            leaves.append((item[2], pos, parent))
            pos += 1
            continue
        f, children = item[2]
        merges.append([count, parent, f, pos, -1, depth])
        stack.append(("close", count, 0))
        for c in sorted(children, key=lambda c: c[1], reverse=True):
            stack.append((c, count, depth + 1))
        count += 1
    return [tuple(m) for m in merges], leaves


def merge_index(cut: CutTree) -> MergeIndex:
    """One component in one task; positions of different components follow each other in the order of their smallest node."""
    spark = cut.tree.sparkSession
    schema = "component bigint, kind string, a bigint, b bigint, c bigint, lo bigint, hi bigint, depth int"

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        merges, leaves = merge_component(pdf)
        comp = int(pdf["component"].iloc[0])
        rows = [(comp, "m", m, -1 if p is None else p, f, lo, hi, d) for m, p, f, lo, hi, d in merges] + [(comp, "l", n, pos, -1 if m is None else m, 0, 0, 0) for n, pos, m in leaves]
        return pd.DataFrame(rows, columns=["component", "kind", "a", "b", "c", "lo", "hi", "depth"])

    got = saved(spark, cut.tree.groupBy("component").applyInPandas(run, schema), "merge")
    from pyspark.sql import Window

    sizes = got.groupBy("component").agg(F.sum(F.when(F.col("kind") == "l", 1).otherwise(0)).alias("leaves"), F.sum(F.when(F.col("kind") == "m", 1).otherwise(0)).alias("merges"))
    w = Window.orderBy("component").rowsBetween(Window.unboundedPreceding, -1)
    base = sizes.select("component", F.coalesce(F.sum("leaves").over(w), F.lit(0)).alias("lp"), F.coalesce(F.sum("merges").over(w), F.lit(0)).alias("mp"))
    shifted = got.join(base, "component")
    link = lambda c: F.when(F.col(c) < 0, F.lit(None)).otherwise(F.col(c) + F.col("mp"))
    merge_nodes = shifted.where("kind = 'm'").select((F.col("a") + F.col("mp")).alias("mnode"), link("b").alias("parent"), F.col("c").alias("flow"), (F.col("lo") + F.col("lp")).alias("lo"), (F.col("hi") + F.col("lp")).alias("hi"), "depth")
    leaf_order = shifted.where("kind = 'l'").select(F.col("a").alias("node"), (F.col("b") + F.col("lp")).alias("pos"), link("c").alias("mnode"))
    return MergeIndex(saved(spark, merge_nodes, "merge-nodes"), saved(spark, leaf_order.repartitionByRange("pos").sortWithinPartitions("pos"), "leaf-order"))


def ancestors(index: MergeIndex, sources: DataFrame) -> DataFrame:
    """(qid, anc, lows, highs, flows): each source's merge nodes from the inside out, as an array of (size, flow, lo, hi) and as one array for each of the last three; by an equi-join of positions and intervals."""
    spots = sources.join(index.leaf_order.select(F.col("node").alias("source"), "pos"), "source")
    hit = stab_join(spots.select("qid", "pos"), "pos", index.merge_nodes.select((F.col("hi") - F.col("lo")).alias("size"), "flow", "lo", "hi"), "lo", "hi", index.size())
    rows = hit.groupBy("qid").agg(F.sort_array(F.collect_list(F.struct("size", "flow", "lo", "hi"))).alias("anc"))
    return rows.select("qid", "anc", F.col("anc.lo").alias("lows"), F.col("anc.hi").alias("highs"), F.col("anc.flow").alias("flows"))


#: Intervals of all queries together that may be broadcast.
MAX_LOCAL_INTERVALS = 5_000_000


def held_ancestors(index: MergeIndex, rows: DataFrame, scratch: Scratch) -> DataFrame:
    """:func:`ancestors` as a table that is broadcast where it is small, by its rows and by the intervals that they can have."""
    kept = scratch.saved(rows, "ancestors")
    n = kept.count()
    return scratch.small(kept, "ancestors") if n * index.height() <= MAX_LOCAL_INTERVALS else kept


def with_flow(index: MergeIndex, rows: DataFrame) -> DataFrame:
    """``rows`` (pos and :func:`ancestors` of their query) with ``mf``, the flow at the deepest of the source's intervals that holds the position; 0 outside all (another component) and without a position.

    Intervals of a source lie in one another, so those that miss the position come first: how many they are is found by halving,
    one column a step, all in generated code and without a look at the other intervals.
    """
    missed = lambda i: (F.col("pos") < F.get("lows", i)) | (F.col("pos") > F.get("highs", i))
    at = F.lit(0)
    for k in reversed(range(index.height().bit_length())):
        # past the end there is no interval, and none is missed
        rows = rows.withColumn("_at", at + F.when(missed(at + F.lit((1 << k) - 1)), F.lit(1 << k)).otherwise(F.lit(0)))
        at = F.col("_at")
    return rows.withColumn("mf", F.when(F.col("pos").isNull(), F.lit(0)).otherwise(F.coalesce(F.get("flows", at), F.lit(0))).cast("bigint")).drop("_at", "lows", "highs", "flows")


def flow_by_interval(index: MergeIndex, sources: DataFrame, rows: DataFrame, how: str = "inner") -> DataFrame:
    """``rows`` (qid, node, ...) with ``mf`` to the query's source; nodes outside the flow graph are left out, or have 0 with ``how="left"``."""
    anc = held_ancestors(index, ancestors(index, sources).drop("anc"), Scratch(rows.sparkSession))
    return with_flow(index, rows.join(index.leaf_order.select("node", "pos"), "node", how).join(anc, "qid", how)).drop("pos")


def flow_by_path(cut: CutTree, pairs: DataFrame) -> DataFrame:
    """(s, t, mf) by walking both ends up the tree: as many joins as the tree is deep. Ends of different components do not start."""
    spark = cut.tree.sparkSession
    up = cut.tree.select("node", "parent", "flow")
    depth = saved(spark, up.where("parent is null").select("node", F.lit(0).alias("depth")))
    front = depth
    while not front.isEmpty():
        front = saved(spark, up.join(front.select(F.col("node").alias("parent"), "depth"), "parent").select("node", (F.col("depth") + 1).alias("depth")))
        depth = depth.unionByName(front)
    step = saved(spark, cut.tree.select("node", "parent", "flow", "component").join(depth, "node"))
    a = step.select(*[F.col(c).alias(f"a_{c}") for c in step.columns])
    b = step.select(*[F.col(c).alias(f"b_{c}") for c in step.columns])
    zero = F.lit(0).cast("bigint")
    done = pairs.where("s = t").select("s", "t", zero.alias("mf"))
    now = pairs.where("s <> t").select("s", "t", F.col("s").alias("x"), F.col("t").alias("y"), F.lit(1 << 62).cast("bigint").alias("mf"))
    first = True
    while True:
        j = now.join(a, F.col("x") == F.col("a_node")).join(b, F.col("y") == F.col("b_node"))
        if first:
            done = done.unionByName(j.where("a_component <> b_component").select("s", "t", zero.alias("mf")))
            j, first = j.where("a_component = b_component"), False
        # the deeper end goes up, both of them where they are equally deep
        left, right = F.col("a_depth") >= F.col("b_depth"), F.col("b_depth") >= F.col("a_depth")
        flow = F.least("mf", F.when(left, F.col("a_flow")), F.when(right, F.col("b_flow")))
        moved = saved(spark, j.select("s", "t", F.when(left, F.col("a_parent")).otherwise(F.col("x")).alias("x"), F.when(right, F.col("b_parent")).otherwise(F.col("y")).alias("y"), flow.alias("mf")))
        done = done.unionByName(moved.where("x = y").select("s", "t", "mf"))
        now = moved.where("x <> y")
        if now.isEmpty():
            return done


def flow_by_nca(index: MergeIndex, pairs: DataFrame, starts: DataFrame | None = None) -> DataFrame:
    """(s, t, mf) by the nearest common ancestor in the merge tree: the first of the ancestors of s, from the inside out, that holds the position of t.

    ``starts`` (s): all different s, where they are known without a look at the pairs.
    """
    leaf = index.leaf_order
    sources = (pairs if starts is None else starts).select(F.col("s").alias("qid"), F.col("s").alias("source")).distinct()
    anc = held_ancestors(index, ancestors(index, sources).drop("anc"), Scratch(pairs.sparkSession)).withColumnRenamed("qid", "s")
    p = pairs.select("s", "t").join(leaf.select(F.col("node").alias("s")), "s").join(leaf.select(F.col("node").alias("t"), "pos"), "t")
    got = with_flow(index, p.join(anc, "s", "left"))
    return got.select("s", "t", F.when(F.col("s") == F.col("t"), F.lit(0)).otherwise(F.col("mf")).cast("bigint").alias("mf"))


def heap_order(tree: list[tuple[int, int | None, int]], source: int) -> list[tuple[int, int]]:
    """(node, flow) by non-increasing flow from ``source``, with a heap over the tree; ties by node. For checks on small trees."""
    import heapq

    near: dict[int, list[tuple[int, int]]] = {}
    for n, p, f in tree:
        if p is not None:
            near.setdefault(n, []).append((p, f))
            near.setdefault(p, []).append((n, f))
    out, seen, heap = [], {source}, [(-f, v) for v, f in near.get(source, [])]
    heapq.heapify(heap)
    while heap:
        f, v = heapq.heappop(heap)
        if v in seen:
            continue
        seen.add(v)
        out.append((v, -f))
        for w, g in near[v]:
            if w not in seen:
                heapq.heappush(heap, (max(f, -g), w))
    return sorted(out, key=lambda x: (-x[1], x[0]))


def communities(index: MergeIndex, min_flow: int) -> DataFrame:
    """(node, community): classes of nodes with pairwise flows of at least ``min_flow``; a class is named by its smallest node."""
    tops = index.merge_nodes.alias("m").join(index.merge_nodes.select(F.col("mnode").alias("up"), F.col("flow").alias("up_flow")).alias("u"), F.col("m.parent") == F.col("u.up"), "left")
    tops = tops.where((F.col("m.flow") >= min_flow) & (F.col("up_flow").isNull() | (F.col("up_flow") < min_flow))).select("m.mnode", "m.lo", "m.hi")
    inside = stab_join(index.leaf_order.select("node", "pos"), "pos", tops, "lo", "hi", index.size()).select("node", "mnode")
    named = inside.groupBy("mnode").agg(F.min("node").alias("community"))
    alone = index.leaf_order.select("node").join(inside.select("node"), "node", "left_anti")
    return inside.join(named, "mnode").select("node", "community").unionByName(alone.select("node", F.col("node").alias("community")))
