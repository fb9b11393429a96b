"""Maximum flow between pairs of nodes: kernels for one graph in memory, and supersteps for a graph that does not fit."""

from __future__ import annotations

from array import array
from collections import deque

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..graph import Graph, connected_components
from ..session import Scratch, saved, ship

#: Edges of a graph that may be broadcast whole (12 bytes each where names and capacities allow it, and some 32 in a Python worker).
MAX_BROADCAST_EDGES = 20_000_000
#: A net with more edges is packed: lists of numbers are faster, but take some 200 bytes an edge.
PACKED_EDGES = 1_000_000
#: With fewer pairs each takes a flow of its own.
MANY_PAIRS = 2_000
#: Nodes whose flows to the hub may be broadcast to the pairs.
MAX_LOCAL_KNOWN = 500_000


def _packed(x: np.ndarray) -> array:
    """Numbers in four bytes each, or in eight where they need them."""
    small = not len(x) or np.abs(x).max() < 1 << 31
    out = array("i" if small else "q")
    out.frombytes(memoryview(np.ascontiguousarray(x, np.int32 if small else np.int64)).cast("B"))
    return out


class _Arcs:
    """The arcs of each node, as slices of one array."""

    def __init__(self, owner: np.ndarray, n: int):
        self.first = _packed(np.concatenate([[0], np.cumsum(np.bincount(owner, minlength=n))]))
        self.arcs = _packed(np.argsort(owner, kind="stable"))

    def __len__(self) -> int:
        return len(self.first) - 1

    def __getitem__(self, u: int) -> array:
        return self.arcs[self.first[u] : self.first[u + 1]]


class _Numbers:
    """The number of each name in a sorted array, without a dictionary."""

    def __init__(self, names: np.ndarray):
        self.names = names

    def __contains__(self, name: int) -> bool:
        i = int(np.searchsorted(self.names, name))
        return i < len(self.names) and self.names[i] == name

    def __getitem__(self, name: int) -> int:
        return int(np.searchsorted(self.names, name))


class FlowNet:
    """An undirected graph with capacities; arcs 2i and 2i + 1 are the two directions of edge i."""

    def __init__(self, src, dst, cap):
        src, dst, cap = (np.asarray(x) for x in (src, dst, cap))
        self.names = np.unique(np.concatenate([src, dst])).astype(np.int64)
        a, b = (np.searchsorted(self.names, x).astype(np.int32) for x in (src, dst))
        n = len(self.names)
        total = np.bincount(a, cap, n) + np.bincount(b, cap, n)
        if len(src) > PACKED_EDGES:
            self.index = _Numbers(self.names)
            self.to = _packed(np.stack([b, a], axis=1).ravel())
            self.out = _Arcs(np.stack([a, b], axis=1).ravel(), n)
            caps = np.repeat(cap, 2)
            # a residual capacity is at most twice the edge's
            self.cap = _packed(caps) if not len(cap) or cap.max() < 1 << 30 else array("q", caps.astype(np.int64).tobytes())
            self.res = self.cap[:]
            self.total = array("q", total.astype(np.int64).tobytes())
            return
        self.index = {int(v): i for i, v in enumerate(self.names)}
        self.to = np.stack([b, a], axis=1).ravel().tolist()
        self.cap = np.repeat(cap, 2).tolist()
        self.res = self.cap[:]
        self.out: list[list[int]] = [[] for _ in range(n)]
        for i, (x, y) in enumerate(zip(a.tolist(), b.tolist())):
            self.out[x].append(2 * i)
            self.out[y].append(2 * i + 1)
        self.total = total.astype(np.int64).tolist()

    def solve(self, s: int, t: int, side: bool = False, engine: str = "augment") -> tuple[int, list[int]]:
        """(flow value, with ``side`` the node numbers on the source's side of a smallest cut) for node numbers s, t."""
        if s == t:
            return 0, []
        if engine != "augment":
            res = self.cap[:]
            value = self._push(res, s, t)
            return value, self._side(res, s, value) if side else []
        touched: list[int] = []
        value = self._augment(self.res, s, t, touched)
        cut = self._side(self.res, s, value) if side else []
        for a in touched:  # back to the capacities: few arcs of a large graph lie on the paths
            self.res[a] = self.cap[a]
            self.res[a ^ 1] = self.cap[a ^ 1]
        return value, cut

    def solve_to(self, s: int, sure: list[int], side: bool = False) -> tuple[int, list[int]]:
        """:meth:`solve` for the flow of ``s`` to a hub, where ``sure`` has known flows to that hub (0: not known, the hub's own is no less than any).

        Nodes whose flow to the hub is at least the capacity of ``s`` stand on the hub's side of every cut of less, so all of them
        are the target: the value and the smallest cut are those to the hub, and paths end at the nearest of them.
        """
        touched: list[int] = []
        value = self._blocking(s, sure, touched)
        cut = self._side(self.res, s, value) if side else []
        for a in touched:
            self.res[a] = self.cap[a]
            self.res[a ^ 1] = self.cap[a ^ 1]
        return value, cut

    def _blocking(self, s: int, sure: list[int], touched: list[int]) -> int:
        """Blocking flows by levels from ``s``, up to the first level with a target."""
        out, to, res = self.out, self.to, self.res
        need, value = self.total[s], 0
        while value < need:
            depth, front, last, met = {s: 0}, [s], 0, False
            while front and not met:
                nxt, last = [], last + 1
                for u in front:
                    for a in out[u]:
                        if res[a]:
                            v = to[a]
                            if v not in depth:
                                depth[v] = last
                                nxt.append(v)
                                if sure[v] >= need:
                                    met = True
                front = nxt
            if not met:
                break
            at: dict[int, int] = {}  # arcs of a node that are done with in this round
            path, u = [], s
            while True:
                if depth[u] == last:
                    least = min(min(res[a] for a in path), need - value)
                    for a in path:
                        res[a] -= least
                        res[a ^ 1] += least
                    touched += path
                    value += least
                    if value == need:
                        break
                    i = next(i for i, a in enumerate(path) if not res[a])
                    u = to[path[i] ^ 1]
                    del path[i:]
                    continue
                arcs, i, below = out[u], at.get(u, 0), depth[u] + 1
                while i < len(arcs):
                    a = arcs[i]
                    if res[a]:
                        v = to[a]
                        if depth.get(v) == below and (below < last or sure[v] >= need):
                            break
                    i += 1
                at[u] = i
                if i < len(arcs):
                    path.append(a)
                    u = v
                elif path:
                    u = to[path.pop() ^ 1]
                    at[u] += 1
                else:
                    break
        return value

    def _side(self, res: list[int], s: int, value: int) -> list[int]:
        if value == self.total[s]:
            return [s]
        seen, queue = {s}, [s]
        while queue:
            u = queue.pop()
            for a in self.out[u]:
                v = self.to[a]
                if res[a] and v not in seen:
                    seen.add(v)
                    queue.append(v)
        return list(seen)

    def _augment(self, res: list[int], s: int, t: int, touched: list[int] | None = None) -> int:
        """Shortest augmenting paths, searched from both ends; ends without a failing search where a capacity bound is met. ``touched`` takes the arcs of the paths."""
        limit, value = min(self.total[s], self.total[t]), 0
        while value < limit:
            path = self._path(res, s, t)
            if path is None:
                break
            least = min(res[a] for a in path)
            for a in path:
                res[a] -= least
                res[a ^ 1] += least
            value += least
            if touched is not None:
                touched += path
        return value

    def _path(self, res: list[int], s: int, t: int) -> list[int] | None:
        out, to = self.out, self.to
        ahead, behind = {s: -1}, {t: -1}
        front, back = [s], [t]
        meet = -1
        while front and back and meet < 0:
            nxt = []
            if len(front) <= len(back):
                for u in front:
                    for a in out[u]:
                        v = to[a]
                        if res[a] and v not in ahead:
                            ahead[v] = a
                            if v in behind:
                                meet = v
                                break
                            nxt.append(v)
                    if meet >= 0:
                        break
                front = nxt
            else:
                for u in back:
                    for a in out[u]:
                        v = to[a]
                        if res[a ^ 1] and v not in behind:
                            behind[v] = a ^ 1
                            if v in ahead:
                                meet = v
                                break
                            nxt.append(v)
                    if meet >= 0:
                        break
                back = nxt
        if meet < 0:
            return None
        path, v = [], meet
        while v != s:
            a = ahead[v]
            path.append(a)
            v = to[a ^ 1]
        path.reverse()
        v = meet
        while v != t:
            a = behind[v]
            path.append(a)
            v = to[a]
        return path

    def _push(self, res: list[int], s: int, t: int) -> int:
        """Push-relabel, first phase: highest label first, exact labels at the start, gap rule."""
        n, out, to = len(self.out), self.out, self.to
        height = [n] * n
        height[t] = 0
        queue = deque([t])
        while queue:
            u = queue.popleft()
            for a in out[u]:
                if res[a ^ 1] and height[to[a]] == n and to[a] != s:
                    height[to[a]] = height[u] + 1
                    queue.append(to[a])
        count = [0] * (2 * n + 1)
        for h in height:
            count[h] += 1
        excess, active = [0] * n, [[] for _ in range(n)]
        def give(v: int) -> None:
            if v != t and v != s and height[v] < n:
                active[height[v]].append(v)
        for a in out[s]:
            v, c = to[a], res[a]
            if c:
                res[a], res[a ^ 1] = 0, res[a ^ 1] + c
                if not excess[v]:
                    excess[v] = c
                    give(v)
                else:
                    excess[v] += c
        top = n - 1
        while top >= 0:
            if not active[top]:
                top -= 1
                continue
            u = active[top].pop()
            if height[u] != top or not excess[u]:
                continue
            while excess[u] and height[u] < n:
                low = 2 * n
                for a in out[u]:
                    v = to[a]
                    if res[a]:
                        if height[v] + 1 == height[u]:
                            d = min(excess[u], res[a])
                            res[a] -= d
                            res[a ^ 1] += d
                            excess[u] -= d
                            fresh = not excess[v]
                            excess[v] += d
                            if fresh:
                                give(v)
                            if not excess[u]:
                                break
                        elif height[v] < low:
                            low = height[v]
                if excess[u]:
                    old = height[u]
                    count[old] -= 1
                    height[u] = min(low + 1, n)
                    count[height[u]] += 1
                    if not count[old]:
                        for v in range(n):
                            if old < height[v] < n and v != s:
                                count[height[v]] -= 1
                                height[v] = n
                                count[n] += 1
            if height[u] < n and excess[u]:
                give(u)
            top = max(top, min(height[u], n - 1))
        return excess[t]

    def paths(self, s: int, t: int) -> list[list[int]]:
        """Edge-disjoint s-t paths (unit capacities), as many as the flow's value, in node names."""
        res = self.cap[:]
        value = self._augment(res, s, t)
        used: dict[int, list[int]] = {}
        for a in range(len(res)):
            if res[a] < self.cap[a]:
                used.setdefault(self.to[a ^ 1], []).append(self.to[a])
        out = []
        for _ in range(value):
            at, path = s, [int(self.names[s])]
            while at != t:
                at = used[at].pop()
                path.append(int(self.names[at]))
            out.append(path)
        return out


_nets: dict = {}


def broadcast_net(graph: Graph):
    """The graph's edges as one broadcast value; refused above MAX_BROADCAST_EDGES."""
    spark = graph.spark
    ship(spark)
    n = graph.edges.count()
    if n > MAX_BROADCAST_EDGES:
        raise ValueError(f"{n} edges are too many to broadcast; use engine='superstep'")
    got = graph.edges.select("src", "dst", "cap").toArrow()
    src, dst, cap = (_narrow(got[c].to_numpy()) for c in ("src", "dst", "cap"))
    del got
    order = np.lexsort((dst, src))
    return spark.sparkContext.broadcast((src[order], dst[order], cap[order]))


def _narrow(x: np.ndarray) -> np.ndarray:
    return x.astype(np.int32) if not len(x) or np.abs(x).max() < 1 << 31 else x


def holder(graph: Graph):
    """:func:`broadcast_net`, or None for a graph with too many edges, whose flows then come from supersteps."""
    return broadcast_net(graph) if graph.edges.count() <= MAX_BROADCAST_EDGES else None


def net_of(held) -> FlowNet:
    """The broadcast graph as a FlowNet, built once in each worker."""
    if held.value[0].ctypes.data not in _nets:
        _nets.clear()
        _nets[held.value[0].ctypes.data] = (held, FlowNet(*held.value))
    return _nets[held.value[0].ctypes.data][1]


#: Nodes of the first round of :func:`hub_flows`; each further round has four times as many.
FIRST_ROUND = 64
#: With fewer known flows in a component its hub alone is the target, and is searched from both ends.
FEW_TARGETS = 64


def hub_flows(spark, held, nodes: np.ndarray, hub_of: np.ndarray, total: np.ndarray, side: bool = False) -> tuple[np.ndarray, dict[int, list[int]]]:
    """(flow of each node to the hub of its component, with ``side`` the smallest cuts of more than one node by node); node numbers of the net.

    ``nodes``: those wanted, the others stay at 0; ``hub_of``: the hub of each node that is wanted. Nodes of large capacity come first, in rounds
    of parallel tasks. Their flows are the targets of later ones (:meth:`FlowNet.solve_to`), whose searches therefore stay short.
    """
    sure = np.zeros(len(total), np.int64)
    hubs = np.unique(hub_of[nodes])
    sure[hubs] = np.iinfo(np.int64).max
    cuts: dict[int, list[int]] = {}
    nodes = nodes[sure[nodes] == 0]
    order = nodes[np.lexsort((nodes, -total[nodes]))]
    at, size = 0, FIRST_ROUND
    known_of = spark.sparkContext.broadcast(hub_of)
    while at < len(order):
        part = order[at : at + size]
        known = spark.sparkContext.broadcast(sure)

        def run(batches):
            net, mine = net_of(held), known.value.tolist()
            tops, targets = known_of.value.tolist(), np.bincount(known_of.value[known.value > 0], minlength=1).tolist()
            for p in batches:
                values, sides = [], []
                p = p.iloc[np.argsort([-net.total[s] for s in p["s"].tolist()], kind="stable")]
                for s in p["s"].tolist():
                    top = tops[s]
                    value, cut = net.solve_to(s, mine, side) if top < len(targets) and targets[top] >= FEW_TARGETS else net.solve(s, top, side)
                    mine[s] = value
                    values.append(value)
                    sides.append(cut if len(cut) > 1 else [])
                yield pd.DataFrame({"s": p["s"], "mf": values, "cut": sides})

        n = max(1, min(len(part) // 8, 4 * spark.sparkContext.defaultParallelism))
        rows = spark.createDataFrame(pa.table({"s": part}), "s bigint")
        got = rows.repartition(n).mapInPandas(run, "s bigint, mf bigint, cut array<bigint>").toArrow()
        s = got["s"].to_numpy()
        sure[s] = got["mf"].to_numpy()
        if side:
            wide = got.filter(pc.greater(pc.list_value_length(got["cut"]), 0))
            cuts |= dict(zip(wide["s"].to_pylist(), wide["cut"].to_pylist()))
        known.destroy()
        at, size = at + size, 4 * size
    known_of.destroy()
    sure[hubs] = 0
    return sure, cuts


def _totals(held) -> tuple[np.ndarray, np.ndarray]:
    """(names, capacities) of the nodes of the broadcast graph, in the order of its net's numbers."""
    src, dst, cap = held.value
    names, a, b = _ends(src, dst)
    return names, (np.bincount(a, cap, len(names)) + np.bincount(b, cap, len(names))).astype(np.int64)


def _ends(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(names in order, the number of each edge's first and second end)."""
    names = np.union1d(src, dst)
    return names, *(np.searchsorted(names, x).astype(np.int32) for x in (src, dst))


def _solved(spark, held, pairs: DataFrame, kind: str) -> DataFrame:
    """A flow for each pair (s, t)."""

    def run(batches):
        net = net_of(held)
        for p in batches:
            values = [net.solve(net.index[s], net.index[t], engine=kind)[0] if s in net.index and t in net.index else 0 for s, t in zip(p["s"].tolist(), p["t"].tolist())]
            yield pd.DataFrame({"s": p["s"], "t": p["t"], "mf": values})

    n = max(1, spark.sparkContext.defaultParallelism)
    return pairs.select("s", "t").repartition(4 * n).mapInPandas(run, "s bigint, t bigint, mf bigint")


def flow_pairs(graph: Graph, pairs: DataFrame, engine: str = "auto", held=None, distinct_over: DataFrame | None = None) -> DataFrame:
    """``pairs`` (s, t) with ``mf``; 0 where a node is not in the graph or s = t. Engines: augment, push_relabel, superstep, auto.

    ``distinct_over`` (node): all ends, where no pair is given twice; pairs are then neither compared nor moved, but met where they are made.

    Where there are more pairs than nodes in them, each node's flow to the hub of its component is found first. Two different
    flows to the hub give the pair's: it is the lesser. Of equal ones the pair's flow is no less, and no more where
    a cut around one of the two has that capacity; only the pairs left over take a flow of their own.
    """
    spark = graph.spark
    held = held or (None if engine == "superstep" else holder(graph))
    if held is None:
        return _with_zeros(pairs, flow_supersteps(graph, pairs))
    kind = "push" if engine == "push_relabel" else "augment"
    scratch = Scratch(spark)
    pairs = pairs.select("s", "t")
    if distinct_over is None:
        pairs = pairs.distinct()
        ends = scratch.saved(pairs.select(F.explode(F.array("s", "t")).alias("node")).distinct(), "ends")
    else:
        ends = scratch.saved(distinct_over.select("node").distinct(), "ends")
    # no more are counted than it takes to tell that they are many
    enough = max(MANY_PAIRS, 2 * ends.count() + 1)
    if pairs.limit(enough).count() < enough:
        return _solved(spark, held, pairs, kind)
    degrees = scratch.saved(graph.degrees(), "degrees")
    hung = graph.arcs().join(degrees.where("degree = 1").select(F.col("node").alias("dst")), "dst", "left_semi").groupBy(F.col("src").alias("node")).agg(F.sum("cap").alias("hung"))
    nodes = degrees.join(hung, "node", "left").join(connected_components(graph), "node")
    # the cut around a node of one edge, and around another one with what hangs on it by one edge
    nodes = scratch.saved(nodes.select("node", "component", "cap", (F.col("degree") == 1).alias("leaf"), F.when(F.col("degree") == 1, F.col("cap")).otherwise(F.col("cap") - F.coalesce("hung", F.lit(0))).alias("cut")), "flow-nodes")
    hubs = nodes.groupBy("component").agg(F.max_by("node", F.struct("cap", -F.col("node"))).alias("t"))
    jobs = nodes.join(ends, "node").join(hubs, "component").select(F.col("node").alias("s"), "t")
    if kind == "augment":
        names, total = _totals(held)
        # all nodes where many are asked for: each is a target of the others
        every = 4 * ends.count() >= len(names)
        known_jobs = nodes.join(hubs, "component").select(F.col("node").alias("s"), "t") if every else jobs
        rows = known_jobs.toArrow()
        asked, hub_of = np.searchsorted(names, rows["s"].to_numpy()), np.zeros(len(names), np.int64)
        hub_of[asked] = np.searchsorted(names, rows["t"].to_numpy())
        flows, _ = hub_flows(spark, held, asked, hub_of, total)
        asked = asked[hub_of[asked] != asked]
        found = spark.createDataFrame(pa.table({"s": names[asked], "mf": flows[asked]}), "s bigint, mf bigint")
    else:
        found = _solved(spark, held, jobs.where("s <> t"), kind)
    found = scratch.saved(found, "hub-flows")
    top = jobs.where("s = t").select("s", F.lit((1 << 63) - 1).alias("f"))
    known = nodes.join(found.select("s", F.col("mf").alias("f")).unionByName(top).withColumnRenamed("s", "node"), "node")
    known = saved(spark, known, "known-flows")
    local = known.count() <= MAX_LOCAL_KNOWN
    near = F.broadcast if local else lambda df: df
    a, b = (known.select(F.col("node").alias(k), *[F.col(c).alias(f"{k}_{c}") for c in ("component", "cap", "leaf", "cut", "f")]) for k in ("s", "t"))
    both = pairs.join(near(a), "s", "left").join(near(b), "t", "left")
    bound = F.least(F.when(F.col("t_leaf"), F.col("s_cap")).otherwise(F.col("s_cut")), F.when(F.col("s_leaf"), F.col("t_cap")).otherwise(F.col("t_cut")))
    apart = F.coalesce(F.col("s_component") != F.col("t_component"), F.lit(True)) | (F.col("s") == F.col("t"))
    mf = F.when(apart, F.lit(0)).when((F.col("s_f") != F.col("t_f")) | (F.col("s_f") >= bound), F.least("s_f", "t_f")).cast("bigint")
    both = both.select("s", "t", mf.alias("mf"))
    own = saved(spark, both.where("mf is null").select("s", "t"), "own-flows")
    scratch.clear()
    sure = both.where("mf is not null")
    return sure if own.isEmpty() else sure.unionByName(_solved(spark, held, own, kind))


def _with_zeros(pairs: DataFrame, flows: DataFrame) -> DataFrame:
    return pairs.select("s", "t").distinct().join(flows, ["s", "t"], "left").select("s", "t", F.coalesce("mf", F.lit(0)).cast("bigint").alias("mf"))


def flow_supersteps(graph: Graph, pairs: DataFrame, max_rounds: int | None = None) -> DataFrame:
    """(s, t, mf) by joins alone, for graphs that fit no executor and for all pairs at once.

    Every source's arcs are filled at the start. A round searches the residual graph backwards from the targets, level by level,
    and then moves all excess towards them, from the farthest level to the next one, each node filling its arcs in order. Excess that
    no longer reaches its target stays where it is; the flow is what has arrived once nothing else can move. Rounds are few,
    since each moves flow on all shortest residual paths; with ``max_rounds``, pairs still open after so many are an error. The
    arcs are bucketed by node; what moves is the searches' frontiers and the excess.
    """
    spark, scratch = graph.spark, Scratch(graph.spark)
    arcs = scratch.bucketed(graph.arcs().select("src", "dst", "cap"), "src", "arcs")
    pairs = scratch.saved(pairs.select("s", "t").where("s <> t").distinct(), "pairs")
    keys = ["s", "t", "src", "dst"]
    first = pairs.join(arcs, F.col("s") == F.col("src")).select("s", "t", "src", "dst", F.col("cap").alias("f"))
    mirrored = lambda df: df.unionByName(df.select("s", "t", F.col("dst").alias("src"), F.col("src").alias("dst"), (-F.col("f")).alias("f")))
    used = scratch.saved(mirrored(first), "used")
    excess = scratch.saved(used.where("f > 0").select("s", "t", F.col("dst").alias("node"), F.col("f").alias("e")), "excess")
    done = 0
    while True:
        # only pairs whose excess stands elsewhere than at the target
        open_ = scratch.saved(excess.where("node <> t and node <> s").select("s", "t").distinct(), "open")
        level = scratch.saved(open_.select("s", "t", F.col("t").alias("node"), F.lit(0).alias("d")), "level")
        heights, reached = [level], level
        while not level.isEmpty():
            # an arc back from the frontier is a residual arc into it; a pair's search ends at its source
            back = level.join(arcs, F.col("node") == F.col("src")).select("s", "t", F.col("dst").alias("src"), F.col("src").alias("dst"), "cap", "d")
            free = back.join(used, keys, "left").where("src <> s and cap - coalesce(f, 0) > 0").select("s", "t", F.col("src").alias("node"), (F.col("d") + 1).alias("d")).distinct()
            level = scratch.saved(free.join(reached.select("s", "t", "node"), ["s", "t", "node"], "left_anti"), "level")
            heights.append(level)
            reached = reached.unionByName(level)
        waiting = scratch.saved(excess.where("node <> t").join(reached, ["s", "t", "node"]).select("s", "t", "node", "e", "d"), "waiting")
        if waiting.isEmpty():
            break
        if max_rounds is not None and done >= max_rounds:
            raise RuntimeError(f"pairs with a residual path are left after {max_rounds} rounds")
        done += 1
        moved, arrived = None, None
        for depth in range(waiting.agg(F.max("d")).first()[0], 0, -1):
            here = waiting.where(F.col("d") == depth).select("s", "t", "node", "e")
            if arrived is not None:
                here = here.unionByName(arrived).groupBy("s", "t", "node").agg(F.sum("e").alias("e"))
            lower = heights[depth - 1].select("s", "t", F.col("node").alias("dst"))
            out = here.join(arcs, F.col("node") == F.col("src")).select("s", "t", "src", "dst", "cap", "e").join(lower, ["s", "t", "dst"])
            out = out.join(used, keys, "left").withColumn("free", F.col("cap") - F.coalesce("f", F.lit(0))).where("free > 0")
            before = Window.partitionBy("s", "t", "src").orderBy("dst").rowsBetween(Window.unboundedPreceding, -1)
            push = F.least("free", F.col("e") - F.coalesce(F.sum("free").over(before), F.lit(0)))
            pushed = scratch.saved(out.withColumn("p", push).where("p > 0").select(*keys, F.col("p").alias("f")), "pushed")
            moved = pushed if moved is None else moved.unionByName(pushed)
            arrived = scratch.saved(pushed.groupBy("s", "t", F.col("dst").alias("node")).agg(F.sum("f").alias("e")), "arrived")
        both = mirrored(moved)
        used = scratch.saved(used.unionByName(both).groupBy(*keys).agg(F.sum("f").alias("f")), "used")
        change = moved.select("s", "t", F.col("dst").alias("node"), F.col("f").alias("e")).unionByName(moved.select("s", "t", F.col("src").alias("node"), (-F.col("f")).alias("e")))
        excess = scratch.saved(excess.unionByName(change).groupBy("s", "t", "node").agg(F.sum("e").alias("e")).where("e > 0"), "excess")
    arrived = excess.where("node = t").select("s", "t", F.col("e").alias("mf"))
    total = saved(spark, pairs.join(arrived, ["s", "t"], "left").select("s", "t", F.coalesce("mf", F.lit(0)).cast("bigint").alias("mf")), "flows")
    scratch.clear()
    return total


def sampled_flow_pairs(graph: Graph, pairs: DataFrame, share: float, seed: int = 1) -> DataFrame:
    """(s, t, mf) from a hash sample of the edges, scaled up: an estimate, for comparison with the exact flow.

    Each minimum cut of value c keeps about share * c edges, so the relative error falls as 1 / sqrt(share * c).
    """
    kept = graph.edges.where(F.pmod(F.xxhash64(F.lit(seed), "src", "dst"), F.lit(1_000_000)) < int(share * 1_000_000))
    got = flow_pairs(Graph(saved(graph.spark, kept, "sample")), pairs)
    return got.select("s", "t", (F.col("mf") / share).alias("mf"))


def flow_matrix(graph: Graph, max_nodes: int = 2000) -> DataFrame:
    """All pairs s < t; refused above ``max_nodes``, since it takes the square of them."""
    nodes = graph.nodes()
    if nodes.count() > max_nodes:
        raise ValueError("too many nodes for a flow matrix; build a cut tree")
    pairs = nodes.select(F.col("node").alias("s")).join(nodes.select(F.col("node").alias("t")), F.col("s") < F.col("t"))
    return flow_pairs(graph, pairs)


def edge_disjoint_paths(graph: Graph, s: int, t: int) -> list[list[int]]:
    e = graph.edges.toPandas()
    net = FlowNet(e["src"], e["dst"], np.ones(len(e), np.int64))
    return net.paths(net.index[s], net.index[t])
