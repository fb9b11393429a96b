"""Flows to a hub: known ones end later searches."""

import random
from itertools import combinations

import numpy as np

from graphprox import graph as G
from graphprox.operators import cut_tree, flow


def random_edges(rng, n, share, first=0):
    return [(first + a, first + b, rng.randint(1, 3)) for a, b in combinations(range(n), 2) if rng.random() < share]


def test_known_flows_are_targets_of_later_ones(spark, monkeypatch):
    monkeypatch.setattr(flow, "FEW_TARGETS", 1)
    monkeypatch.setattr(flow, "FIRST_ROUND", 3)
    rng = random.Random(8)
    for share in (0.1, 0.3):
        rows = random_edges(rng, 25, share) + random_edges(rng, 9, 0.4, 50) + [(0, 90, 2), (90, 91, 1)]
        g = G.from_edges(spark.createDataFrame(rows, "src bigint, dst bigint, cap bigint"), cap="cap")
        held = flow.broadcast_net(g)
        net = flow.FlowNet(*held.value)
        names, total = flow._totals(held)
        assert names.tolist() == net.names.tolist() and total.tolist() == net.total
        comp = cut_tree._components(*held.value[:2])
        assert comp == {r.node: r.component for r in G.connected_components(g).collect()}
        hub = {}
        for i in sorted(range(len(total)), key=lambda i: (-total[i], i)):
            hub.setdefault(comp[int(names[i])], i)
        hub_of = np.array([hub[comp[int(v)]] for v in names])
        got, cuts = flow.hub_flows(spark, held, np.arange(len(total)), hub_of, total, side=True)
        for i in range(len(total)):
            value, cut = net.solve(i, int(hub_of[i]), side=True)
            assert got[i] == value and sorted(cuts.get(i, [i])) == (sorted(cut) or [i])


def test_star_certificate_has_no_flow_to_another_component(spark):
    g = G.from_edges(spark.createDataFrame([*combinations(range(5), 2), (7, 8), (4, 9)], "src bigint, dst bigint"))
    got = {r.node: (r.cap, r.mf, r.regular) for r in cut_tree.star_certificate(g).collect()}
    assert got == {**{i: (4, 4, True) for i in range(4)}, 7: (1, 0, False), 8: (1, 0, False), 9: (1, 1, True)}


def test_lookups_over_two_components(spark, monkeypatch):
    rows = [*combinations(range(5), 2), *combinations(range(10, 14), 2)]
    g = G.from_edges(spark.createDataFrame(rows, "src bigint, dst bigint"))
    cut = cut_tree.build_cut_tree(g)
    index = cut_tree.merge_index(cut)
    nodes = [*range(5), *range(10, 14)]
    want = {(a, b): 0 if a == b or (a < 5) != (b < 5) else 4 if a < 5 else 3 for a in nodes for b in nodes}
    pairs = spark.createDataFrame(list(want), "s bigint, t bigint")
    assert {(r.s, r.t): r.mf for r in cut_tree.flow_by_nca(index, pairs).collect()} == want
    sources, asked = (pairs.selectExpr("s as qid", c) for c in ("s as source", "t as node"))
    got = {(r.qid, r.node): r.mf for r in cut_tree.flow_by_interval(index, sources.distinct(), asked.where("qid <> node")).collect()}
    assert got == {k: v for k, v in want.items() if k[0] != k[1]}
    written, write = [], cut_tree.saved
    monkeypatch.setattr(cut_tree, "saved", lambda *a: written.append(1) or write(*a))
    assert {(r.s, r.t): r.mf for r in cut_tree.flow_by_path(cut, pairs).collect()} == want
    assert len(written) <= 5  # both ends of a pair go up at once, and no pair of two components is written


def test_a_lookup_halves_the_intervals_of_a_source(spark):
    rng = random.Random(5)
    chain = [(i, i + 1, rng.randint(1, 40)) for i in range(60)] + [(100, 101, 3)]
    index = cut_tree.merge_index(cut_tree.build_cut_tree(G.from_edges(spark.createDataFrame(chain, "src bigint, dst bigint, cap bigint"), cap="cap")))
    nodes = [*range(61), 100, 101]
    want = {(a, b): 3 if a >= 100 and b >= 100 and a != b else 0 if a == b or (a < 100) != (b < 100) else min(c for x, _, c in chain[min(a, b) : max(a, b)]) for a in nodes for b in nodes}
    pairs = spark.createDataFrame(list(want), "s bigint, t bigint")
    got = cut_tree.flow_by_nca(index, pairs)
    assert index.height() >= 8 and {(r.s, r.t): r.mf for r in got.collect()} == want
    # no function over a whole array is left to each pair, and the pairs stay where they are
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "lambda" not in plan and "_at" in plan
    lost = cut_tree.flow_by_interval(index, spark.createDataFrame([(7, 3)], "qid bigint, source bigint"), spark.createDataFrame([(7, 4), (7, 999)], "qid bigint, node bigint"), "left")
    assert {r.node: r.mf for r in lost.collect()} == {4: want[3, 4], 999: 0}


def test_edges_of_the_hash_graph_are_not_moved(spark, tmp_path, monkeypatch):
    """Each is made where its first key is; without room for a broadcast the edges are the same."""
    from graphprox import queries
    from graphprox.sources import builders

    keys = [*range(1, 300), *range(30_000, 30_100)]
    spark.createDataFrame([(k,) for k in keys], "p_partkey bigint").coalesce(1).write.parquet(str(tmp_path / "part.parquet"))
    got = queries.QUERIES["graph_hash"](spark, str(tmp_path))
    plan = got._jdf.queryExecution().toString()
    assert plan.count("BroadcastHashJoin") >= 2 and "SortMergeJoin" not in plan and "hashpartitioning" not in plan
    want = {(a, b) for a in keys for b in keys if a < b and (31 * a * a + 17 * b * b + 13 * a * b + 7 * a + 11 * b) % 10007 < 100}
    assert {(r.src, r.dst) for r in got.collect()} == want
    monkeypatch.setattr(builders, "MAX_LOCAL_KEYS", 1)
    assert {(r.src, r.dst) for r in queries.QUERIES["graph_hash"](spark, str(tmp_path)).collect()} == want


def test_a_packed_net_gives_the_same_tree(spark, monkeypatch):
    """Nets of many edges hold four bytes a number, and no node or edge is an object of its own."""
    rng = random.Random(9)
    rows = [(f + a, f + b, rng.randint(1, 4)) for f, n, p in ((0, 22, 0.13), (100, 12, 0.3)) for a, b in combinations(range(n), 2) if rng.random() < p]
    rows += [(400 + 10 * k + a, 400 + 10 * k + b, 3) for k in range(4) for a, b in combinations(range(6), 2)] + [(400, 411, 1), (411, 422, 2), (422, 433, 1), (405, 414, 1), (300, 301, 5), (301, 302, 2)]
    g = G.from_edges(spark.createDataFrame(rows, "src bigint, dst bigint, cap bigint"), cap="cap").materialised()
    listed = flow.FlowNet(*zip(*rows))
    flows = {(s, t): listed.solve(s, t)[0] for s, t in combinations(range(len(listed.names)), 2)}
    monkeypatch.setattr(flow, "PACKED_EDGES", 0)
    net = flow.FlowNet(*zip(*rows))
    assert all(x.itemsize == 4 for x in (net.to, net.cap, net.res, net.out.arcs))
    assert 7 not in net.index or net.names[net.index[7]] == 7
    assert 99 not in net.index and net.index[300] == net.names.tolist().index(300)
    assert all(net.solve(s, t)[0] == v and net.solve(s, t, engine="push")[0] == v for (s, t), v in flows.items())
    up = {r.node: (r.parent, r.flow) for r in cut_tree.build_cut_tree(g, batch=4).tree.collect()}
    assert set(up) == set(net.names.tolist())

    def way(v):
        least = {v: 1 << 60}
        while up[v][0] is not None:
            least[up[v][0]] = min(least[v], up[v][1])
            v = up[v][0]
        return least

    ways = [way(v) for v in net.names.tolist()]
    for (s, t), v in flows.items():
        assert v == max((min(ways[s][k], ways[t][k]) for k in ways[s] if k in ways[t]), default=0)


def test_distinct_pairs_are_not_moved(spark, monkeypatch):
    """All pairs meet the known flows of their ends where they are made; the flows are those of the pairs that are compared first."""
    from pyspark.sql import functions as F

    monkeypatch.setattr(flow, "MANY_PAIRS", 10)
    rng = random.Random(4)
    rows = random_edges(rng, 30, 0.15) + random_edges(rng, 8, 0.5, 100) + [(200, 201, 2), (201, 202, 1)]
    g = G.from_edges(spark.createDataFrame(rows, "src bigint, dst bigint, cap bigint"), cap="cap").materialised()
    n = g.nodes().union(spark.createDataFrame([(999,)], "node bigint"))
    pairs = n.select(F.col("node").alias("s")).join(F.broadcast(n.select(F.col("node").alias("t"))), F.col("s") < F.col("t"))
    net = flow.FlowNet(*zip(*rows))
    for engine in ("auto", "push_relabel"):
        got = flow.flow_pairs(g, pairs, engine=engine, distinct_over=n)
        sure = [r for r in got._jdf.queryExecution().toString().split("\n") if "hashpartitioning(s#" in r or "hashpartitioning(t#" in r]
        assert not sure
        flows = {(r.s, r.t): r.mf for r in got.collect()}
        assert len(flows) == n.count() * (n.count() - 1) // 2
        assert all(v == (net.solve(net.index[s], net.index[t])[0] if t != 999 else 0) for (s, t), v in flows.items())
