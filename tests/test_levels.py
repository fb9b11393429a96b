"""Hop levels of many queries at once."""

import random
from collections import deque
from itertools import combinations

from graphprox import graph as G
from graphprox.operators import expand


def random_edges(rng, n, share, first=0):
    return [(first + a, first + b, rng.randint(1, 3)) for a, b in combinations(range(n), 2) if rng.random() < share]


def test_queries_share_the_rows_of_a_level(spark):
    rng = random.Random(3)
    rows = random_edges(rng, 120, 0.03) + random_edges(rng, 30, 0.1, 200)
    g = G.from_edges(spark.createDataFrame(rows, "src bigint, dst bigint, cap bigint"), cap="cap")
    near = {}
    for a, b, _ in rows:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    want = set()
    for s in near:
        d, queue = {s: 0}, deque([s])
        while queue:
            u = queue.popleft()
            for v in near[u]:
                if v not in d:
                    d[v] = d[u] + 1
                    queue.append(v)
        want |= {(s + 1000, v, k) for v, k in d.items()}
    sources = spark.createDataFrame([(s + 1000, s) for s in near], "qid bigint, source bigint")
    assert {tuple(r) for r in expand.hop_distances(g, sources).select("qid", "node", "sp").collect()} == want
    run = expand.Expansion(g, sources)
    some = spark.createDataFrame([(s + 1000,) for s in sorted(near)[::7]], "qid bigint")
    run.step()
    run.step()
    parts = len(near) // 64 + 1
    assert run.frontier.count() <= parts * len(near)  # one row a part and node, not one a query and node
    level = {(r.qid, r.node) for r in run.step(some).collect()}
    assert level == {(q, v) for q, v, k in want if k == 3 and (q - 1000) in sorted(near)[::7]}
    run.close()


def test_more_queries_than_the_driver_holds(spark, monkeypatch):
    monkeypatch.setattr(expand, "LOCAL_ROWS", 5)
    g = G.from_edges(spark.createDataFrame([(i, i + 1) for i in range(12)], "src bigint, dst bigint"))
    sources = g.nodes().selectExpr("node as qid", "node as source")
    got = {tuple(r) for r in expand.hop_distances(g, sources).select("qid", "node", "sp").collect()}
    assert got == {(a, b, abs(a - b)) for a in range(13) for b in range(13)}


def test_bounds_of_a_component_without_landmark(spark, monkeypatch):
    """Its distances are compared as well: they have no bound to break."""
    from graphprox import queries

    names = sorted(range(1, 200), key=lambda v: (v * 7919 % 10007, v))
    near, far = names[:12], names[-5:]
    g = G.from_edges(spark.createDataFrame([*zip(near, near[1:]), *zip(far, far[1:])], "src bigint, dst bigint"))
    sources = spark.createDataFrame([(1, near[3]), (2, far[0])], "qid bigint, source bigint")
    monkeypatch.setattr(queries, "graph_of", lambda *a: g)
    monkeypatch.setattr(queries, "sources_of", lambda *a: sources)
    assert tuple(queries.landmark_bounds(spark, "").first()) == (12 + 5, 0)
    marks = range(8)  # the landmarks are the first nodes of the chain
    got = {(r.qid, r.node): (r.lower, r.upper) for r in expand.landmark_bounds(g, sources).collect()}
    assert got == {(1, v): (max(abs(abs(i - m) - abs(3 - m)) for m in marks), min(abs(i - m) + abs(3 - m) for m in marks)) for i, v in enumerate(near)}


def test_many_distances_are_dealt_from_levels(spark, monkeypatch):
    """No table of all pairs is written, and the rows are those of the table; by node they meet a table of nodes without a move."""
    import os

    rng = random.Random(5)
    rows = random_edges(rng, 90, 0.04) + random_edges(rng, 30, 0.1, 200)
    g = G.from_edges(spark.createDataFrame(rows, "src bigint, dst bigint, cap bigint"), cap="cap").materialised()
    sources = spark.createDataFrame([(s + 1000, s) for s in range(0, 80)] + [(1, 7), (2, 999)], "qid bigint, source bigint")
    want = sorted(tuple(r) for r in expand.hop_distances(g, sources).collect())
    near = sorted(tuple(r) for r in expand.hop_distances(g, sources, 2).collect())
    bounds = sorted(map(str, expand.landmark_bounds_of(g, sources, expand.hop_distances(g, sources)).collect()))
    monkeypatch.setattr(expand, "MANY_ROWS", 1)
    monkeypatch.setattr(expand, "MAX_LOCAL_MARKED", 1)
    folder = spark.conf.get("spark.checkpoint.dir").removeprefix("file://")
    before = {f for f in os.listdir(folder) if f.startswith("distances")}
    got = expand.hop_distances(g, sources)
    assert {f for f in os.listdir(folder) if f.startswith("distances")} == before
    assert sorted(tuple(r) for r in got.collect()) == want
    assert sorted(tuple(r) for r in expand.hop_distances(g, sources, 2).collect()) == near
    dealt = expand.landmark_bounds_of(g, sources, expand.hop_distances(g, sources, by_node=True))
    assert sorted(map(str, dealt.collect())) == bounds
    assert "ShuffledHashJoin" in dealt._jdf.queryExecution().toString()
