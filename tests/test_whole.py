"""Queries do the whole job: nothing is lost to a cap on depth, rounds, rows or ids."""

import datetime
import glob
import inspect
import os
import random
from collections import Counter
from itertools import combinations

import duckdb
import pytest

from graphprox import graph as G
from graphprox import queries
from graphprox.operators import cut_tree, expand, flow
from graphprox.operators.topk import Pair

SF = "/root/testdata/sf0.001"


def edges(spark, rows, **kw):
    return G.from_edges(spark.createDataFrame(rows, "src bigint, dst bigint" if len(rows[0]) == 2 else "src bigint, dst bigint, cap bigint"), **kw).materialised()


@pytest.fixture
def fixed(spark, monkeypatch):
    """Hand-made graphs and sources in place of those of the tables."""

    def put(graphs, sources):
        made = {n: edges(spark, rows) for n, rows in graphs.items()}
        rows = spark.createDataFrame(list(enumerate(sources)), "qid bigint, source bigint")
        monkeypatch.setattr(queries, "graph_of", lambda s, d, n: made[n])
        monkeypatch.setattr(queries, "pair_of", lambda s, d, g, h=None, weight=None: Pair(made[g], made[h or g], weight=weight))
        monkeypatch.setattr(queries, "index_of", lambda s, d, n: cut_tree.merge_index(cut_tree.build_cut_tree(made[n])))
        monkeypatch.setattr(queries, "sources_of", lambda *a: rows)

    return put


def hops(rows, source):
    seen, front = {source: 0}, [source]
    while front:
        depth = seen[front[0]] + 1
        front = list({v for u in front for e in rows if u in e for v in e} - set(seen))
        seen |= dict.fromkeys(front, depth)
    return seen


def ring(n):
    return [(i, (i + 1) % n) for i in range(n)]


def test_skyline_sees_nodes_far_along_the_shelves(spark, fixed):
    # node 12 is the best in both other measures and 12 shelves away
    returned = [*combinations((0, 11, 12, 13), 2), (12, 3), (3, 4), (4, 5), (5, 9)]
    fixed({"co_return": returned, "part_shelf": ring(24)}, [0])
    net = flow.FlowNet([e[0] for e in returned], [e[1] for e in returned], [1] * len(returned))
    sp, shelf = hops(returned, 0), hops(ring(24), 0)
    point = {v: (sp[v], len(net.names) - net.solve(net.index[0], net.index[v])[0], shelf[v]) for v in sp if v}
    want = {(v, *p) for v, p in point.items() if not any(q != p and all(x <= y for x, y in zip(q, p)) for q in point.values())}
    got = {(r.node, r.sp, r.fd, r.shelf) for r in queries.skyline_three_measures(spark, "").collect()}
    assert got == want and max(r[3] for r in want) > 10


def test_three_graphs_rank_nodes_far_along_the_shelves(spark, fixed):
    star = [(0, v) for v in (20, 21, 22, 23)]
    fixed({"co_return": star, "co_ship": star, "part_shelf": ring(44)}, [0])
    got = [(r.rank, r.node, r.score) for r in queries.topk_three_graphs(spark, "").orderBy("rank").collect()]
    assert got == [(1, 20, 20), (2, 21, 21), (3, 23, 21), (4, 22, 22)]


def test_no_partial_flow_or_distance_after_the_last_round(spark):
    g = edges(spark, [(0, 1), (1, 3), (0, 2), (2, 3)])
    pairs, source = spark.createDataFrame([(0, 3)], "s bigint, t bigint"), spark.createDataFrame([(0, 0)], "qid bigint, source bigint")
    for f in (flow.flow_supersteps, expand.weighted_distances):
        assert inspect.signature(f).parameters["max_rounds"].default is None
    # a detour that opens once the short way is full: two rounds
    long = edges(spark, [(0, 1), (1, 9), (0, 2), (2, 3), (3, 9)])
    with pytest.raises(RuntimeError):
        flow.flow_supersteps(long, spark.createDataFrame([(0, 9)], "s bigint, t bigint"), max_rounds=0)
    assert flow.flow_supersteps(g, pairs).first().mf == 2
    with pytest.raises(RuntimeError):
        expand.weighted_distances(g, source, max_rounds=1)
    assert {r.node: r.sp for r in expand.weighted_distances(g, source).collect()} == {0: 0, 1: 1, 2: 1, 3: 2}


def test_handoff_holds_every_user(spark, tmp_path):
    """Six users, four of them past id 14, against all cuts of their hand-over graph."""
    rng = random.Random(3)
    users = [rng.choice((0, 3, 15, 16, 18, 20)) for _ in range(60)]
    start = datetime.datetime(2024, 1, 1)
    rows = [(i, u, start + datetime.timedelta(hours=i)) for i, u in enumerate(users)]
    spark.createDataFrame(rows, "event_id bigint, user_id bigint, ts timestamp_ntz").write.parquet(f"{tmp_path}/events.parquet")
    caps = Counter((min(p), max(p)) for p in zip(users, users[1:]) if p[0] != p[1])
    names = sorted(set(users))
    sides = [{n for i, n in enumerate(names) if k >> i & 1} for k in range(1 << len(names))]
    want = {(s, t): min(sum(c for (a, b), c in caps.items() if (a in x) != (b in x)) for x in sides if s in x and t not in x) for s, t in combinations(names, 2)}
    run = lambda name: queries.QUERIES[name](spark, str(tmp_path)).collect()
    for name in ("flow_matrix", "flow_push_relabel", "flow_nca"):
        assert {(r.s, r.t): r.mf for r in run(name)} == want, name
    assert {r.mf: r.pairs for r in run("cut_tree_values")} == Counter(want.values())
    g = queries.graph_of(spark, str(tmp_path), "handoff")
    pairs = spark.createDataFrame(list(want), "s bigint, t bigint")
    assert {(r.s, r.t): r.mf for r in flow.flow_supersteps(g, pairs).collect()} == want
    assert {r.node for r in run("restart_walk")} == set(names)
    assert {r.node for r in run("topk_walk_sp")} | {0} == set(names)
    best = {tuple(r) for r in run("topk_expand_probe_handoff")}
    assert {r[2] for r in best} | {0} == set(names)
    assert {tuple(r) for r in run("topk_tree_scan_on_demand")} == best == {tuple(r) for r in run("topk_lookup_matrix")}
    weeks = {}
    for r in run("stream_topk_snapshots"):
        weeks.setdefault(r.snapshot, set()).add(r.node)
    assert len(weeks) == 1 and weeks[0] | {0} == set(names)
    assert {tuple(r) for r in run("stale_tree_topk")} == best


WHOLE = ["pair_proximity", "flow_superstep_hub", "stream_tumbling_graph", "stream_late_rows", "topk_k_all", "weighted_sp", "topk_two_sided_weighted"]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"create view {os.path.basename(p)[:-8]} as select * from '{p}'")
    return c


@pytest.mark.parametrize("name", WHOLE)
def test_whole_query_equals_sql(spark, duck, name):
    rows = [r.asDict() for r in queries.QUERIES[name](spark, SF).collect()]
    cur = duck.execute(queries.ORACLES[name])
    names = [d[0] for d in cur.description]
    want = [dict(zip(names, r)) for r in cur.fetchall()]
    key = lambda x: repr([x[c] for c in sorted(names)])
    assert want and sorted(map(key, rows)) == sorted(map(key, want))


def test_all_means_all(spark, monkeypatch):
    asked = []
    monkeypatch.setattr(queries, "run_topk", lambda s, d, name, k, *a, **o: asked.append(k) or queries.topk.Answer(spark.range(1).selectExpr("id qid", "1 rank", "id node", "id sp", "id mf", "id score"), None, None))
    queries.QUERIES["topk_k_all"](spark, SF)
    assert asked == [None]
    rows = spark.range(100_010).selectExpr("0L qid", "id node", "id sp", "id mf", "id score")
    assert queries.topk.best(rows, None).count() == 100_010


def test_term_sentence_keeps_frequent_rare_and_foreign_terms(spark, tmp_path):
    """A term of 70 documents, one of a single document, another language; a part that hangs apart goes."""
    texts = [("the word%s" % "".join(chr(97 + int(c)) for c in str(i)), "en") for i in range(70)] + [("the Straße i", "de"), ("apart alone", "en"), (None, "en")]
    rows = [(i, t, x) for i, (t, x) in enumerate(texts)]
    spark.createDataFrame(rows, "doc_id bigint, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    lists = [sorted(set(t.lower().split())) for t, _ in texts if t and "apart" not in t]
    names = sorted({w for t, _ in texts if t for w in t.lower().split()})
    want = {(names.index(a), names.index(b)) for x in lists for a, b in combinations(x, 2)}
    assert {(r.src, r.dst) for r in queries.QUERIES["graph_term_sentence"](spark, str(tmp_path)).collect()} == want


def test_hash_graph_of_any_size(spark, tmp_path, monkeypatch):
    """Keys beyond the modulus and more rows than an all-pairs builder accepts: every pair that the polynomial keeps."""
    from graphprox.sources import builders

    keys = [*range(0, 120, 3), *range(10_000, 10_030), 20_014, 123_456]
    spark.createDataFrame([(k,) for k in keys], "p_partkey bigint").write.parquet(f"{tmp_path}/part.parquet")
    monkeypatch.setattr(builders, "MAX_ALL_PAIRS", 10)
    got = {(r.src, r.dst) for r in builders.hash_graph(spark, str(tmp_path), 900).edges.collect()}
    assert got == {(a, b) for a in keys for b in keys if a < b and (31 * a * a + 17 * b * b + 13 * a * b + 7 * a + 11 * b) % 10007 < 900}


@pytest.mark.parametrize("name", ["graph_random", "graph_power_law"])
def test_random_graphs_are_drawn_from_the_orders(spark, tmp_path, name):
    """The edges follow the given table: half of its rows give another graph."""
    folder = "/root/testdata/sf0.001"
    for part, cut in (("all", "true"), ("half", "o_orderkey % 2 = 0")):
        spark.read.parquet(f"{folder}/orders.parquet").where(cut).write.parquet(f"{tmp_path}/{part}/orders.parquet")
        spark.read.parquet(f"{folder}/part.parquet").write.parquet(f"{tmp_path}/{part}/part.parquet")
    whole, half = (sorted(map(tuple, queries.QUERIES[name](spark, f"{tmp_path}/{part}").collect())) for part in ("all", "half"))
    assert whole != half


def test_pairs_by_flows_to_the_hub(spark, monkeypatch):
    """Capacities, trees that hang on nodes, leaves with wide edges, two components, nodes outside: each pair's flow as the kernel finds it, by few flows."""
    rng, rows = random.Random(5), {}
    for low in (0, 40):
        for i in range(low, low + 20):
            for j in rng.sample(range(low, low + 20), 4):
                if i != j:
                    rows[min(i, j), max(i, j)] = rng.randint(1, 3)
        for i in range(low + 20, low + 36):
            rows[rng.randrange(low, i), i] = rng.randint(1, 9)
    g = G.from_edges(spark.createDataFrame([(a, b, 1.0, c) for (a, b), c in rows.items()], "src bigint, dst bigint, weight double, cap bigint"), weight="weight", cap="cap").materialised()
    names = [*range(36), *range(40, 76), 99]
    pairs = spark.createDataFrame([(a, b) for a in names for b in names], "s bigint, t bigint")
    net = flow.FlowNet(*zip(*[(a, b, c) for (a, b), c in rows.items()]))
    want = {(a, b): net.solve(net.index[a], net.index[b], engine="push")[0] if 99 not in (a, b) else 0 for a in names for b in names}
    asked, solve = [], flow._solved

    def watched(spark, held, df, kind):
        asked.append(df.count())
        return solve(spark, held, df, kind)

    monkeypatch.setattr(flow, "_solved", watched)
    for engine in ("auto", "push_relabel"):
        asked.clear()
        assert {(r.s, r.t): r.mf for r in flow.flow_pairs(g, pairs, engine=engine).collect()} == want
        assert sum(asked) < len(want) / 4
