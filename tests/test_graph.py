"""The methods against the worked example, closed forms, enumeration and one another."""

import random
from itertools import combinations

import pandas as pd
import pytest
from pyspark.sql import functions as F

from graphprox import graph as G
from graphprox.functions import scorers
from graphprox.operators import cut_tree, expand, flow, metric, relational, skyline, topk
from graphprox.operators.topk import Pair
from graphprox.plans.planner import ProximitySpec, execute, plan
from graphprox.queries import EXAMPLE_G, EXAMPLE_H
from graphprox.sources import generators, tables


def edges(spark, rows, **kw):
    return G.from_edges(spark.createDataFrame(rows, "src bigint, dst bigint" if len(rows[0]) == 2 else "src bigint, dst bigint, cap bigint"), **kw)


@pytest.fixture(scope="module")
def example(spark):
    pair = Pair(edges(spark, EXAMPLE_G), edges(spark, EXAMPLE_H))
    index = cut_tree.merge_index(cut_tree.build_cut_tree(pair.h))
    return pair, index, spark.createDataFrame([(0, 1)], "qid bigint, source bigint")


def test_example_scores_and_stop(example):
    pair, index, s = example
    got = {r.node: (r.sp, r.mf, r.score) for r in topk.exhaustive(pair, s, 8, index=index).scored.collect()}
    assert got == {2: (1, 2, 6), 3: (1, 2, 6), 4: (2, 3, 10), 5: (1, 2, 6), 6: (2, 2, 12), 7: (2, 2, 12), 8: (3, 2, 18)}
    for a in (topk.expand_probe(pair, s, 3), topk.expand_lookup(pair, index, s, 3)):
        assert [(r.node, r.score) for r in a.rows.orderBy("rank").collect()] == [(2, 6), (3, 6), (5, 6)]
        c = a.counters.first()
        assert (c.sorted_accesses, c.flow_probes) == (7, 6)
    assert topk.tree_scan(pair, index, s, 3).counters.first().sorted_accesses == 5
    assert topk.tree_scan(pair, index, s, 3, sp_floor="nearest").counters.first().sorted_accesses == 7
    assert topk.two_sided(pair, index, s, 3).counters.first().rounds == 4


def test_kernels_agree_with_enumeration():
    rng = random.Random(5)
    for _ in range(60):
        n = rng.randint(3, 7)
        e = [(a, b, rng.randint(1, 4)) for a, b in combinations(range(n), 2) if rng.random() < 0.6]
        if not e:
            continue
        net = flow.FlowNet(*zip(*e))
        for s, t in combinations(range(len(net.names)), 2):
            x, y = int(net.names[s]), int(net.names[t])
            rest = [int(v) for v in net.names if v not in (x, y)]
            best = min(sum(c for u, v, c in e if (u in side) != (v in side)) for k in range(1 << len(rest)) for side in [{x} | {v for i, v in enumerate(rest) if k >> i & 1}])
            assert net.solve(s, t)[0] == net.solve(s, t, engine="push")[0] == best
            value, cut = net.solve(s, t, side=True)
            inside = {int(net.names[i]) for i in cut}
            assert value == sum(c for u, v, c in e if (u in inside) != (v in inside))


@pytest.mark.parametrize("rows,value", [([(i, i + 1) for i in range(5)], 1), ([(i, (i + 1) % 6) for i in range(6)], 2), (list(combinations(range(5), 2)), 4)])
def test_closed_form_flows(spark, rows, value):
    m = flow.flow_matrix(edges(spark, rows)).collect()
    assert {r.mf for r in m} == {value}


def test_two_cliques_and_disjoint_paths(spark):
    rows = [*combinations(range(4), 2), *combinations(range(4, 8), 2), (3, 4)]
    got = {(r.s, r.t): r.mf for r in flow.flow_matrix(edges(spark, rows)).collect()}
    assert got[(0, 7)] == 1 and got[(0, 1)] == 3
    paths = flow.edge_disjoint_paths(edges(spark, rows), 0, 2)
    used = [tuple(sorted(p)) for path in paths for p in zip(path, path[1:])]
    assert len(paths) == 3 and len(used) == len(set(used))


@pytest.mark.parametrize("options", [{"batch": 1, "star": False, "peel": False}, {"batch": 7, "star": False, "peel": True}, {"batch": 256, "star": True, "peel": True}])
def test_cut_tree_gives_every_flow(spark, options):
    rng = random.Random(11)
    rows = [(a, b, rng.randint(1, 3)) for a, b in combinations(range(11), 2) if rng.random() < 0.3] + [(20, 21, 2), (21, 22, 1)]
    g = edges(spark, rows, cap="cap")
    want = {(r.s, r.t): r.mf for r in flow.flow_matrix(g).collect()}
    tree = cut_tree.build_cut_tree(g, **options)
    pairs = spark.createDataFrame(list(want), "s bigint, t bigint")
    assert {(r.s, r.t): r.mf for r in cut_tree.flow_by_path(tree, pairs).collect()} == want
    index = cut_tree.merge_index(tree)
    assert {(r.s, r.t): r.mf for r in cut_tree.flow_by_nca(index, pairs).collect()} == want
    sources = spark.createDataFrame([(s, s) for s in {p[0] for p in want}], "qid bigint, source bigint")
    rows = cut_tree.flow_by_interval(index, sources, pairs.select(F.col("s").alias("qid"), F.col("t").alias("node"))).collect()
    assert {(r.qid, r.node): r.mf for r in rows} == want
    local = [(r.node, r.parent, r.flow) for r in tree.tree.collect()]
    first = cut_tree.heap_order(local, 20)
    assert first == sorted(((t if s == 20 else s, f) for (s, t), f in want.items() if 20 in (s, t) and f), key=lambda x: (-x[1], x[0]))


def test_methods_agree_on_random_graphs(spark):
    rng = random.Random(2)
    g = edges(spark, [(a, b) for a, b in combinations(range(30), 2) if rng.random() < 0.12])
    h = edges(spark, [(a, b) for a, b in combinations(range(30), 2) if rng.random() < 0.2])
    pair, index = Pair(g, h), cut_tree.merge_index(cut_tree.build_cut_tree(h))
    s = G.sample_sources(g.nodes(), 4)
    for k, score in ((3, scorers.PRODUCT), (40, scorers.PRODUCT), (5, scorers.metric_sum(0.3, 0.7))):
        want = sorted(tuple(r) for r in topk.exhaustive(pair, s, k, score, index).rows.select("qid", "rank", "node", "score").collect())
        for a in (topk.expand_probe(pair, s, k, score), topk.expand_lookup(pair, index, s, k, score), topk.tree_scan(pair, index, s, k, score), topk.two_sided(pair, index, s, k, score), topk.two_sided(pair, index, s, k, score, schedule=(2, 1))):
            assert sorted(tuple(r) for r in a.rows.select("qid", "rank", "node", "score").collect()) == want
    rows = skyline.all_distances(pair, index, s)
    front = {tuple(r) for r in skyline.skyline_pairwise(rows, ["sp", "fd"]).collect()}
    for got in (skyline.skyline_scan(pair, index, s), skyline.skyline_window(rows), skyline.skyline_general(rows, ["sp", "fd"])):
        assert {tuple(r) for r in got.select("qid", "node", "sp", "fd").collect()} == front


def test_weighted_paths(spark):
    g = G.from_edges(spark.createDataFrame([(0, 1, 5.0), (0, 2, 1.0), (2, 1, 1.5), (1, 3, 2.0)], "src bigint, dst bigint, w double"), weight="w")
    got = expand.weighted_distances(g, spark.createDataFrame([(0, 0)], "qid bigint, source bigint"), delta=1.0)
    assert {r.node: r.sp for r in got.collect()} == {0: 0.0, 1: 2.5, 2: 1.0, 3: 4.5}


def test_edge_cases(spark, example):
    pair, index, _ = example
    rows = [(1, 1), (1, 2), (2, 1), (None, 3)]
    assert [tuple(r)[:2] for r in edges(spark, rows).edges.collect()] == [(1, 2)]
    lost = spark.createDataFrame([(0, 99)], "qid bigint, source bigint")
    assert topk.expand_lookup(pair, index, lost, 3).rows.isEmpty()
    assert topk.expand_probe(pair, lost, 3).rows.isEmpty()
    with pytest.raises(ValueError):
        G.checked(G.from_edges(spark.createDataFrame([(1, 2, 0.0)], "src bigint, dst bigint, w double"), weight="w"))
    with pytest.raises(ValueError):
        Pair(pair.g, pair.h, ceiling=2).limit()
    with pytest.raises(ValueError):
        scorers.assert_monotone(spark, scorers.ExprScore(spark, "d1 - d2"))
    scorers.assert_monotone(spark, scorers.PRODUCT)
    with pytest.raises(Exception, match="reaches"):
        spark.createDataFrame([(1, 12)], "a bigint, b bigint").select(scorers.lexicographic(10.0).of("a", "b")).collect()


def test_four_cases(spark):
    """Near and strong comes first, far and weak last."""
    rows = spark.createDataFrame([("near strong", 1, 2), ("near weak", 1, 8), ("far strong", 5, 2), ("far weak", 5, 8)], "name string, sp bigint, fd bigint")
    got = [r.name for r in rows.withColumn("s", scorers.PRODUCT.of("sp", "fd")).orderBy("s").collect()]
    assert got[0] == "near strong" and got[-1] == "far weak"


def test_planner(example, spark):
    pair, index, s = example
    assert plan(ProximitySpec(pair, s, ("topk", 3))) == "expand_probe"
    assert plan(ProximitySpec(pair, s, ("topk", 3), index=index)) == "expand_lookup"
    for m in ("auto", "exhaustive", "tree_scan", "two_sided"):
        assert {r.node for r in execute(ProximitySpec(pair, s, ("topk", 3), index=index, method=m)).collect()} == {2, 3, 5}
    assert execute(ProximitySpec(pair, s, ("within", 10), index=index)).count() == 4


def test_lookup_plans(spark, example):
    """No Python in the interval lookup, and equi-joins alone in the lookups of ancestors, pairs and communities."""
    pair, index, s = example
    plan_of = lambda df: df._jdf.queryExecution().executedPlan().toString()
    text = plan_of(cut_tree.flow_by_interval(index, s, expand.hop_distances(pair.g, s)))
    assert "Python" not in text and "Pandas" not in text
    pairs = spark.createDataFrame([(1, 2), (3, 8)], "s bigint, t bigint")
    for df in (cut_tree.ancestors(index, s), cut_tree.flow_by_nca(index, pairs), cut_tree.communities(index, 2)):
        assert "NestedLoop" not in plan_of(df) and "CartesianProduct" not in plan_of(df)


def test_expansion_leaves_its_arcs_where_they_are(spark, example):
    pair, _, s = example
    run = expand.Expansion(pair.g, s)
    step = run.frontier.hint("merge").join(run.arcs, F.col("node") == F.col("src"))
    text = step._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in text and text.count("Exchange hashpartitioning") <= 1
    run.close()


def test_stabbing_join(spark):
    rng = random.Random(1)
    spans = [(i, *sorted((rng.randrange(37), rng.randrange(37)))) for i in range(60)]
    got = relational.stab_join(spark.range(37).withColumnRenamed("id", "p"), "p", spark.createDataFrame(spans, "i int, lo bigint, hi bigint"), "lo", "hi", 37)
    assert sorted((r.p, r.i) for r in got.collect()) == sorted((p, i) for p in range(37) for i, a, b in spans if a <= p <= b)


def test_components_with_hubs(spark, monkeypatch):
    rng = random.Random(7)
    rows = [(0, i) for i in range(1, 60)] + [(100 + rng.randrange(40), 100 + rng.randrange(40)) for _ in range(30)]
    lead = list(range(200))
    for _ in range(40):
        for a, b in rows:
            lead[a] = lead[b] = min(lead[a], lead[b])
    want = {v: lead[v] for e in rows for v in e if e[0] != e[1]}
    for hub in (5, 1000):
        monkeypatch.setattr(G, "HUB_EDGES", hub)
        assert {r.node: r.component for r in G.connected_components(edges(spark, rows)).collect()} == want


def test_supersteps_and_star_tree(spark):
    rng = random.Random(13)
    rows = [(a, b, rng.randint(1, 4)) for a, b in combinations(range(9), 2) if rng.random() < 0.4] + [(20, 21, 3), (21, 22, 1)]
    g = edges(spark, rows, cap="cap")
    want = {(r.s, r.t): r.mf for r in flow.flow_matrix(g).collect()}
    pairs = spark.createDataFrame([(s, t) for s, t in want], "s bigint, t bigint")
    assert {(r.s, r.t): r.mf for r in flow.flow_pairs(g, pairs, engine="superstep").collect()} == want
    star, odd = cut_tree.star_tree(g)
    rows = {r.node: (r.parent, r.flow) for r in star.tree.collect()}
    caps = {r.node: r.cap for r in g.degrees().collect()}
    assert all(f == want[tuple(sorted((n, p)))] for n, (p, f) in rows.items() if p is not None)
    assert {r.node for r in odd.collect()} == {n for n, (p, f) in rows.items() if p is not None and f < caps[n]}


def test_sp_on_demand_lookups_and_schedules(spark, example):
    pair, index, s = example
    tree = cut_tree.build_cut_tree(pair.h)
    want = [(2, 6), (3, 6), (5, 6)]
    answers = [topk.tree_scan(pair, index, s, 3, sp_mode="on_demand"), topk.two_sided(pair, index, s, 3, schedule="adaptive")]
    answers += [topk.expand_lookup(pair, index, s, 3, lookup=x, tree=tree, matrix=flow.flow_matrix(pair.h), count=False) for x in ("path", "nca", "matrix")]
    for a in answers:
        assert [(r.node, r.score) for r in a.rows.orderBy("rank").collect()] == want
    assert answers[1].notes["schedule"][0] >= 1


def test_saved_tables(spark, tmp_path):
    g = edges(spark, [(1, 2), (2, 3)])
    tables.save_graph(g, "graphprox_test_graph", 2)
    assert spark.table("graphprox_test_graph").count() == 4
    spark.sql("DROP TABLE graphprox_test_graph")
    tables.export(g.edges, str(tmp_path / "out"))
    assert spark.read.option("header", True).csv(str(tmp_path / "out")).count() == 2


def test_generators_and_source(spark):
    g = generators.random_graph(spark, 500, 3000)
    assert abs(g.edges.count() - 3000) < 150
    assert {tuple(r) for r in g.edges.collect()} == {tuple(r) for r in generators.random_graph(spark, 500, 3000).edges.collect()}
    top = generators.power_law_graph(spark, 2000, 8000).degrees().agg(F.max("degree"), F.avg("degree")).first()
    assert top[0] > 10 * top[1]
    spark.dataSource.register(generators.GraphGenerator)
    assert spark.read.format("graphgen").option("nodes", 50).option("edges", 200).load().count() == 200


def test_edge_list_formats(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# comment\n1 2\n2 3 4.5 7\n")
    got = {(r.src, r.dst): (r.weight, r.cap) for r in tables.read_edges(spark, str(tmp_path / "e.txt"), "text").edges.collect()}
    assert got == {(1, 2): (1.0, 1), (2, 3): (4.5, 7)}
    g = edges(spark, [(1, 2), (2, 3)])
    for form in ("parquet", "orc", "json", "csv"):
        g.edges.write.format(form).save(str(tmp_path / form))
        assert {tuple(r)[:2] for r in tables.read_edges(spark, str(tmp_path / form), form).edges.collect()} == {(1, 2), (2, 3)}


def test_relational(spark):
    a = spark.createDataFrame([(1, 5), (1, 9), (2, 3)], "k int, at int")
    b = spark.createDataFrame([(1, 4, "x"), (1, 9, "y")], "k int, at int, v string")
    assert sorted((r.k, r.at, r.v) for r in relational.as_of(a, b, "k", "at", "v").collect()) == [(1, 5, "x"), (1, 9, "y"), (2, 3, None)]
    spans = spark.createDataFrame([(0, 4), (8, 30)], "low int, high int")
    assert sorted((r.at, r.low) for r in relational.range_join(a, spans, "at", "low", "high", 5).collect()) == [(3, 0), (9, 8)]


def test_components_and_numbers(spark):
    g = edges(spark, [(5, 1), (1, 2), (7, 8)])
    assert {r.node: r.component for r in G.connected_components(g).collect()} == {1: 1, 2: 1, 5: 1, 7: 7, 8: 7}
    ids = G.numbered(spark.createDataFrame([("b",), ("a",), ("c",), ("a",)], "key string"))
    assert {r.key: r.node for r in ids.collect()} == {"a": 0, "b": 1, "c": 2}


def test_compare(spark):
    exact = spark.createDataFrame([(0, 1, 2.0), (0, 2, 4.0)], "qid bigint, node bigint, score double")
    assert tuple(metric.compare(exact.where("node = 1"), exact).first()) == (0, 0.5, 1.0)
    assert isinstance(pd.DataFrame(), pd.DataFrame)


def test_missing_nodes_and_tree_bound(spark):
    g, h = edges(spark, [(1, 2), (2, 3), (3, 4), (1, 9)]), edges(spark, [(1, 2), (2, 3), (1, 3), (3, 4)])
    index = cut_tree.merge_index(cut_tree.build_cut_tree(h))
    s = spark.createDataFrame([(0, 1)], "qid bigint, source bigint")
    for missing, nodes in (("exclude", {2, 3, 4}), ("zero_flow", {2, 3, 4, 9})):
        pair = Pair(g, h, missing=missing)
        want = {(r.node, r.score) for r in topk.exhaustive(pair, s, 9).rows.collect()}
        assert {n for n, _ in want} == nodes
        for a in (topk.expand_lookup(pair, index, s, 9), topk.expand_lookup(pair, index, s, 9, bound="tree"), topk.expand_probe(pair, s, 9), topk.two_sided(pair, index, s, 9)):
            assert {(r.node, r.score) for r in a.rows.collect()} == want


def test_sampled_flows(spark):
    g = edges(spark, list(combinations(range(40), 2)))
    pairs = spark.createDataFrame([(0, 1), (5, 9)], "s bigint, t bigint")
    assert all(25 < r.mf < 55 for r in flow.sampled_flow_pairs(g, pairs, 0.6).collect())


@pytest.mark.parametrize("random_access", [True, False])
def test_threshold_merge_equals_brute_force(spark, random_access):
    rng = random.Random(31)
    scores = {"max": (scorers.MAX, max), "product": (scorers.PRODUCT, lambda a, b, c: a * b * c)}
    for name, (scorer, plain) in scores.items():
        # list c follows the others backwards: its best nodes stand last in a and b
        rows = [(q, n, float(rng.randint(1, 6)), float(rng.randint(1, 6)), float(rng.randint(1, 6))) for q in range(6) for n in range(40)]
        rows += [(q, n, 1.0, 1.0, 6.0) for q in range(6) for n in range(40, 50)]
        got = {}
        lists = {c: spark.createDataFrame([(r[0], r[1], r[2 + i]) for r in rows], "qid bigint, node bigint, d double") for i, c in enumerate("abc")}
        for r in topk.threshold_merge(lists, 7, scorer, random_access=random_access).collect():
            got.setdefault(r.qid, {})[r.rank] = (r.score, r.node)
        for q in range(6):
            want = sorted((plain(*r[2:]), r[1]) for r in rows if r[0] == q)[:7]
            assert [got[q][i + 1] for i in range(7)] == want, (name, q)
