"""Registered queries against their SQL on the smallest tables; the entry works with and without the text operators."""

import glob
import os
import subprocess
import sys

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
CHECKED = ["graph_co_return", "graph_page_link", "hop_levels", "topk_expand_lookup", "topk_expand_probe", "skyline_co_return", "sorted_access_tree_scan", "sorted_access_two_sided", "probe_counts", "stream_sliding_graph", "op_asof", "op_udtf_ball"]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"create view {os.path.basename(p)[:-8]} as select * from '{p}'")
    return c


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, duck, name):
    rows = [r.asDict() for r in entry.queries()[name](spark, SF).collect()]
    cur = duck.execute(entry.oracle_sql()[name])
    names = [d[0] for d in cur.description]
    want = [dict(zip(names, r)) for r in cur.fetchall()]
    key = lambda x: repr([x[c] for c in sorted(names)])
    assert sorted(map(key, rows)) == sorted(map(key, want))


def test_entry(spark):
    assert entry.entry(spark).count() == 20


def test_rest_imports_without_text_operators():
    code = "import sys; sys.modules['graphprox.llm'] = None; sys.modules['corpus_pipeline'] = None; import __spark_entry__ as e; q = e.queries(); assert 'hop_levels' in q and not any(x.startswith('op1_') for x in q)"
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    subprocess.run([sys.executable, "-c", code], cwd=root, check=True)
