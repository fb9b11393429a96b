"""What is asked, and which method answers it."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from ..functions.scorers import PRODUCT, Scorer
from ..graph import checked
from ..operators import skyline, topk
from ..operators.cut_tree import MergeIndex
from ..operators.topk import Pair

#: Rows of a one-to-all path table that may be materialised for the methods that need it.
MAX_MATERIALISED_ROWS = 2_000_000_000


@dataclass
class ProximitySpec:
    """``goal``: ("topk", k), ("within", radius) or ("skyline",). ``method`` "auto" leaves the choice to :func:`plan`."""

    pair: Pair
    sources: DataFrame
    goal: tuple
    scorer: Scorer = PRODUCT
    index: MergeIndex | None = None
    method: str = "auto"
    options: dict = field(default_factory=dict)


def plan(spec: ProximitySpec) -> str:
    """Without an index the expanding method with real flows; with one the lookup method, unless a hint says otherwise.

    The methods that materialise all paths are refused where queries times nodes exceed the budget.
    """
    kind = spec.goal[0]
    if kind == "skyline" or kind == "within":
        if spec.index is None:
            raise ValueError("needs a merge index")
        return kind
    method = spec.method
    if method == "auto":
        return "expand_lookup" if spec.index else "expand_probe"
    if method in ("tree_scan", "two_sided") and spec.sources.count() * spec.pair.caps().count() > MAX_MATERIALISED_ROWS:
        raise ValueError(f"{method} would materialise more than {MAX_MATERIALISED_ROWS} paths; expand_lookup or auto does not")
    return method


def execute(spec: ProximitySpec) -> DataFrame:
    checked(spec.pair.g)
    checked(spec.pair.h)
    method = plan(spec)
    p, s = spec.pair, spec.sources
    if method == "skyline":
        return skyline.skyline_scan(p, spec.index, s, **spec.options)
    if method == "within":
        return topk.within(p, spec.index, s, spec.goal[1], spec.scorer)
    k = spec.goal[1]
    if method == "expand_probe":
        return topk.expand_probe(p, s, k, spec.scorer, **spec.options).rows
    if method == "exhaustive":
        return topk.exhaustive(p, s, k, spec.scorer, spec.index).rows
    run = {"expand_lookup": topk.expand_lookup, "tree_scan": topk.tree_scan, "two_sided": topk.two_sided}[method]
    return run(p, spec.index, s, k, spec.scorer, **spec.options).rows


def proximity(spark: SparkSession, g_view: str, h_view: str, source: int, k: int, **options) -> DataFrame:
    """SQL users: edges in two temporary views (src, dst[, weight, cap]); the k nearest of one node."""
    from ..graph import from_edges

    def graph(view: str):
        t = spark.table(view)
        return from_edges(t, weight="weight" if "weight" in t.columns else None, cap="cap" if "cap" in t.columns else None).materialised()

    sources = spark.createDataFrame([(0, source)], "qid bigint, source bigint")
    return execute(ProximitySpec(Pair(graph(g_view), graph(h_view)), sources, ("topk", k), **options))
