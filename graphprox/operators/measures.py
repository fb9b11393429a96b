"""Measures behind one protocol, so that any of them can be ranked with any other."""

from __future__ import annotations

from dataclasses import dataclass
from typing import Protocol

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.scorers import Scorer
from ..graph import Graph
from .cut_tree import MergeIndex, flow_by_interval
from .expand import distances, restart_walk
from .topk import Pair, threshold_merge


class Measure(Protocol):
    """A distance from each source to the nodes that it knows. ``metric``: whether it keeps the triangle inequality."""

    metric: bool

    def one_to_all(self, sources: DataFrame) -> DataFrame:
        """(qid, node, d) without the source; smaller is nearer."""
        ...


@dataclass
class PathDistance:
    """Path length: hops, or the sum of a column of weights."""

    graph: Graph
    weight: str | None = None
    metric = True

    def one_to_all(self, sources: DataFrame) -> DataFrame:
        return distances(self.graph, sources, self.weight).where("sp > 0").select("qid", "node", F.col("sp").alias("d"))


@dataclass
class FlowDistance:
    """The ceiling less the maximum flow, read off the merge index."""

    pair: Pair
    index: MergeIndex
    metric = True

    def one_to_all(self, sources: DataFrame) -> DataFrame:
        rows = sources.join(self.index.leaf_order.select("node"), F.col("node") != F.col("source")).select("qid", "node")
        return flow_by_interval(self.index, sources, rows).select("qid", "node", (F.lit(self.pair.limit()) - F.col("mf")).cast("bigint").alias("d"))


@dataclass
class RestartWalk:
    """One less the probability that a walk which restarts at the source stands at the node; no triangle inequality."""

    graph: Graph
    restart: float = 0.15
    iters: int = 10
    metric = False

    def one_to_all(self, sources: DataFrame) -> DataFrame:
        p = restart_walk(self.graph, sources, self.restart, self.iters)
        return p.join(sources, "qid").where("node <> source").select("qid", "node", (1 - F.col("p")).alias("d"))


def topk_many(measures: dict[str, Measure], sources: DataFrame, k: int, scorer: Scorer, random_access: bool = True) -> DataFrame:
    """(qid, rank, node, score): the k best by a score over any number of measures, by the threshold merge of their orders."""
    return threshold_merge({name: m.one_to_all(sources) for name, m in measures.items()}, k, scorer, random_access)
