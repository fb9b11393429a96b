"""Nodes that no other node beats in all distances."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import Scratch, saved, ship
from .cut_tree import MergeIndex, ancestors, held_ancestors, with_flow
from .topk import Pair


def skyline_scan(pair: Pair, index: MergeIndex, sources: DataFrame, limit: int | None = None) -> DataFrame:
    """(qid, node, sp, fd) in two distances: batch by batch of the expansion, a flow distance stays if it is below all of nearer nodes.

    A query ends once its best flow distance is the least that its source's capacity allows.
    """
    spark, ceiling, scratch = pair.g.spark, pair.limit(), Scratch(pair.g.spark)
    mine = scratch.small(sources.join(pair.caps(), F.col("source") == F.col("node")).select("qid", "source", (F.lit(ceiling) - F.col("cap")).alias("least")), "queries")
    anc = held_ancestors(index, ancestors(index, mine.select("qid", "source")).drop("anc"), scratch)
    leaf = index.leaf_order.select("node", "pos")
    run = pair.expansion(mine.select("qid", "source"))
    out, so_far, active = None, None, mine.select("qid")
    while True:
        batch = run.step(active)
        if batch is None:
            break
        rows = with_flow(index, batch.join(leaf, "node").join(anc, "qid")).select("qid", "node", "sp", (F.lit(ceiling) - F.col("mf")).alias("fd"))
        won = skyline_window(scratch.saved(rows, "batch"))
        if so_far is not None:
            won = won.join(so_far, "qid", "left").where("was is null or fd < was").select("qid", "node", "sp", "fd")
        won = saved(spark, won, "skyline")
        out = won if out is None else out.unionByName(won)
        low = won.groupBy("qid").agg(F.min("fd").alias("was"))
        so_far = scratch.small((low if so_far is None else so_far.unionByName(low)).groupBy("qid").agg(F.min("was").alias("was")), "best")
        active = scratch.small(mine.join(active, "qid", "left_semi").join(so_far, "qid", "left").where("was is null or was > least").select("qid"), "active")
        if active.isEmpty():
            break
    if out is None:
        out = spark.createDataFrame([], f"qid bigint, node bigint, sp {run.kind}, fd bigint")
    run.close()
    scratch.clear()
    if limit is not None:
        out = out.withColumn("r", F.row_number().over(Window.partitionBy("qid").orderBy("sp", "node"))).where(F.col("r") <= limit).drop("r")
    return out


def skyline_window(rows: DataFrame) -> DataFrame:
    """The same from materialised (qid, node, sp, fd): the least fd of each sp against a running least over smaller sp."""
    low = rows.groupBy("qid", "sp").agg(F.min("fd").alias("low"))
    before = F.min("low").over(Window.partitionBy("qid").orderBy("sp").rowsBetween(Window.unboundedPreceding, -1))
    keep = low.withColumn("before", before).where("before is null or low < before").select("qid", "sp", F.col("low").alias("fd"))
    return rows.join(keep, ["qid", "sp", "fd"]).select("qid", "node", "sp", "fd")


def _front(pdf: pd.DataFrame, dims: list[str], block: int = 256) -> pd.DataFrame:
    """Rows that no other row beats. By rising sum of the distances a row can only be beaten by an earlier one, so blocks meet the front so far."""
    values = pdf[dims].to_numpy(dtype=float)
    order = values.sum(axis=1).argsort(kind="stable")
    front, kept = np.zeros((0, len(dims))), []
    for at in range(0, len(order), block):
        mine = order[at : at + block]
        for against in (front, None):
            v = values[mine]
            f = v if against is None else against
            beaten = np.zeros(len(mine), bool)
            for k in range(0, len(f), 4096):
                part = f[None, k : k + 4096]
                beaten |= ((part <= v[:, None]).all(2) & (part < v[:, None]).any(2)).any(1)
            mine = mine[~beaten]
        front = np.concatenate([front, values[mine]])
        kept.append(mine)
    return pdf.iloc[np.concatenate(kept)] if kept else pdf


#: Parts in which the fronts of one query are compared, round by round.
FRONT_PARTS = (64, 8, 1)


def skyline_general(rows: DataFrame, dims: list[str]) -> DataFrame:
    """Any number of distances: tasks keep the fronts of their rows, which then meet in fewer and fewer parts a query."""
    ship(rows.sparkSession)

    def local(batches):
        for p in batches:
            yield pd.concat([_front(g, dims) for _, g in p.groupby("qid")]) if len(p) else p

    kept = rows.mapInPandas(local, rows.schema)
    for parts in FRONT_PARTS:
        kept = kept.groupBy("qid", F.pmod(F.xxhash64(*dims), F.lit(parts))).applyInPandas(lambda p: _front(p, dims), rows.schema)
    return kept


def skyline_pairwise(rows: DataFrame, dims: list[str]) -> DataFrame:
    """By the definition, for small sets: no row that is nowhere larger and somewhere smaller."""
    a, b = rows.alias("a"), rows.alias("b")
    no_worse = F.lit(True)
    better = F.lit(False)
    for d in dims:
        no_worse &= F.col(f"b.{d}") <= F.col(f"a.{d}")
        better |= F.col(f"b.{d}") < F.col(f"a.{d}")
    return a.join(b, (F.col("a.qid") == F.col("b.qid")) & no_worse & better, "left_anti")


def by_dominance(rows: DataFrame, front: DataFrame, dims: list[str]) -> DataFrame:
    """``front`` with the number of rows that each member beats, for answers that are too long."""
    a, b = front.alias("a"), rows.alias("b")
    beats = F.col("a.qid") == F.col("b.qid")
    strict = F.lit(False)
    for d in dims:
        beats &= F.col(f"a.{d}") <= F.col(f"b.{d}")
        strict |= F.col(f"a.{d}") < F.col(f"b.{d}")
    return a.join(b, beats & strict, "left").groupBy(*[F.col(f"a.{c}").alias(c) for c in front.columns]).agg(F.count(F.col("b.node")).alias("beaten"))


def all_distances(pair: Pair, index: MergeIndex, sources: DataFrame) -> DataFrame:
    """(qid, node, sp, fd) of every node reachable."""
    from .cut_tree import flow_by_interval

    rows = flow_by_interval(index, sources, pair.paths(sources))
    return rows.select("qid", "node", "sp", (F.lit(pair.limit()) - F.col("mf")).alias("fd"))
