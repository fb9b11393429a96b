"""Grouped and table functions for SQL users."""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf


def top_k_by(score: Column | str, node: Column | str, k: int) -> Column:
    """The k (score, node) pairs with the least scores of a group, as a built-in aggregate."""
    return F.slice(F.sort_array(F.collect_list(F.struct(F.col(score).alias("score"), F.col(node).alias("node")))), 1, k)


@pandas_udf(T.DoubleType())
def kth_score(score: pd.Series, k: pd.Series) -> float:
    """Grouped aggregate: the k-th least score, null if there are fewer."""
    n = int(k.iloc[0])
    return float(heapq.nsmallest(n, score)[-1]) if len(score) >= n else None


@udtf(returnType=T.StructType([T.StructField("qid", T.LongType()), T.StructField("rank", T.IntegerType()), T.StructField("node", T.LongType()), T.StructField("score", T.DoubleType()), T.StructField("accesses", T.IntegerType())]))
class TopKInBall:
    """TABLE(rows of one query: qid, node, sp, mf, cap_s, ceiling, k): the expanding method with a real heap, one node at a time."""

    def __init__(self):
        self.rows = []

    def eval(self, row):
        self.rows.append((row["sp"], row["node"], row["mf"], row["cap_s"], row["ceiling"], row["k"], row["qid"]))

    def terminate(self):
        heap: list[tuple[float, float]] = []
        pulls = 0
        for sp, node, mf, cap, ceiling, k, qid in sorted(self.rows):
            pulls += 1
            if len(heap) == k and sp * (ceiling - cap) > -heap[0][0]:
                break
            item = (-float(sp * (ceiling - mf)), -node)
            if len(heap) < k:
                heapq.heappush(heap, item)
            elif item > heap[0]:
                heapq.heapreplace(heap, item)
        for rank, (s, n) in enumerate(sorted(heap, reverse=True), 1):
            yield self.rows[0][6], rank, -n, -s, pulls


def register(spark: SparkSession) -> None:
    spark.udtf.register("topk_in_ball", TopKInBall)
    spark.udf.register("kth_score", kth_score)
