"""The relational operators around the methods, as small reusable plans."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def semi(rows: DataFrame, nodes: DataFrame, on: str) -> DataFrame:
    return rows.join(nodes.select(on), on, "left_semi")


def anti(rows: DataFrame, nodes: DataFrame, on: str) -> DataFrame:
    return rows.join(nodes.select(on), on, "left_anti")


def range_join(left: DataFrame, right: DataFrame, at: str, low: str, high: str, width: int) -> DataFrame:
    """Rows of ``left`` with ``at`` inside [low, high] of ``right``, by buckets of ``width``: an equi-join, no nested loop."""
    a = left.withColumn("_b", F.floor(F.col(at) / width))
    b = right.withColumn("_b", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return a.join(b, "_b").where(F.col(at).between(F.col(low), F.col(high))).drop("_b")


def stab_join(points: DataFrame, at: str, intervals: DataFrame, low: str, high: str, size: int) -> DataFrame:
    """Rows of ``points`` with each of the ``intervals`` [low, high] that holds ``at``; both lie in 0 .. size - 1.

    An interval is cut into dyadic blocks, at most two a level, and a point lies in one block of each level: an equi-join whose
    matches are the answer, however long the intervals are. Meant for few points and many intervals.
    """
    top = max(1, int(size).bit_length())
    levels = F.sequence(F.lit(0), F.lit(top))
    block = lambda level, index: F.struct(level.alias("_level"), index.cast("bigint").alias("_index"))
    a = points.withColumn("_block", F.explode(F.transform(levels, lambda k: block(k, F.call_function("shiftright", F.col(at).cast("bigint"), k)))))
    up = lambda k: F.call_function("shiftright", F.col(low).cast("bigint") + F.call_function("shiftleft", F.lit(1).cast("bigint"), k) - 1, k)
    down = lambda k: F.call_function("shiftright", F.col(high).cast("bigint") + 1, k)
    ends = F.transform(levels, lambda k: F.filter(F.array(F.when((up(k) < down(k)) & (up(k) % 2 == 1), block(k, up(k))), F.when((up(k) < down(k)) & (down(k) % 2 == 1), block(k, down(k) - 1))), lambda x: x.isNotNull()))
    b = intervals.withColumn("_block", F.explode(F.flatten(ends)))
    split = lambda df: df.select("*", "_block._level", "_block._index").drop("_block")
    return split(a).join(split(b), ["_level", "_index"]).drop("_level", "_index")


def as_of(left: DataFrame, right: DataFrame, by: str, at: str, value: str) -> DataFrame:
    """``left`` with the last ``value`` of ``right`` at or before ``at``, inside ``by``: one sort, no join."""
    a = left.select(*left.columns, F.lit(1).alias("_side"), F.lit(None).cast(right.schema[value].dataType).alias("_v"))
    b = right.select(F.col(by), F.col(at), F.lit(0).alias("_side"), F.col(value).alias("_v"))
    both = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(by).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last("_v", ignorenulls=True).over(w)).where("_side = 1").drop("_side", "_v")


def cosine(a: str, b: str):
    """Column: cosine of two arrays in double precision."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, p: s + p)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))
