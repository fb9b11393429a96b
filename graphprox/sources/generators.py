"""Random graphs: uniform, and with degrees that follow a power law; a Python data source over both."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..graph import Graph, from_edges


def random_graph(spark: SparkSession, n: int, m: int | None = None, p: float | None = None, seed: int = 1) -> Graph:
    """About ``m`` (or p n (n - 1) / 2) distinct uniform edges over nodes 0 .. n - 1: draws, deduplicated, a little over-drawn."""
    m = round(p * n * (n - 1) / 2) if m is None else m
    pairs = n * (n - 1) / 2
    draws = math.ceil(-pairs * math.log1p(-min(m / pairs, 0.999)))  # so many draws hit m distinct pairs in the mean
    uniform = lambda k: F.pmod(F.xxhash64(F.lit(seed), F.lit(k), "id"), F.lit(n))
    loops = math.ceil(draws * n / (n - 1))
    return from_edges(spark.range(loops).select(uniform(1).alias("src"), uniform(2).alias("dst")))


def power_law_graph(spark: SparkSession, n: int, m: int, exponent: float = 2.3, seed: int = 1) -> Graph:
    """About ``m`` edges; node r has expected degree in proportion to (r + 1) ** (-1 / (exponent - 1)), by inverse transform."""
    a = 1 - 1 / (exponent - 1)
    def end(k: int):
        u = (F.pmod(F.xxhash64(F.lit(seed), F.lit(k), "id"), F.lit(1 << 40)) + 0.5) / (1 << 40)
        return F.least(F.floor(F.pow(u, F.lit(1 / a)) * n), F.lit(n - 1))
    return from_edges(spark.range(int(m * 1.15)).select(end(1).alias("src"), end(2).alias("dst")))


def _drawn(key: str, k: int, seed: int):
    """The k-th 48-bit draw of a row, from a digest of its key: the same in any engine."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}-{k}-"), F.col(key).cast("string")).cast("binary")), 1, 12), 16, 10).cast("bigint")


def random_graph_of(rows: DataFrame, key: str, n: int, seed: int = 1) -> Graph:
    """One uniform draw of an edge over nodes 0 .. n - 1 for each row, by its key; loops and repeats go."""
    ends = [(_drawn(key, k, seed) % n).alias(name) for k, name in ((1, "src"), (2, "dst"))]
    return from_edges(rows.select(*ends))


def power_law_graph_of(rows: DataFrame, key: str, n: int, exponent: float = 2.3, seed: int = 1) -> Graph:
    """The same with ends as in :func:`power_law_graph`."""
    a = 1 - 1 / (exponent - 1)
    ends = [F.least(F.floor(F.pow((_drawn(key, k, seed) + 0.5) / float(1 << 48), F.lit(1 / a)) * n), F.lit(n - 1)).alias(name) for k, name in ((1, "src"), (2, "dst"))]
    return from_edges(rows.select(*ends))


class _Slice(InputPartition):
    def __init__(self, low: int, high: int):
        self.low, self.high = low, high


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.m = int(options.get("nodes", 1000)), int(options.get("edges", 5000))
        self.seed, self.parts = int(options.get("seed", 1)), int(options.get("partitions", 4))

    def partitions(self):
        cuts = [self.m * k // self.parts for k in range(self.parts + 1)]
        return [_Slice(a, b) for a, b in zip(cuts, cuts[1:])]

    def read(self, part):
        rng = np.random.default_rng([self.seed, part.low])
        size = part.high - part.low
        src, dst = rng.integers(0, self.n, size), rng.integers(0, self.n, size)
        yield pa.RecordBatch.from_arrays([pa.array(src), pa.array(dst), pa.array(np.ones(size)), pa.array(np.ones(size, np.int64))], names=["src", "dst", "weight", "cap"])


class GraphGenerator(DataSource):
    """spark.read.format("graphgen").option("nodes", ...).option("edges", ...).load(): uniform draws, loops and repeats included."""

    @classmethod
    def name(cls) -> str:
        return "graphgen"

    def schema(self) -> str:
        return "src bigint, dst bigint, weight double, cap bigint"

    def reader(self, schema):
        return _Reader(self.options)
