"""Monotone scores over per-graph distances, as column expressions."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Scorer:
    """``template`` is SQL over d1 ... dm, the distances in order; it must not fall when any of them rises."""

    template: str
    name: str = "expr"
    metric: bool = False

    def of(self, *distances: Column | str) -> Column:
        sql_names = [f"d{i + 1}" for i in range(len(distances))]
        cols = [F.col(d) if isinstance(d, str) else d for d in distances]
        holder = F.struct(*[c.alias(n) for c, n in zip(cols, sql_names)])
        # one expression: the template's names are fields of the struct, bound through a lambda
        return F.get(F.transform(F.array(holder), lambda row: _bind(self.template, row, len(distances))), F.lit(0))


def _bind(template: str, row: Column, m: int) -> Column:
    kinds = {"product": lambda d: _fold(d, lambda a, b: a * b), "min": lambda d: F.least(*d) if len(d) > 1 else d[0], "max": lambda d: F.greatest(*d) if len(d) > 1 else d[0]}
    d = [row[f"d{i + 1}"] for i in range(m)]
    if template in kinds:
        return kinds[template](d)
    kind, _, args = template.partition(":")
    values = [float(x) for x in args.split(",") if x]
    if kind == "sum":
        return _fold([F.lit(w) * x for w, x in zip(values, d)], lambda a, b: a + b)
    if kind == "power":
        return _fold([F.pow(x, F.lit(w)) for w, x in zip(values, d)], lambda a, b: a * b)
    if kind == "only":
        return d[int(values[0])]
    if kind == "lex":
        too_large = F.raise_error(F.lit(f"a second distance reaches {values[0]}")).cast("double")
        return F.when(d[1] >= values[0], too_large).otherwise(d[0] * F.lit(values[0]) + d[1])
    raise ValueError(f"no such score: {template}")


def _fold(items, f):
    out = items[0]
    for x in items[1:]:
        out = f(out, x)
    return out


PRODUCT = Scorer("product", "product")
MIN = Scorer("min", "min")
MAX = Scorer("max", "max")
ONLY_SP = Scorer("only:0", "only_sp")
ONLY_FD = Scorer("only:1", "only_fd")


def metric_sum(w1: float = 0.5, w2: float = 0.5) -> Scorer:
    """w1 sp + w2 fd with w1 + w2 = 1: itself a metric."""
    if min(w1, w2) < 0 or abs(w1 + w2 - 1) > 1e-9:
        raise ValueError("weights must be at least 0 and add up to 1")
    return Scorer(f"sum:{w1},{w2}", "metric_sum", metric=True)


def power_product(a: float, b: float) -> Scorer:
    return Scorer(f"power:{a},{b}", "power_product")


def lexicographic(second_below: float) -> Scorer:
    """First the first distance, then the second, which must stay under ``second_below``: a larger one is an error."""
    return Scorer(f"lex:{second_below}", "lexicographic")


class ExprScore(Scorer):
    """A user's SQL expression over d1, d2, ..., registered as a SQL function; check it with :func:`assert_monotone`."""

    def __init__(self, spark: SparkSession, sql: str, m: int = 2):
        name = f"graphprox_score_{abs(hash((sql, m)))}"
        args = ", ".join(f"d{i + 1} DOUBLE" for i in range(m))
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS DOUBLE RETURN {sql}")
        for key, value in (("template", sql), ("name", name), ("metric", False)):
            object.__setattr__(self, key, value)

    def of(self, *distances: Column | str) -> Column:
        return F.call_function(self.name, *[(F.col(d) if isinstance(d, str) else d).cast("double") for d in distances])


def assert_monotone(spark: SparkSession, scorer: Scorer, m: int = 2, grid=(0, 1, 2, 3, 5, 9, 20)) -> None:
    """Raise if the score falls along any grid step of one distance."""
    rows = [tuple(float(x) for x in p) for p in product(grid, repeat=m)]
    names = [f"d{i + 1}" for i in range(m)]
    got = {tuple(r[n] for n in names): r["s"] for r in spark.createDataFrame(rows, names).withColumn("s", scorer.of(*names)).collect()}
    steps = dict(zip(map(float, grid), map(float, grid[1:])))
    for p, s in got.items():
        for i, x in enumerate(p):
            if x in steps and got[(*p[:i], steps[x], *p[i + 1 :])] < s:
                raise ValueError("the score is not monotone")
