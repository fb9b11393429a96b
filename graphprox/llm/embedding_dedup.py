"""Near-duplicate vectors: random-hyperplane sign hashing in several tables, exact cosine, connected components.

Equal vectors with one label are a class and stand once, with their number. Classes that share a table's sign
pattern meet in a bucket, at first as ids with a sketch of 64 more signs: only those whose sketch is near that of another one
there are met again as vectors. Buckets over ``CHUNK`` rows are dealt out as pairs of chunks both times. A pair is tested and
counted only in the first table in which it meets, so no table of pairs is needed: a bucket gives each class's links and
the edges of a spanning forest.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._components import components, release
from ._text import Scratch

CHUNK = 512
MISS = 1e-4


def tables_for(rows: int, threshold: float, miss: float = MISS) -> tuple[int, int]:
    """(bits, tables): buckets of a few rows for unrelated vectors, and a pair at the threshold missed with probability ``miss`` at most."""
    bits = max(8, math.ceil(math.log2(max(rows, 2) / 8)))
    same = (1 - math.acos(min(1.0, max(-1.0, threshold))) / math.pi) ** bits
    return bits, max(1, math.ceil(math.log(miss) / math.log(1 - same)))


def sketch_cut(threshold: float, miss: float = MISS, bits: int = 64) -> int:
    """Most signs, of ``bits``, in which the sketches of a pair at the threshold differ but for a tenth of ``miss``."""
    p, tail = math.acos(min(1.0, max(-1.0, threshold))) / math.pi, 1.0
    for cut in range(bits):
        tail -= math.comb(bits, cut) * p**cut * (1 - p) ** (bits - cut)
        if tail <= miss / 10:
            return cut
    return bits


class _Forest:
    """Union-find over row numbers; ``edges`` are the unions that joined two trees."""

    def __init__(self, n: int):
        self.parent, self.edges = list(range(n)), []

    def find(self, x: int) -> int:
        p = self.parent
        while p[x] != x:
            p[x] = p[p[x]]
            x = p[x]
        return x

    def join(self, a: int, b: int) -> None:
        x, y = self.find(a), self.find(b)
        if x != y:
            self.parent[max(x, y)] = min(x, y)
            self.edges.append((a, b))


def groups_of(batches, n_keys: int):
    """Whole groups of rows that are alike in the first columns, from sorted batches; several small groups come together.

    Yields (record batch, group starts and the end).
    """
    held = None
    for b in batches:
        if not b.num_rows:
            continue
        t = pa.Table.from_batches([held, b] if held is not None else [b]).combine_chunks()
        held = t.to_batches()[0]
        change = np.zeros(held.num_rows, bool)
        for k in range(n_keys):
            v = held.column(k).to_numpy(zero_copy_only=False)
            change[1:] |= v[1:] != v[:-1]
        starts = np.concatenate([[0], np.flatnonzero(change)])
        if len(starts) > 1:
            yield held.slice(0, int(starts[-1])), starts
            held = held.slice(int(starts[-1]))
    if held is not None:
        change = np.zeros(held.num_rows, bool)
        for k in range(n_keys):
            v = held.column(k).to_numpy(zero_copy_only=False)
            change[1:] |= v[1:] != v[:-1]
        yield held, np.concatenate([[0], np.flatnonzero(change), [held.num_rows]])


def _scaled(x: np.ndarray) -> np.ndarray:
    """Rows times powers of two that bring their largest components near one: nothing is rounded, and squares stay finite."""
    return np.ldexp(x, -np.frexp(np.abs(x).max(1, keepdims=True))[1])


def near_vectors(df: DataFrame, threshold: float = 0.93, vec_id: str = "vec_id", embedding: str = "embedding", label: str = "label", miss: float = MISS) -> DataFrame:
    """``vec_id``, ``n_links`` (rows linked directly), ``component_id`` (smallest id reachable) and ``kept`` for each row.

    Links need equal labels that are not null, equal lengths and a cosine of at least ``threshold`` in double precision.
    Null, zero and empty vectors and those with a null or non-finite component link with nothing and stand for
    themselves. Ids should be unique: rows that share one share its component. Null ids stay as null. Other columns are dropped.
    """
    spark = df.sparkSession
    v = F.col("v")
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    good = v.isNotNull() & F.col("label").isNotNull() & F.col("id").isNotNull() & F.coalesce(finite, F.lit(False)) & F.coalesce(F.exists(v, lambda x: x != 0), F.lit(False))
    kind = "array<float>" if df.schema[embedding].dataType.simpleString() == "array<float>" else "array<double>"
    base = df.select(F.col(vec_id).cast("bigint").alias("id"), F.col(label).alias("label"), F.col(embedding).cast(kind).alias("v"))
    rows = base.withColumn("ok", good)
    scratch, lasting = Scratch(spark), Scratch(spark)  # the result is read from what lasts
    classes = lasting.saved(rows.where("ok").groupBy("label", "v").agg(F.min("id").alias("c"), F.count("*").alias("m")), "vector-classes")
    release(spark)
    largest = classes.groupBy("label").count().agg(F.max("count")).first()[0] or 1
    bits, tables = tables_for(largest, threshold, miss)
    cut = sketch_cut(threshold, miss)

    def sign(batches):
        planes: dict[int, np.ndarray] = {}
        for b in batches:
            vectors = b.column(3)
            at, flat = np.asarray(vectors.offsets), np.asarray(vectors.values, dtype=np.float64)
            size = np.diff(at)
            codes, sketch = np.zeros((b.num_rows, tables), np.int64), np.zeros(b.num_rows, np.uint64)
            for d in np.unique(size).tolist():
                if d not in planes:
                    planes[d] = np.random.default_rng(1000 + d).standard_normal((d, bits * tables + 64))
                who = np.flatnonzero(size == d)
                x = flat[at[who][:, None] + np.arange(d)]
                x = _scaled(x)
                on = x @ planes[d] > 0
                codes[who] = on[:, 64:].reshape(len(who), tables, bits) @ (1 << np.arange(bits, dtype=np.int64))
                sketch[who] = on[:, :64] @ (np.uint64(1) << np.arange(64, dtype=np.uint64))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(sketch.view(np.int64)), pa.ListArray.from_arrays(pa.array(np.arange(b.num_rows + 1, dtype=np.int32) * tables), pa.array(codes.ravel().astype(np.int32))), vectors], names=["c", "m", "g", "sketch", "codes", "v"])

    group = F.xxhash64("label", F.size("v")).alias("g")
    signed = classes.select("c", "m", group, "v").mapInArrow(sign, f"c bigint, m bigint, g bigint, sketch bigint, codes array<int>, v {kind}")
    signed = scratch.saved(signed, "vector-signs")
    release(spark)

    def dealt(spots: DataFrame, *carried: str) -> DataFrame:
        """Rows (b, c, ...) of buckets of two and more, with the pair of chunks (i, j) that meets them; a row is in chunk ``mine``."""
        sizes = spots.groupBy("b").agg(F.count("*").alias("n")).where("n > 1")
        out = spots.join(sizes, "b").withColumn("k", F.ceil(F.col("n") / CHUNK).cast("int")).withColumn("mine", F.pmod(F.xxhash64(F.lit(9), "c"), F.col("k")).cast("int"))
        out = out.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("k") - 1)))
        return out.select("b", F.least("mine", "other").alias("i"), F.greatest("mine", "other").alias("j"), "mine", "c", *carried)

    def near(batches):
        for b, starts in groups_of(batches, 3):
            sketch = b.column(5).to_numpy().view(np.uint64)
            hit = np.zeros(b.num_rows, bool)
            sizes = np.diff(starts)
            for n in np.unique(sizes[sizes > 1]).tolist():  # groups of one size together
                first = starts[:-1][sizes == n]
                for part in np.array_split(first, max(1, len(first) * n * n >> 22)):
                    at = part[:, None] + np.arange(n)
                    x = sketch[at]
                    close = np.bitwise_count(x[:, :, None] ^ x[:, None, :]) <= cut
                    close[:, np.arange(n), np.arange(n)] = False
                    hit[at] = close.any(2)
            pick = pa.array(np.flatnonzero(hit))
            yield pa.RecordBatch.from_arrays([b.column(0).take(pick), b.column(6).take(pick), b.column(4).take(pick)], names=["b", "t", "c"])

    spots = signed.select("c", "sketch", "g", F.posexplode("codes").alias("t", "code")).select(F.xxhash64("g", "t", "code").alias("b"), "t", "c", "sketch")
    likely = dealt(spots, "sketch", "t").repartition("b", "i", "j").sortWithinPartitions("b", "i", "j").mapInArrow(near, "b bigint, t int, c bigint")
    likely = scratch.saved(likely.distinct(), "likely-vectors")
    release(spark)
    vectors = dealt(likely, "t").join(signed.select("c", "m", "codes", "v"), "c").select("b", "i", "j", "mine", "t", "c", "m", "codes", "v")

    def test(batches):
        for b, starts in groups_of(batches, 3):
            i, j, mine, t, c, m = (b.column(k).to_numpy(zero_copy_only=False) for k in (1, 2, 3, 4, 5, 6))
            spots = b.column(7)
            codes = np.asarray(spots.values)[spots.offsets[0].as_py() : spots.offsets[-1].as_py()].reshape(b.num_rows, tables)
            va = b.column(8)
            at, flat = np.asarray(va.offsets).astype(np.int64), np.asarray(va.values, dtype=np.float64)
            links, edges = np.zeros(b.num_rows, np.int64), []
            for s, e in zip(starts.tolist(), starts[1:].tolist()):
                if e - s < 2:
                    continue
                d = int(at[s + 1] - at[s])
                if ((at[s + 1 : e + 1] - at[s:e]) != d).any():
                    continue  # a hash met by chance
                x = flat[at[s] : at[e]].reshape(e - s, d)
                x = _scaled(x)
                x = x / np.sqrt((x * x).sum(1))[:, None]
                ok = x @ x.T >= threshold
                np.fill_diagonal(ok, False)
                for u in range(int(t[s])):
                    ok &= codes[s:e, u, None] != codes[None, s:e, u]
                if i[s] != j[s]:
                    ok &= mine[s:e, None] != mine[None, s:e]
                links[s:e] += ok @ m[s:e]
                a, z = np.nonzero(np.triu(ok))
                if len(a):
                    f = _Forest(e - s)
                    for p, q in zip(a.tolist(), z.tolist()):
                        f.join(p, q)
                    edges += [(int(c[s + p]), int(c[s + q])) for p, q in f.edges]
            hit = np.flatnonzero(links)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([c[hit], [e[0] for e in edges]]).astype(np.int64)), pa.array([None] * len(hit) + [e[1] for e in edges], pa.int64()), pa.array(np.concatenate([links[hit], np.zeros(len(edges), np.int64)]).astype(np.int64))], names=["a", "b", "links"])

    met = lasting.saved(vectors.repartition("b", "i", "j").sortWithinPartitions("b", "i", "j").mapInArrow(test, "a bigint, b bigint, links bigint"), "vector-links")
    scratch.clear()
    release(spark)
    found = components(spark, met.where("b is not null").select("a", "b"))
    linked = met.where("b is null").groupBy(F.col("a").alias("c")).agg(F.sum("links").alias("links"))
    info = classes.select("label", "v", "c", "m").join(linked, "c", "left").join(found.withColumnRenamed("node", "c"), "c", "left")
    info = info.select("label", "v", (F.coalesce("links", F.lit(0)) + F.col("m") - 1).alias("n_links"), F.coalesce("component", "c").alias("component_id"))
    alone = rows.where(~F.col("ok")).select("id", F.lit(0).cast("bigint").alias("n_links"), F.col("id").alias("component_id"))
    out = rows.where("ok").select("id", "label", "v").join(info, ["label", "v"]).select("id", "n_links", "component_id").unionByName(alone)
    return out.select(F.col("id").alias("vec_id"), "n_links", "component_id", F.coalesce(F.col("id") == F.col("component_id"), F.lit(True)).alias("kept"))


ORACLE = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
link AS (SELECT a.vec_id AS x, b.vec_id AS y FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e) AND list_cosine_similarity(a.e, b.e) >= 0.93),
reach(x, y) AS (SELECT vec_id, vec_id FROM v UNION SELECT r.x, l.y FROM reach r JOIN link l ON r.y = l.x)
SELECT e.vec_id, coalesce(n.n, 0)::BIGINT AS n_links, coalesce(c.c, e.vec_id) AS component_id, coalesce(c.c, e.vec_id) = e.vec_id AS kept
FROM embeddings e LEFT JOIN (SELECT x, count(*) AS n FROM link GROUP BY x) n ON e.vec_id = n.x LEFT JOIN (SELECT x, min(y) AS c FROM reach GROUP BY x) c ON e.vec_id = c.x
"""
