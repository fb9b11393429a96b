"""Shards of near equal size by histogram sort.

Rows are ordered by a 62-bit key: the text's hash, then the document's. The driver holds only the bounds of the
shards. Each round counts the exact bytes (or rows) in finer intervals around the bounds that are still open, over
all partitions, until each bound meets the tolerance; then one exchange puts the rows in key order. Bounds between
different texts come first, so copies stay together unless their group is too large for that. The law "key" needs no bounds:
a hash of the id jumps to its shard, and one shard more takes rows only into itself.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ._components import release
from ._text import saved

KEY_BITS = 62
#: Bits known after each round; after 31 of them all copies of a text are in one interval.
ROUNDS = (12, 24, 31, 43, 55, 62)
ROW_BYTES = 16


def keyed(df: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """``doc_id``, ``size``, ``text_crc32`` and the sort key of each row; null texts count as empty."""
    whole = F.coalesce(F.col(text), F.lit(""))
    half = lambda c: F.shiftrightunsigned(c, 33)
    key = F.shiftleft(half(F.xxhash64(whole)), 31).bitwiseOR(half(F.xxhash64(F.lit(3), F.col(doc_id))))
    return df.select(F.col(doc_id).alias("doc_id"), (F.octet_length(whole) + ROW_BYTES).cast("bigint").alias("size"), F.crc32(whole.cast("binary")).alias("text_crc32"), key.alias("key"), F.xxhash64(F.lit(11), F.col(doc_id)).alias("own"))


def bounds(rows: DataFrame, shards: int, weight: str, tolerance: float) -> list[int]:
    """Keys at which shards 1, 2, ... begin: below each, the sum of ``weight`` is the wanted share within the tolerance."""
    total = rows.agg(F.sum(weight)).first()[0] or 0
    wanted = [total * s / shards for s in range(1, shards)]
    slack = tolerance * total / shards
    found: dict[int, int] = {}
    inside: dict[int, tuple[int, float]] = {s: (0, 0) for s in range(len(wanted))}  # open bound: its interval, and the sum below that
    known = 0
    for bits in ROUNDS:
        if not inside or not total:
            break
        where = {k for k, _ in inside.values()}
        part = rows if not known else rows.where(F.shiftright("key", KEY_BITS - known).isin(sorted(where)))
        fine: dict[int, list[tuple[int, int]]] = {}
        for k, n in part.groupBy(F.shiftright("key", KEY_BITS - bits).alias("k")).agg(F.sum(weight)).collect():
            fine.setdefault(k >> (bits - known), []).append((k, n))
        for s, (k, below) in list(inside.items()):
            cells = sorted(fine.get(k, []))
            for cell, n in cells:
                if below + n >= wanted[s]:
                    break
                below += n
            low, high = wanted[s] - below, below + n - wanted[s]
            if min(low, high) <= slack or bits == ROUNDS[-1]:
                found[s] = (cell if low <= high else cell + 1) << (KEY_BITS - bits)
                del inside[s]
            else:
                inside[s] = (cell, below)
        known = bits
    out = [found.get(s, 0) for s in range(len(wanted))]
    return [max(out[: i + 1]) for i in range(len(out))]


def jumped(keys: np.ndarray, shards: int) -> np.ndarray:
    """The shard of each 64-bit key: a row moves from shard count n to n + 1 with probability 1 / (n + 1), and then to the new shard.

    Jumps over all counts at which a row stays, so a key takes about log(shards) steps.
    """
    state, now, ahead = keys.astype(np.uint64), np.full(len(keys), -1, np.int64), np.zeros(len(keys), np.int64)
    open_ = np.arange(len(keys))
    while len(open_):
        now[open_] = ahead[open_]
        state[open_] = state[open_] * np.uint64(0xDA942042E4DD58B5) + np.uint64(1)
        share = ((state[open_] >> np.uint64(33)) + np.uint64(1)).astype(np.float64) / (1 << 31)
        ahead[open_] = np.minimum((now[open_] + 1) / share, 1 << 40).astype(np.int64)
        open_ = open_[ahead[open_] < shards]
    return now


def shard(df: DataFrame, shards: int = 40, law: str = "bytes", tolerance: float | None = None, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """``doc_id``, ``size``, ``text_crc32``, ``law``, ``shard`` and ``slot`` (0, 1, ... in the shard, in key order) of each row.

    ``law`` is "bytes" (tolerance: 0.2 % of a shard), "rows" (exact) or "key" (by the id alone; ``grown_shard`` is the shard with one
    more, null under the other laws). One row larger than a shard makes the shards as
    equal as whole rows allow. Equal rows stay and follow each other; rows alike in text and id share a key, which
    is not divided. A null id is an id like others. An empty table gives no rows.
    """
    if law not in ("bytes", "rows", "key"):
        raise ValueError(f"no such law: {law}")
    spark = df.sparkSession
    rows, _ = saved(spark, keyed(df, text, doc_id).withColumn("one", F.lit(1)), "shard-keys")
    release(spark)
    cuts = [] if law == "key" else bounds(rows, shards, "size" if law == "bytes" else "one", (0.002 if law == "bytes" else 0.0) if tolerance is None else tolerance)

    schema = T.StructType([rows.schema["doc_id"], T.StructField("size", T.LongType()), T.StructField("text_crc32", T.LongType()), T.StructField("shard", T.IntegerType()), T.StructField("place", T.IntegerType()), T.StructField("local", T.LongType()), T.StructField("grown_shard", T.IntegerType())])

    def number(batches):
        place, edge, count = TaskContext.get().partitionId(), np.array(cuts, np.int64), dict()
        for b in batches:
            key, grown = b.column(3).to_numpy(zero_copy_only=False), pa.nulls(b.num_rows, pa.int32())
            if law == "key":
                own = b.column(4).to_numpy(zero_copy_only=False).view(np.uint64)
                where, grown = jumped(own, shards).astype(np.int32), pa.array(jumped(own, shards + 1).astype(np.int32))
            else:
                where = np.searchsorted(edge, key, "right").astype(np.int32)
            local = np.empty(len(where), np.int64)
            for s in np.unique(where).tolist():
                at = np.flatnonzero(where == s)
                local[at] = count.get(s, 0) + np.arange(len(at))
                count[s] = count.get(s, 0) + len(at)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(where), pa.array(np.full(len(where), place, np.int32)), pa.array(local), grown], names=schema.names)

    ordered = rows.select("doc_id", "size", "text_crc32", "key", "own").repartitionByRange("key", "doc_id").sortWithinPartitions("key", "doc_id")
    placed, _ = saved(spark, ordered.mapInArrow(number, schema), "shard-rows")
    counts = placed.groupBy("shard", "place").agg(F.count("*").alias("n"))
    before = F.coalesce(F.sum("n").over(Window.partitionBy("shard").orderBy("place").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    # at most one row for each task and each bound
    starts = counts.select("shard", "place", before.alias("before"))
    return placed.join(F.broadcast(starts), ["shard", "place"]).select("doc_id", "size", "text_crc32", F.lit(law).alias("law"), "shard", (F.col("before") + F.col("local")).alias("slot"), "grown_shard")

