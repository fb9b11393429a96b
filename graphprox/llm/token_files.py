"""Token-id files: Parquet with one list of ids a document, ordered by document, for selective reads.

Ids are dictionary encoded (bit-packed indices into the ids a row group uses), row groups and pages have set
sizes, and the writer's column and page indexes let a reader of few documents skip pages by ``doc_id``. Each
row also holds its slice and the ids before it in that slice; the slices' totals are a small table beside the files, so a
reader of few documents learns their positions in the whole stream without a look at the others.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ._text import blocks
from .bpe import encoder

#: Folder of the slices' totals; readers of the files pass over names that begin so.
SLICES = "_slices"
FILE_SCHEMA = "doc_id bigint, slice int, start_in_slice bigint, n_tokens bigint, ids array<int>"


def write_tokens(df: DataFrame, path: str, tokenizer: str, end_id: int = 0, row_group_bytes: int = 16 << 20, page_bytes: int = 256 << 10, codec: str = "zstd", text: str = "text", doc_id: str = "doc_id", mode: str = "errorifexists") -> None:
    """Encode ``text`` of each row, append ``end_id`` and write files in ascending ``doc_id`` order.

    Null and empty texts hold the end id alone. Rows with equal ``doc_id`` stay, one after the other; a null
    ``doc_id`` comes first; ids that are no integers are refused. Only the id and the text are read, so other columns cannot clash.
    An empty table gives files without rows.
    """
    if not isinstance(df.schema[doc_id].dataType, T.IntegralType):
        raise ValueError("ids must be integers: their order is that of the files")

    def run(batches):
        e, place, before = encoder(tokenizer, True), TaskContext.get().partitionId(), 0
        for part, data, offs in blocks(batches):
            ids, at = e.encode(data, offs)
            n = len(offs) - 1
            ids = np.insert(ids, at[1:], end_id).astype(np.int32)
            at = at + np.arange(n + 1)
            yield pa.RecordBatch.from_arrays(
                [part.column(0), pa.array(np.full(n, place, np.int32)), pa.array(before + at[:-1]), pa.array(np.diff(at)), pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(ids))],
                names=["doc_id", "slice", "start_in_slice", "n_tokens", "ids"],
            )
            before += int(at[-1])

    rows = df.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).alias("text"))
    ordered = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id")
    writer = ordered.mapInArrow(run, FILE_SCHEMA).write.mode(mode).option("compression", codec)
    for key, value in {"parquet.block.size": row_group_bytes, "parquet.page.size": page_bytes, "parquet.enable.dictionary": "true", "parquet.dictionary.page.size": 1 << 20}.items():
        writer = writer.option(key, str(value))
    writer.parquet(path)
    totals = df.sparkSession.read.schema(FILE_SCHEMA).parquet(path).groupBy("slice").agg(F.sum("n_tokens").alias("total"))
    totals.coalesce(1).write.mode("overwrite").parquet(f"{path}/{SLICES}")  # one row for each task that wrote


def read_tokens(spark: SparkSession, path: str, first: int | None = None, last: int | None = None) -> DataFrame:
    """The files' rows with ``start``, the ids of all documents before; of ids ``first`` to ``last`` where these are given.

    The bounds reach the scan, which skips row groups and pages by their indexes; select columns to read only those.
    """
    rows = spark.read.schema(FILE_SCHEMA).parquet(path)
    if first is not None:
        rows = rows.where(F.col("doc_id") >= first)
    if last is not None:
        rows = rows.where(F.col("doc_id") <= last)
    before = F.coalesce(F.sum("total").over(Window.orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = spark.read.schema("slice int, total bigint").parquet(f"{path}/{SLICES}").select("slice", before.alias("before"))
    return rows.join(F.broadcast(starts), "slice").withColumn("start", F.col("before") + F.col("start_in_slice")).drop("before")


def id_checksums(rows: DataFrame) -> DataFrame:
    """``doc_id``, ``start``, ``n_tokens`` as counted in the ids read, and ``ids_crc32`` of the ids as little-endian 32-bit words."""

    def run(batches):
        for b in batches:
            lists = b.column(2)
            at = np.asarray(lists.offsets).tolist()
            raw = memoryview(np.ascontiguousarray(np.asarray(lists.values), dtype="<u4")).cast("B")
            sums = [zlib.crc32(raw[4 * x : 4 * y]) for x, y in zip(at, at[1:])]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(np.diff(at), pa.int64()), pa.array(sums, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return rows.select("doc_id", "start", "ids").mapInArrow(run, "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint")
