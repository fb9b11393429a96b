"""Benchmark decontamination with suffix arrays of the training text, searched for every test suffix.

Each block of documents is a shard. Its suffix array holds the word positions from which a benchmark
window could start, in the order of the words that follow. A binary search with each suffix of the
benchmark finds the interval of verbatim occurrences in the shard: locations, not only counts. Words that no
benchmark item has end a suffix, so only stretches of benchmark words are sorted.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ._text import blocks, distinct_strings, lower_words, same_strings, string_keys

WINDOW = 10
#: Benchmark text that one search holds; larger benchmarks are searched in several blocks of items.
BENCHMARK_BLOCK_BYTES = 16 << 20


class Windows:
    """Every distinct window of a block of benchmark items, as sortable keys, with the items that hold it."""

    def __init__(self, ids: list[str | None], texts: list[str | None], size: int = WINDOW):
        self.size = size
        raw = [(t or "").encode() for t in texts]
        offs = np.concatenate([[0], np.cumsum([len(r) for r in raw])]).astype(np.int64)
        flat, start, end, first = lower_words(np.frombuffer(b"".join(raw), np.uint8), offs)
        where, word = distinct_strings(flat, start, end)
        # words of the benchmark in the order of their keys; ``known`` tells those apart that share one
        keys = string_keys(flat, start[where], end[where])
        order = np.argsort(keys, kind="stable")
        self.vocabulary, self.flat, self.start, self.length = keys[order], flat, start[where][order], (end - start)[where][order]
        word = np.argsort(order, kind="stable")[word] + 1
        raw = flat.tobytes()
        self.known = {raw[a : a + n]: i + 1 for i, (a, n) in enumerate(zip(self.start.tolist(), self.length.tolist()))}
        holders: dict[tuple[int, bytes], set] = {}
        for k, item in enumerate(ids):
            a, b = int(first[k]), int(first[k + 1])
            length = min(size, b - a)
            if length:
                codes = self.code(word[a:b])
                for i in range(b - a - length + 1):
                    holders.setdefault((length, codes[i : i + length].tobytes()), set()).add(item)
        self.by_length: dict[int, tuple[np.ndarray, list[list[str]]]] = {}
        for length in sorted({n for n, _ in holders}):
            keys = sorted(k for n, k in holders if n == length)
            self.by_length[length] = (np.array(keys, dtype=f"S{3 * length}"), [sorted(x for x in holders[length, k] if x is not None) for k in keys])
        self.shortest = min(self.by_length, default=0)

    @staticmethod
    def code(word: np.ndarray) -> np.ndarray:
        """Three digits from 1 to 255 for each word number, so that keys hold no zero byte and sort by number."""
        return np.stack([word // (255 * 255) % 255 + 1, word // 255 % 255 + 1, word % 255 + 1], axis=1).astype(np.uint8)

    def numbers(self, flat: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """The benchmark's number of each word, 0 for foreign ones: found by key, then compared byte by byte."""
        keys = string_keys(flat, start, end)
        at = np.minimum(np.searchsorted(self.vocabulary, keys), len(self.vocabulary) - 1)
        met = np.flatnonzero(self.vocabulary[at] == keys)
        size = (end - start)[met]
        same = (self.length[at[met]] == size) & same_strings(flat, start[met], self.flat, self.start[at[met]], size)
        word = np.zeros(len(start), np.int64)
        word[met[same]] = at[met[same]] + 1
        for i in met[~same].tolist():
            word[i] = self.known.get(flat[start[i] : end[i]].tobytes(), 0)
        return word

    def search(self, data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, list[tuple[int, int, int, list[str]]]]:
        """(words of each row, occurrences (row, first word in the row, length, items))."""
        flat, start, end, first = lower_words(data, offs)
        n_words = np.diff(first)
        if not self.by_length or not len(start):
            return n_words, []
        word = self.numbers(flat, start, end)
        # words that follow without a foreign word or a row's end
        stop = word == 0
        stops = np.unique(np.concatenate([np.flatnonzero(stop), first]))
        after = stops[np.searchsorted(stops, np.arange(len(word)), "right")]
        left = after - np.arange(len(word))
        suffix = np.flatnonzero(~stop & (left >= self.shortest))
        if not len(suffix):
            return n_words, []
        reach = np.minimum(left[suffix], self.size)
        step = np.arange(self.size)
        codes = self.code(np.where(step < reach[:, None], word[np.minimum(suffix[:, None] + step, len(word) - 1)], 0).ravel())
        keys = codes.reshape(len(suffix), 3 * self.size).view(f"S{3 * self.size}").ravel()
        order = np.argsort(keys, kind="stable")
        keys, suffix = keys[order], suffix[order]
        found = []
        for length, (queries, items) in self.by_length.items():
            fill = self.size - length
            low = np.searchsorted(keys, np.char.add(queries, b"\x01" * 3 * fill) if fill else queries, "left")
            high = np.searchsorted(keys, np.char.add(queries, b"\xff" * 3 * fill) if fill else queries, "right")
            for q in np.flatnonzero(high > low):
                for p in suffix[low[q] : high[q]].tolist():
                    row = int(np.searchsorted(first, p, "right")) - 1
                    found.append((row, p - int(first[row]), length, items[q]))
        return n_words, found


def _merged(spans: list[tuple[int, int]]) -> list[int]:
    out: list[int] = []
    for a, b in sorted(spans):
        if out and a <= out[-1]:
            out[-1] = max(out[-1], b)
        else:
            out += [a, b]
    return out


def contamination(df: DataFrame, benchmark: DataFrame, text: str = "text", keep: tuple[str, ...] = ("doc_id",), item_id: str = "item_id", item_text: str = "text", block_bytes: int = BENCHMARK_BLOCK_BYTES) -> DataFrame:
    """``keep`` columns, ``n_words``, ``hit_spans`` (word numbers: start, end, start, end, ...) and ``items`` (sorted ids).

    A window is ten consecutive words of an item, or all of a shorter item. The spans are the longest verbatim stretches
    that windows cover. Null or empty texts have no words and no hits; items without words match nothing; a null item id
    still marks words but is not listed; repeated rows are treated one by one; an empty benchmark marks nothing.
    The benchmark comes to the driver in blocks of ``block_bytes`` and goes out to the executors block by block.
    """
    spark = df.sparkSession
    items = benchmark.select(F.col(item_id).cast("string").alias("id"), F.col(item_text).alias("text"))
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n_blocks = max(1, math.ceil(2 * total / block_bytes)) if total > block_bytes else 1
    out = df.select(*keep, F.col(text).alias("_text"), F.lit(0).cast("bigint").alias("_n"), F.array().cast("array<int>").alias("_spans"), F.array().cast("array<string>").alias("_items"))
    schema = out.schema
    wide = len(keep)

    for k in range(n_blocks):
        rows = (items if n_blocks == 1 else items.where(F.pmod(F.xxhash64("id", "text"), F.lit(n_blocks)) == k)).collect()
        held = spark.sparkContext.broadcast(Windows([r[0] for r in rows], [r[1] for r in rows]))

        def run(batches, held=held):
            w = held.value
            for part, data, offs in blocks(batches, "_text"):
                n_words, found = w.search(data, offs)
                spans, named = part.column(wide + 2), part.column(wide + 3)
                if found:
                    spans, named = spans.to_pylist(), named.to_pylist()
                    per_row: dict[int, list] = {}
                    for row, a, length, who in found:
                        per_row.setdefault(row, []).append((a, a + length, who))
                    for row, hits in per_row.items():
                        spans[row] = _merged([*zip(spans[row][::2], spans[row][1::2]), *((a, b) for a, b, _ in hits)])
                        named[row] = sorted({*named[row], *(i for _, _, who in hits for i in who)})
                    spans, named = pa.array(spans, pa.list_(pa.int32())), pa.array(named, pa.list_(pa.string()))
                yield pa.RecordBatch.from_arrays([*part.columns[: wide + 1], pa.array(n_words, pa.int64()), spans, named], names=schema.names)

        out = out.mapInArrow(run, schema)
    return out.select(*keep, F.col("_n").alias("n_words"), F.col("_spans").alias("hit_spans"), F.col("_items").alias("items"))


def decontaminated(df: DataFrame, benchmark: DataFrame, text: str = "text") -> DataFrame:
    """The rows of ``df`` without any occurrence of a benchmark window; all columns stay."""
    marked = contamination(df, benchmark, text=text, keep=tuple(df.columns))
    return marked.where(F.size("hit_spans") == 0).select(*df.columns)


def hit_words(spans: str = "hit_spans"):
    """Column: words inside spans."""
    return F.aggregate(F.transform(F.col(spans), lambda x, i: F.when(i % 2 == 1, x).otherwise(-x).cast("bigint")), F.lit(0).cast("bigint"), lambda a, x: a + x)


_WORDS = r"""regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"""

ORACLE = f"""
WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
b AS (SELECT item_id, {_WORDS} AS w FROM benchmark),
win AS (
  SELECT item_id, 10 AS m, array_to_string(w[i:i + 9], ' ') AS s FROM (SELECT item_id, w, unnest(range(1, len(w) - 8)) AS i FROM b WHERE len(w) >= 10)
  UNION SELECT item_id, len(w), array_to_string(w, ' ') FROM b WHERE len(w) BETWEEN 1 AND 9),
pos AS (SELECT doc_id, m, w, unnest(range(1, len(w) - m + 2)) AS i FROM d, (SELECT DISTINCT m FROM win)),
occ AS (SELECT p.doc_id, p.i, p.m, win.item_id FROM (SELECT doc_id, i, m, array_to_string(w[i:i + m - 1], ' ') AS s FROM pos) p JOIN win USING (m, s)),
hit AS (SELECT doc_id, count(DISTINCT x) AS n FROM (SELECT doc_id, unnest(range(i, i + m)) AS x FROM occ) GROUP BY doc_id),
it AS (SELECT doc_id, count(*) AS n, string_agg(item, ',' ORDER BY item) AS names FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS item FROM occ) GROUP BY doc_id)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(hit.n, 0)::BIGINT AS n_hit, coalesce(it.n, 0)::BIGINT AS n_items,
  sha256(coalesce(it.names, '')) AS items_sha256, hit.n IS NOT NULL AS contaminated
FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN it USING (doc_id)
"""
