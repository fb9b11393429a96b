"""Repeated long substrings: a column-wise suffix order with common prefixes, over the places where repeats can be.

A repeat of ``length`` bytes shows the same sample of hashes in both places: each window of that length picks the
leftmost of its smallest ``ANCHOR``-byte hashes, its anchor. A segment is an anchor with all bytes of the windows that
picked it; every window is in one segment, and equal windows are in segments with equal anchors. So:

1. Segments of all texts are counted by hash. Equal segments are repeated as a whole.
2. Different segments with one anchor form a bucket, one of each. In buckets of bounded size the segments are
   aligned at the anchor and sorted column by column: each round inserts one symbol of every segment, keeps the order of all that
   was inserted so far (the bucket's Burrows-Wheeler order) and how long neighbours agree. A segment's longest agreement that
   ends in the column is that with a neighbour, and where it reaches ``length`` bytes they are marked.
3. Larger buckets are divided by what the windows have in common: windows with anchors at similar offsets share bytes, which
   are hashed and counted; halves of the offsets follow, down to single windows. Only counts per hash meet, so no task gets a
   bucket whole.

The rounds read and write tables in order, and only segments with a repeated anchor are ever read as bytes. Texts are told apart by
id, 64-bit hash and length; segments with one anchor by a 64-bit BLAKE2 digest of their bytes.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ._components import release
from ._text import Rolling, Scratch, blocks, drop_path, saved
from .embedding_dedup import groups_of

LENGTH, ANCHOR = 400, 96
#: Bytes from which a repeated stretch counts as a passage: fifty words in most languages with an alphabet take more.
PASSAGE = 250
BUCKET = 48
_OFFSET_BITS = 12


def segments(data: np.ndarray, offs: np.ndarray, length: int, anchor: int, kmer: Rolling):
    """(row, first window's start in the row, windows - 1, anchor's offset from it, anchor hash, segment digest) of each segment."""
    n, w = len(data), length - anchor + 1
    none = [np.zeros(0, np.int64)] * 4 + [np.zeros(0, np.uint64)] * 2
    if n < length:
        return none
    sums = kmer.prefix(data)
    at = np.arange(n - anchor + 1)
    hashes = kmer.span(sums, at, at + anchor)
    bits = np.uint64(int(n).bit_length())
    low = np.uint64((1 << int(bits)) - 1)
    packed = hashes & ~low | at.astype(np.uint64)
    pad = -(-len(packed) // w) * w
    grid = np.full(pad, np.iinfo(np.uint64).max, np.uint64)
    grid[: len(packed)] = packed
    grid = grid.reshape(-1, w)
    ahead = np.minimum.accumulate(grid, axis=1).ravel()
    behind = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    count = len(packed) - w + 1
    best = (np.minimum(behind[:count], ahead[w - 1 : w - 1 + count]) & low).astype(np.int64)
    size = np.diff(offs)
    windows = np.maximum(size - length + 1, 0)
    row = np.repeat(np.arange(len(size)), windows)
    if not len(row):
        return none
    start = np.arange(len(row)) - np.repeat(np.cumsum(windows) - windows, windows) + offs[row]
    pick = best[start]
    new = np.concatenate([[True], (pick[1:] != pick[:-1]) | (row[1:] != row[:-1])])
    first = np.flatnonzero(new)
    last = np.concatenate([first[1:], [len(row)]]) - 1
    lo, hi, a, row = start[first], start[last], pick[first], row[first]
    raw = memoryview(data.tobytes())
    digest = b"".join([hashlib.blake2b(raw[x:y], digest_size=8).digest() for x, y in zip(lo.tolist(), (hi + length).tolist())])
    return row, lo - offs[row], hi - lo, a - lo, hashes[a], np.frombuffer(digest, np.uint64)


def longest_agreements(bucket: np.ndarray, columns: np.ndarray, present: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """For each segment the first and last column (exclusive) of agreements of ``length`` and more with another one of its bucket.

    ``columns`` (segments x columns) holds the aligned bytes; where ``present`` is False a symbol agrees with none.
    Both results are 0 where there is none. Segments of a bucket stand together and have different bytes.
    """
    n, width = columns.shape
    order = np.arange(n)
    begin = np.zeros(n + 1, np.int64)  # begin[i]: column from which rows i - 1 and i of the order agree
    head = np.concatenate([[True], bucket[1:] != bucket[:-1]])
    begin[:-1][head] = 1 << 30
    begin[n] = 1 << 30
    rank = np.cumsum(head).astype(np.int64)
    low, high = np.full(n, width + 1), np.zeros(n, np.int64)
    most = int(np.diff(np.append(np.flatnonzero(head), n)).max()) if n else 0
    levels = max(1, most.bit_length())
    for k in range(width):
        symbol = np.where(present[order, k], columns[order, k].astype(np.int64), 256)
        key = rank * 257 + symbol  # rank follows the order, since a bucket keeps its rows
        to = np.argsort(key, kind="stable")
        sorted_key = key[to]
        same = np.concatenate([[False], sorted_key[1:] == sorted_key[:-1]])
        x, y = np.concatenate([[0], to[:-1]]), to
        span = np.where(same, y - x, 1)
        # largest begin over x + 1 .. y, from maxima over powers of two
        level = np.zeros(n, np.int64)
        value = np.zeros(n, np.int64)
        maxima = begin[:n]
        for j in range(levels):
            use = same & (span >= 1 << j) & (span < 2 << j)
            if use.any():
                value[use] = np.maximum(maxima[x[use] + 1], maxima[y[use] - (1 << j) + 1])
            if j + 1 < levels:
                shifted = np.concatenate([maxima[1 << j :], np.zeros(min(1 << j, n), np.int64)])[:n]
                maxima = np.maximum(maxima, shifted)
        lone = symbol[to] == 256
        start = np.where(same & ~lone, value, k + 1)
        bounds = head.copy()
        begin[:n] = np.where(bounds, 1 << 30, start)
        order = order[to]
        near = np.minimum(begin[:n], begin[1:])
        hit = (k + 1 - near >= length) & (near <= k)
        if hit.any():
            who = order[hit]
            low[who] = np.minimum(low[who], near[hit])
            high[who] = k + 1
    low[high == 0] = 0
    return low, high


def _anchored(df: DataFrame, length: int, anchor: int) -> DataFrame:
    schema = "did bigint, tk bigint, n bigint, ah bigint, sh bigint, pos bigint"

    def run(batches):
        kmer = Rolling(3)
        for part, data, offs in blocks(batches):
            row, lo, span, off, ah, sh = segments(data, offs, length, anchor, kmer)
            pick = pa.array(row)
            pos = lo << (2 * _OFFSET_BITS) | span << _OFFSET_BITS | off
            yield pa.RecordBatch.from_arrays([part.column(0).take(pick), part.column(1).take(pick), pa.array(np.diff(offs)[row]), pa.array(ah.view(np.int64)), pa.array(sh.view(np.int64)), pa.array(pos)], names=["did", "tk", "n", "ah", "sh", "pos"])

    return df.mapInArrow(run, schema)


def _start():
    return F.shiftright("pos", 2 * _OFFSET_BITS)


def _span():
    return F.shiftright("pos", _OFFSET_BITS).bitwiseAND(F.lit((1 << _OFFSET_BITS) - 1))


def _off():
    return F.col("pos").bitwiseAND(F.lit((1 << _OFFSET_BITS) - 1))


def _by_columns(rows: DataFrame, length: int, anchor: int) -> DataFrame:
    """Marks from buckets of bounded size; rows (ah, sh, did, tk, n, pos, bytes)."""
    left = length - anchor

    def run(batches):
        for b, starts in groups_of(batches, 1):
            cuts = [0]
            for s in starts[1:].tolist():
                if s - cuts[-1] >= 2048 or s == b.num_rows:
                    cuts.append(s)
            for a, z in zip(cuts, cuts[1:]):
                part = b.slice(a, z - a)
                bucket, sh = part.column(0).to_numpy(), part.column(1).to_numpy()
                order = np.lexsort([sh, bucket])
                once = order[np.concatenate([[True], (np.diff(sh[order]) != 0) | (np.diff(bucket[order]) != 0)])]
                part = part.take(pa.array(once))
                pos = part.column(5).to_numpy()
                off = pos & ((1 << _OFFSET_BITS) - 1)
                raw = [x.as_py() for x in part.column(6)]
                grid = np.zeros((len(raw), left + length), np.uint8)
                there = np.zeros(grid.shape, bool)
                for i, (o, r) in enumerate(zip(off.tolist(), raw)):
                    grid[i, left - o : left - o + len(r)] = np.frombuffer(r, np.uint8)
                    there[i, left - o : left - o + len(r)] = True
                low, high = longest_agreements(part.column(0).to_numpy(), grid, there, length)
                hit = np.flatnonzero(high)
                base = (pos >> (2 * _OFFSET_BITS)) + off - left
                yield pa.RecordBatch.from_arrays([part.column(k).take(pa.array(hit)) for k in (2, 3, 4)] + [pa.array((base + low)[hit]), pa.array((base + high)[hit])], names=["did", "tk", "n", "s", "e"])

    return rows.repartition("ah").sortWithinPartitions("ah").mapInArrow(run, "did bigint, tk bigint, n bigint, s bigint, e bigint")


def _by_halves(scratch: Scratch, rows: DataFrame, length: int) -> list[DataFrame]:
    """Marks from large buckets, by counting what windows at similar anchor offsets have in common."""
    marks = []
    item = rows.select("ah", "did", "tk", "n", (_start() + _off()).alias("a"), _off().alias("o2"), (_off() - _span()).alias("o1"), _off().alias("off"), "bytes")
    for b in range(int(length).bit_length() - 1, -1, -1):
        size = 1 << b
        q = F.explode(F.sequence(F.shiftright("o1", b), F.shiftright("o2", b)))
        cut = item.withColumn("q", q).withColumn("p1", F.greatest("o1", F.col("q") * size)).withColumn("p2", F.least("o2", F.col("q") * size + size - 1)).drop("o1", "o2").withColumnsRenamed({"p1": "o1", "p2": "o2"})
        low, high = F.col("q") * size, F.col("q") * size + size - 1
        if size < length:
            common = F.xxhash64(F.substring("bytes", (F.col("off") - low + 1).cast("int"), (low - high + length).cast("int")))
        else:
            common = F.lit(0).cast("bigint")
        own = F.substring("bytes", (F.col("off") - F.col("o2") + 1).cast("int"), (F.col("o2") - F.col("o1") + length).cast("int"))
        cut = cut.withColumn("common", common).withColumn("h1", F.xxhash64("o1", "o2", own)).withColumn("h2", F.xxhash64(F.lit(7), own))
        cut, path = saved(scratch.spark, cut, "window-halves")
        alike = cut.groupBy("ah", "q", "common", "h1", "h2").agg(F.count("*").alias("c"), F.min(F.struct("did", "tk", "n", "a")).alias("one"))
        alike = scratch.saved(alike, "alike")
        varied = alike.groupBy("ah", "q", "common").agg(F.count("*").alias("d"))
        keys = ["ah", "q", "common", "h1", "h2"]
        marks.append(scratch.saved(cut.drop("bytes").join(alike.where("c > 1").select(*keys), keys).select("did", "tk", "n", (F.col("a") - F.col("o2")).alias("s"), (F.col("a") - F.col("o1") + length).alias("e")), "marks"))
        if b == 0:
            drop_path(scratch.spark, path)
            break
        open_ = alike.join(varied.where("d > 1").select("ah", "q", "common"), ["ah", "q", "common"]).select("ah", "q", "common", "h1", "h2", "one.did", "one.tk", "one.n", "one.a")
        item = cut.join(open_, [*keys, "did", "tk", "n", "a"]).select("ah", "did", "tk", "n", "a", "o2", "o1", "off", "bytes")
        item = scratch.saved(item, "windows")
        drop_path(scratch.spark, path)
        release(scratch.spark)
        if item.isEmpty():
            break
    return marks


def repeated_spans(df: DataFrame, length: int = LENGTH, text: str = "text", doc_id: str = "doc_id", anchor: int = ANCHOR) -> DataFrame:
    """(did, tk, n, spans) of each text that has a byte covered by a ``length``-byte string that also starts elsewhere.

    ``did`` is the id (the smallest long for null), ``tk`` the text's 64-bit hash, ``n`` its bytes; ``spans`` lists (s, e), not yet merged.
    """
    return _spans(keyed_texts(df, text, doc_id), length, anchor)[0]


def _spans(base: DataFrame, length: int, anchor: int) -> tuple[DataFrame, str]:
    """:func:`repeated_spans` of (did, tk, text) rows, where ``text`` may be binary, and the path of the table."""
    if not anchor < length < 1 << _OFFSET_BITS:
        raise ValueError("length must be above the anchor's and under 4096")
    spark = base.sparkSession
    scratch = Scratch(spark)
    found, found_path = saved(spark, _anchored(base.where(F.octet_length("text") >= length), length, anchor), "segments")
    release(spark)
    counts = found.groupBy("ah", "sh").agg(F.count("*").alias("c"))
    counts, counts_path = saved(spark, counts, "segment-counts")
    kinds = counts.groupBy("ah").agg(F.count("*").alias("d"), F.max("c").alias("most")).where("d > 1 or most > 1").select("ah", "d")
    wanted = counts.join(kinds, "ah").select("ah", "sh", "c", "d").where("c > 1 or d > 1")
    hits, hits_path = saved(spark, found.join(wanted, ["ah", "sh"]), "segment-hits")
    drop_path(spark, found_path)
    drop_path(spark, counts_path)
    release(spark)
    whole = hits.where("c > 1").select("did", "tk", "n", _start().alias("s"), (_start() + _span() + length).alias("e"))
    ones = hits.where("d > 1").groupBy("ah", "sh", "d").agg(F.min(F.struct("did", "tk", "n", "pos")).alias("one")).select("ah", "sh", "d", "one.*")
    lists = ones.groupBy("did", "tk", "n").agg(F.collect_list(F.struct("ah", "sh", "d", "pos")).alias("wanted"))
    asked = base.select("did", "tk", "text").join(lists.hint("merge"), ["did", "tk"]).where(F.octet_length("text") == F.col("n"))

    def fetch(batches):
        for part, data, offs in blocks(batches, "text"):
            lists = part.column(4)
            inner = lists.flatten()
            if not len(inner):
                continue
            row = np.repeat(np.arange(part.num_rows), np.diff(np.asarray(lists.offsets)))
            ah, sh, d, pos = inner.flatten()
            p = pos.to_numpy()
            start = offs[row] + (p >> (2 * _OFFSET_BITS))
            end = start + (p >> _OFFSET_BITS & ((1 << _OFFSET_BITS) - 1)) + length
            raw = data.tobytes()
            pick = pa.array(row)
            yield pa.RecordBatch.from_arrays([ah, sh, *[part.column(k).take(pick) for k in (0, 1, 3)], pos, pa.array([raw[a:z] for a, z in zip(start.tolist(), end.tolist())], pa.binary()), d], names=["ah", "sh", "did", "tk", "n", "pos", "bytes", "d"])

    schema = "ah bigint, sh bigint, did bigint, tk bigint, n bigint, pos bigint, bytes binary, d bigint"
    pieces = scratch.saved(asked.select("did", "tk", "text", "n", "wanted").mapInArrow(fetch, schema), "segment-bytes")
    release(spark)
    marks = [whole, _by_columns(pieces.where(F.col("d") <= BUCKET).drop("d"), length, anchor)]
    large = pieces.where(F.col("d") > BUCKET).dropDuplicates(["ah", "sh"])
    if not large.isEmpty():
        marks += _by_halves(scratch, large, length)
    every = marks[0]
    for m in marks[1:]:
        every = every.unionByName(m)
    spans, path = saved(spark, every.distinct().groupBy("did", "tk", "n").agg(F.collect_list(F.struct("s", "e")).alias("spans")), "repeat-spans")
    drop_path(spark, hits_path)
    scratch.clear()
    release(spark)
    return spans, path


def _within(base: DataFrame, short: DataFrame, length: int, anchor: int) -> DataFrame:
    """:func:`repeated_spans` for ``length``, from ``short``, those for a smaller length.

    Each longer repeat lies in a run of bytes that the shorter ones cover, and so does its other place; only these runs are searched.
    """
    spark = base.sparkSession
    scratch = Scratch(spark)
    joined = base.select("did", "tk", "text").join(short.hint("merge"), ["did", "tk"]).where(F.octet_length("text") == F.col("n"))

    def cut(batches):
        for part, data, offs in blocks(batches, "text"):
            raw = data.tobytes()
            rows, starts, runs = [], [], []
            for k, listed in enumerate(part.column(4)):
                for s, e in _merged(listed.as_py()):
                    if e - s >= length:
                        rows.append(k)
                        starts.append(s)
                        runs.append(raw[int(offs[k]) + s : int(offs[k]) + e])
            pick = pa.array(rows, pa.int64())
            yield pa.RecordBatch.from_arrays([*(part.column(k).take(pick) for k in (0, 1, 3)), pa.array(starts, pa.int64()), pa.array(runs, pa.binary())], names=["did", "tk", "n", "at", "text"])

    found = joined.select("did", "tk", "text", "n", "spans").mapInArrow(cut, "did bigint, tk bigint, n bigint, at bigint, text binary")
    found = scratch.saved(found.select("did", "tk", "n", "at", F.xxhash64("tk", "n", "at").alias("rk"), "text"), "covered-runs")
    release(spark)
    long, path = _spans(found.select("did", F.col("rk").alias("tk"), "text"), length, anchor)
    scratch.paths.append(path)
    places = found.select("did", "tk", "n", "at", "rk").distinct()
    moved = places.join(long.select("did", F.col("tk").alias("rk"), "spans"), ["did", "rk"])
    moved = moved.select("did", "tk", "n", F.transform("spans", lambda x: F.struct((x["s"] + F.col("at")).alias("s"), (x["e"] + F.col("at")).alias("e"))).alias("spans"))
    out, _ = saved(spark, moved.groupBy("did", "tk", "n").agg(F.flatten(F.collect_list("spans")).alias("spans")), "repeat-spans")
    scratch.clear()
    release(spark)
    return out


def keyed_texts(df: DataFrame, text: str, doc_id: str, *more: str) -> DataFrame:
    whole = F.coalesce(F.col(text), F.lit(""))
    return df.select(F.coalesce(F.col(doc_id).cast("bigint"), F.lit(-(1 << 63))).alias("did"), F.xxhash64(whole).alias("tk"), whole.alias("text"), *more)


def _merged(spans) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for x in sorted((x["s"], x["e"]) for x in spans):
        if out and x[0] <= out[-1][1]:
            out[-1][1] = max(out[-1][1], x[1])
        else:
            out.append([*x])
    return [(a, b) for a, b in out]


def without_repeats(df: DataFrame, length: int = LENGTH, text: str = "text", doc_id: str = "doc_id", keep: tuple[str, ...] = ("doc_id",), with_text: bool = False, passage: int | None = None) -> DataFrame:
    """``keep`` columns, ``n_bytes``, ``n_removed``, ``n_spans``, ``kept_sha256`` and with ``with_text`` the ``kept_text``.

    Each byte covered by a ``length``-byte string that also starts anywhere else is removed, judged on the input. Null and empty texts
    have none; rows alike in id and text are two places of one string. ``kept_text`` leaves out a character that was cut.
    With ``passage``, a smaller number of bytes: also ``n_passages`` and ``passage_bytes``, the runs of bytes covered by strings
    of that length that start elsewhere too, which stay. One row out for each row in; columns outside ``keep`` and the text are dropped.
    """
    base = keyed_texts(df.select(*{*keep, text, doc_id}), text, doc_id, *[F.col(c).alias(f"k{i}") for i, c in enumerate(keep)])
    wide, more = len(keep), passage is not None and passage < length
    if more:
        short, _ = _spans(base.select("did", "tk", "text"), passage, min(ANCHOR, passage - 1))
        spans = _within(base, short, length, ANCHOR)
    else:
        spans, _ = _spans(base.select("did", "tk", "text"), length, min(ANCHOR, length - 1))
    joined = base.join(spans.hint("merge"), ["did", "tk"], "left").withColumn("own", F.when(F.octet_length("text") == F.col("n"), F.col("spans"))).drop("spans", "n")
    if more:
        joined = joined.join(short.hint("merge"), ["did", "tk"], "left").withColumn("passages", F.when(F.octet_length("text") == F.col("n"), F.col("spans")))
    joined = joined.select(*[f"k{i}" for i in range(wide)], "text", "own", *(["passages"] if more else []))
    schema = T.StructType([*[T.StructField(c, df.schema[c].dataType) for c in keep], T.StructField("n_bytes", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("n_spans", T.LongType()), T.StructField("kept_sha256", T.StringType())])
    schema = T.StructType([*schema.fields, *([T.StructField("n_passages", T.LongType()), T.StructField("passage_bytes", T.LongType())] if more else []), *([T.StructField("kept_text", T.StringType())] if with_text else [])])

    def run(batches):
        for part, data, offs in blocks(batches, "text"):
            raw = data.tobytes()
            removed, runs, sha, texts = [], [], [], []
            for k, listed in enumerate(part.column(wide + 1)):
                a, z = int(offs[k]), int(offs[k + 1])
                cut = _merged(listed.as_py() or [])
                edges = [0, *(x for c in cut for x in c), z - a]
                kept = b"".join(raw[a + edges[i] : a + edges[i + 1]] for i in range(0, len(edges), 2))
                removed.append(z - a - len(kept))
                runs.append(len(cut))
                sha.append(hashlib.sha256(kept).hexdigest())
                if with_text:
                    texts.append(kept.decode("utf-8", "ignore"))
            cols = [*part.columns[:wide], pa.array(np.diff(offs)), pa.array(removed, pa.int64()), pa.array(runs, pa.int64()), pa.array(sha, pa.string())]
            if more:
                found = [_merged(listed.as_py() or []) for listed in part.column(wide + 2)]
                cols += [pa.array([len(x) for x in found], pa.int64()), pa.array([sum(e - s for s, e in x) for x in found], pa.int64())]
            yield pa.RecordBatch.from_arrays(cols + ([pa.array(texts, pa.string())] if with_text else []), names=schema.names)

    return joined.mapInArrow(run, schema)


def brute_force(texts: list[str | None], length: int) -> list[list[tuple[int, int]]]:
    """Merged removed runs of each text, by a table of all windows; for tests."""
    raw = [(t or "").encode() for t in texts]
    seen: dict[bytes, int] = {}
    for r in raw:
        for i in range(len(r) - length + 1):
            seen[r[i : i + length]] = seen.get(r[i : i + length], 0) + 1
    return [_merged([{"s": i, "e": i + length} for i in range(len(r) - length + 1) if seen[r[i : i + length]] > 1]) for r in raw]
