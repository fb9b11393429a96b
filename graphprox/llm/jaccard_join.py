"""Set similarity join over word shingles: chosen-path recursion, small buckets by brute force, exact check.

Equal sets are a class and stand once, with their number. Each of ``RUNS`` runs begins with all classes in the nodes
of two sampled coordinates of the sets' minhash vectors, that is of sampled shared shingles, and divides a node by ``SPLITS`` pairs of further coordinates.
A pair at the threshold agrees on a coordinate with probability 0.8 and on two with 0.64, so with three of these a run keeps it with
probability 0.93 at any depth, and four runs miss 2 in 100,000; sets that agree on less than 0.57 of the coordinates become fewer with each level. A node of
up to ``TASK_NODE`` sets is divided to the end in one task, larger ones by joins. Few sets are compared by sketches; a node that splitting
does not divide holds near copies and becomes one cluster. Sketch links and such nodes give clusters; each class is in
one cluster, and all its pairs are checked on the whole sets, in pairs of chunks where the cluster is large.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ._components import components, release
from ._text import Scratch, blocks, lower_words, mix, string_keys
from .embedding_dedup import _Forest, groups_of

WORDS = 5
RUNS, COORDINATES = 4, 64
SMALL_NODE = 96
#: Sets of a node that one task divides: 64 bytes each.
TASK_NODE = 4096
#: Children of each set where a node is divided; each child takes two coordinates.
SPLITS = 3
#: Equal sketch bytes, of 64, for a likely link: 3.5 deviations below the mean at similarity 0.8.
LIKELY = 40
#: A node is not divided any more if in ``AGREE`` of ``TRIED`` coordinates this share of its sets has the sketch byte of one of ``DRAWN`` sets.
DENSE, TRIED, AGREE, DRAWN = 0.6, 8, 6, 3
MAX_DEPTH = 12
#: Sets, and bytes of them, in a chunk of a large cluster.
CHUNK, CHUNK_BYTES = 1024, 4 << 20
_MASK = np.uint64((1 << 48) - 1)
_rng = np.random.default_rng(41)
_STEP = _rng.integers(1 << 62, 1 << 63, WORDS, dtype=np.uint64) | np.uint64(1)
_MUL = (_rng.integers(1 << 30, 1 << 31, COORDINATES, dtype=np.uint32) << np.uint32(1)) | np.uint32(1)
_ADD = _rng.integers(0, 1 << 31, COORDINATES, dtype=np.uint32)


def shingle_sets(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(sorted distinct 48-bit shingle hashes of each row, row offsets into them). A text of one to four words is one shingle."""
    flat, start, end, first = lower_words(data, offs)
    rows = len(offs) - 1
    if not len(start):
        return np.zeros(0, np.uint64), np.zeros(rows + 1, np.int64)
    words = string_keys(flat, start, end)
    count = np.diff(first)
    n = np.where(count >= WORDS, count - WORDS + 1, np.minimum(count, 1))
    row = np.repeat(np.arange(rows), n)
    at = first[row] + np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
    total = np.zeros(len(at), np.uint64)
    for k in range(WORDS):
        inside = np.minimum(at + k, len(words) - 1)
        total += np.where(at + k < first[row + 1], words[inside] * _STEP[k], np.uint64(0))
    keys = row.astype(np.uint64) << np.uint64(48) | mix(total) >> np.uint64(16)
    keys.sort()
    keys = keys[np.concatenate([[True], keys[1:] != keys[:-1]])]
    return keys & _MASK, np.searchsorted(keys >> np.uint64(48), np.arange(rows + 1, dtype=np.uint64))


def _set_keys(values: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit hashes of each set that is not empty."""
    if not len(values):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    begin = at[:-1][np.diff(at) > 0]
    return tuple(np.add.reduceat(mix(values ^ np.uint64(c)), begin).view(np.int64) for c in (0, 0xA5A5A5A5A5))


def _sketch(values: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Minhash vectors (sets that are not empty, coordinates)."""
    begin = at[:-1][np.diff(at) > 0]
    out = np.empty((len(begin), COORDINATES), np.uint32)
    short = (values >> np.uint64(16)).astype(np.uint32)
    for k in range(COORDINATES if len(begin) else 0):
        x = short * _MUL[k] + _ADD[k]
        x ^= x >> np.uint32(15)
        x *= np.uint32(0x2C1B3C6D)
        out[:, k] = np.minimum.reduceat(x, begin)
    return out


def _profiles(df: DataFrame, text: str, doc_id: str) -> DataFrame:
    """``id``, set hashes, set size, the nodes below each run's root, and the sketch; all null for a text without words."""
    schema = T.StructType([T.StructField("id", T.LongType()), T.StructField("k1", T.LongType()), T.StructField("k2", T.LongType()), T.StructField("n", T.IntegerType()), T.StructField("roots", T.ArrayType(T.LongType())), T.StructField("sketch", T.BinaryType())])

    def run(batches):
        for part, data, offs in blocks(batches):
            values, at = shingle_sets(data, offs)
            some = np.diff(at) > 0
            k1, k2 = _set_keys(values, at)
            h = _sketch(values, at)
            roots = mix(h[:, : 2 * RUNS].astype(np.uint64) << np.uint64(8) | np.arange(2 * RUNS, dtype=np.uint64)).view(np.int64)
            bytes8 = (h ^ h >> np.uint32(11)).astype(np.uint8)
            place = np.cumsum(some) - 1
            pick = pa.array(np.where(some, place, 0), mask=~some)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(h) + 1, dtype=np.int32) * (2 * RUNS)), pa.array(roots.ravel()))
            sketches = pa.FixedSizeBinaryArray.from_buffers(pa.binary(COORDINATES), len(h), [None, pa.py_buffer(np.ascontiguousarray(bytes8))]).cast(pa.binary())
            cols = [x.take(pick) for x in (pa.array(k1), pa.array(k2))]
            yield pa.RecordBatch.from_arrays([part.column(0), *cols, pa.array(np.diff(at).astype(np.int32)), lists.take(pick), sketches.take(pick)], names=schema.names)

    return df.select(F.col(doc_id).cast("bigint").alias("id"), F.col(text).alias("text")).mapInArrow(run, schema)


def _tree(linked: np.ndarray) -> list[tuple[int, int]]:
    """Spanning-forest edges of a symmetric matrix of links, a row at a time."""
    left, edges = np.ones(len(linked), bool), []
    for root in range(len(linked)):
        todo = [root] if left[root] else []
        left[root] = False
        while todo:
            p = todo.pop()
            new = np.flatnonzero(linked[p] & left).tolist()
            left[new] = False
            edges += [(p, q) for q in new]
            todo += new
    return edges


def _divided(x: np.ndarray, node: int, used: int) -> list[tuple[int, int]]:
    """Likely links of one node, by sketches (rows of ``x``): spanning-forest edges. ``used`` has a bit for each coordinate that agrees already."""
    f, todo = _Forest(len(x)), [(np.arange(len(x)), used, 0)]
    rng = np.random.default_rng([node & 0xFFFFFFFF, node >> 32 & 0xFFFFFFFF])
    while todo:
        rows, used, depth = todo.pop()
        if len(rows) <= SMALL_NODE:
            y = x[rows]
            for p, q in _tree((y[:, None, :] == y[None, :, :]).sum(2) >= LIKELY):
                f.join(int(rows[p]), int(rows[q]))
            continue
        tried = rng.permutation([t for t in range(COORDINATES) if not used >> t & 1])[:TRIED]
        y = x[np.ix_(rows, tried)]
        drawn = y[rng.permutation(len(rows))[:DRAWN]]
        share = (y[:, None, :] == drawn[None, :, :]).mean(0).max(0)
        if depth == MAX_DEPTH or (share >= DENSE).sum() >= AGREE:
            for q in rows[1:].tolist():
                f.join(int(rows[0]), q)
            continue
        for k in range(SPLITS):
            key = y[:, 2 * k].astype(np.int32) << 8 | y[:, 2 * k + 1]
            order = np.argsort(key, kind="stable")
            cuts = np.flatnonzero(np.diff(key[order])) + 1
            now = used | 1 << int(tried[2 * k]) | 1 << int(tried[2 * k + 1])
            todo += [(part, now, depth + 1) for part in np.split(rows[order], cuts) if len(part) > 1]
    return f.edges


def _likely(nodes: DataFrame) -> DataFrame:
    """Sketch links in nodes of up to TASK_NODE sets: spanning-forest edges (a, b) from rows (node, c, used, sketch)."""

    def run(batches):
        for b, starts in groups_of(batches, 1):
            node, c, used = (b.column(k).to_numpy(zero_copy_only=False) for k in range(3))
            x = np.frombuffer(b"".join(b.column(3).to_pylist()), np.uint8).reshape(-1, COORDINATES)
            left, right = [], []
            for s, e in zip(starts.tolist(), starts[1:].tolist()):
                if e - s == 2:
                    if (x[s] == x[s + 1]).sum() >= LIKELY:
                        left.append(c[s])
                        right.append(c[s + 1])
                    continue
                if e - s < 2:
                    continue
                for p, q in _divided(x[s:e], int(node[s]), int(used[s]) & (1 << 64) - 1):
                    left.append(c[s + p])
                    right.append(c[s + q])
            yield pa.RecordBatch.from_arrays([pa.array(left, pa.int64()), pa.array(right, pa.int64())], names=["a", "b"])

    return nodes.repartition("node").sortWithinPartitions("node").mapInArrow(run, "a bigint, b bigint")


def _clusters(spark, classes: DataFrame, lasting: Scratch) -> DataFrame:
    """Recursive splitting; (node, component) of every class with a likely partner."""
    edges, scratch = None, Scratch(spark)

    def add(df: DataFrame) -> None:
        nonlocal edges
        got = scratch.saved(df.distinct(), "likely-links")
        edges = got if edges is None else edges.unionByName(got)

    sketches = classes.select("c", "sketch")
    # ``used`` has a bit for each coordinate between the root and the node: there all its sets agree already
    now = classes.select("c", F.posexplode("roots").alias("at", "node")).select("c", "node", F.expr("shiftleft(1L, at)").alias("used"))
    tried = F.expr(f"slice(array_sort(transform(filter(sequence(0, {COORDINATES - 1}), i -> shiftright(used, i) & 1 = 0), i -> struct(xxhash64(node, i) AS h, i AS at))), 1, {TRIED}).at")
    for depth in range(MAX_DEPTH + 1):
        now = scratch.saved(now, "nodes")
        sizes = scratch.saved(now.groupBy("node").agg(F.count("*").alias("n"), F.first("used").alias("used")).where("n > 1"), "node-sizes")
        small = now.join(sizes.where(F.col("n") <= TASK_NODE).select("node"), "node")
        add(_likely(small.join(sketches, "c").select("node", "c", "used", "sketch")))
        big = scratch.saved(sizes.where(F.col("n") > TASK_NODE).select("node", tried.alias("tried")), "big-nodes")
        release(spark)
        if big.isEmpty():
            break
        members = scratch.saved(now.join(big, "node").join(sketches, "c"), "node-members")
        shares = members.groupBy("node").agg(F.min("c").alias("b"), F.lit(True).alias("dense"))
        if depth < MAX_DEPTH:
            # one coordinate alone may agree because of one passage: a shingle of low hash is the least of most sets that hold it
            drawn = members.groupBy("node").agg(F.min("c").alias("b"), *[F.min_by("sketch", F.xxhash64("c", F.lit(r))).alias(f"r{r}") for r in range(DRAWN)])
            drawn = scratch.saved(drawn, "drawn")
            at = [F.get("tried", F.lit(t)) + 1 for t in range(TRIED)]
            same = [[F.count_if(F.substring("sketch", x, F.lit(1)) == F.substring(f"r{r}", x, F.lit(1))).alias(f"s{t}_{r}") for r in range(DRAWN)] for t, x in enumerate(at)]
            shares = members.join(drawn, "node").groupBy("node").agg(F.first("b").alias("b"), F.count("*").alias("n"), *[x for xs in same for x in xs])
            agree = sum((F.greatest(*[F.col(f"s{t}_{r}") for r in range(DRAWN)]) >= DENSE * F.col("n")).cast("int") for t in range(TRIED))
            shares = shares.select("node", "b", (agree >= AGREE).alias("dense"))
        dense = scratch.saved(shares.where("dense").select("node", "b"), "dense-nodes")
        add(members.join(dense, "node").select(F.col("c").alias("a"), "b"))
        parts = F.array(*[F.slice("tried", 2 * k + 1, 2) for k in range(SPLITS)])
        split = members.join(dense, "node", "left_anti").select("c", "node", "used", "sketch", F.explode(parts).alias("at"))
        one, two = F.get("at", F.lit(0)), F.get("at", F.lit(1))
        child = F.xxhash64("node", one, F.substring("sketch", one + 1, F.lit(1)), two, F.substring("sketch", two + 1, F.lit(1)))
        now = split.select("c", child.alias("node"), F.expr("used | shiftleft(1L, at[0]) | shiftleft(1L, at[1])").alias("used"))
    found = lasting.saved(components(spark, edges), "clusters")
    scratch.clear()
    return found


def near_texts(df: DataFrame, text: str = "text", doc_id: str = "doc_id", numerator: int = 4, denominator: int = 5) -> DataFrame:
    """``doc_id``, ``class_id`` (smallest id with the same set), ``component_id`` (smallest id reachable by links) and ``n_links`` of each row.

    Two rows are linked if the Jaccard similarity of their sets of five-word shingles is at least numerator/denominator.
    Words are runs of digits, letters and everything above ASCII, with A-Z lowered. A text of one to four words has one
    shingle. Null, empty and wordless texts, and rows with a null id, are linked with nothing and stand for themselves.
    Rows alike in text are linked as any others, and rows that share an id keep their own classes; other columns are dropped.
    The sketches and the number of runs are set for similarities of 0.8 and more; smaller thresholds are refused.
    """
    if 5 * numerator < 4 * denominator:
        raise ValueError("a threshold below 0.8 needs more runs and longer sketches than this join has")
    spark = df.sparkSession
    scratch, lasting = Scratch(spark), Scratch(spark)  # the result is read from what lasts
    rows = lasting.saved(_profiles(df, text, doc_id), "set-profiles")
    usable = F.col("k1").isNotNull() & F.col("id").isNotNull()
    # a class goes by a hash of its set, since ids may repeat
    classes = rows.where(usable).groupBy("k1", "k2").agg(F.xxhash64("k1", "k2").alias("c"), F.min("id").alias("least"), F.count("*").alias("m"), F.first("n").alias("size"), F.first("roots").alias("roots"), F.first("sketch").alias("sketch"))
    classes = lasting.saved(classes, "set-classes")
    release(spark)
    clusters = _clusters(spark, classes, scratch)
    release(spark)
    members = clusters.join(classes.select("k1", "k2", "m", "size", "least", F.col("c").alias("node")), "node")
    chunks = F.ceil(F.greatest(F.count("*") / CHUNK, F.sum(F.col("size").cast("bigint")) * 6 / CHUNK_BYTES)).cast("int")
    members = members.join(members.groupBy("component").agg(chunks.alias("k")), "component").select(F.col("least").alias("id"), F.col("node").alias("c"), "component", "k", "k1", "k2", "m")
    wanted = scratch.saved(members, "cluster-members")
    texts = df.select(F.col(doc_id).cast("bigint").alias("id"), F.col(text).alias("text")).join(wanted.hint("merge"), "id")  # one plan at every size: a broadcast here would end as the corpus grows

    def sets(batches):
        for part, data, offs in blocks(batches):
            values, at = shingle_sets(data, offs)
            k1, k2 = _set_keys(values, at)
            some = np.flatnonzero(np.diff(at) > 0)
            same = (part.column(2).to_numpy()[some] == k1) & (part.column(3).to_numpy()[some] == k2)
            keep = some[same]
            raw = np.ascontiguousarray(values).view(np.uint8).reshape(-1, 8)[:, :6].tobytes()
            packed = pa.array([raw[6 * a : 6 * b] for a, b in zip(at[keep].tolist(), at[keep + 1].tolist())], pa.binary())
            chosen = part.take(pa.array(keep))
            yield pa.RecordBatch.from_arrays([chosen.column(0), chosen.column(4), chosen.column(5), chosen.column(6), packed], names=["c", "component", "k", "m", "shingles"])

    dealt = texts.select("c", "text", "k1", "k2", "component", "k", "m").mapInArrow(sets, "c bigint, component bigint, k int, m bigint, shingles binary")
    dealt = dealt.withColumn("mine", F.pmod(F.xxhash64(F.lit(9), "c"), F.col("k")).cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("k") - 1)))
    dealt = dealt.select("component", F.least("mine", "other").alias("i"), F.greatest("mine", "other").alias("j"), "mine", "c", "m", "shingles")

    def test(batches):
        for b, starts in groups_of(batches, 3):
            i, j, mine, c, m = (b.column(k).to_numpy(zero_copy_only=False) for k in (1, 2, 3, 4, 5))
            packed = b.column(6)
            who, links, left, right = [], [], [], []
            for s, e in zip(starts.tolist(), starts[1:].tolist()):
                _, once = np.unique(c[s:e], return_index=True)  # rows alike in text and id
                if len(once) < 2:
                    continue
                at = s + once
                raw = [packed[k].as_buffer() for k in at.tolist()]
                size = np.array([len(r) // 6 for r in raw])
                wide = np.zeros((int(size.sum()), 8), np.uint8)
                wide[:, :6] = np.frombuffer(b"".join(raw), np.uint8).reshape(-1, 6)
                values = wide.view(np.uint64).ravel()
                owner = np.repeat(np.arange(len(at)), size)
                order = np.argsort(values, kind="stable")
                values, owner = values[order], owner[order]
                code = np.cumsum(np.concatenate([[False], values[1:] != values[:-1]]))
                shared = np.bincount(code)[code] > 1
                owner, code = owner[shared], code[shared]
                if not len(code):
                    continue
                code = np.cumsum(np.concatenate([[False], code[1:] != code[:-1]]))
                one = np.flatnonzero(mine[at] == i[s])
                two = one if i[s] == j[s] else np.flatnonzero(mine[at] == j[s])
                if not len(one) or not len(two):
                    continue
                common, wide = np.zeros((len(one), len(two))), max(1 << 10, (1 << 22) // len(at))
                for lo in range(0, int(code[-1]) + 1, wide):
                    a, z = np.searchsorted(code, [lo, lo + wide])
                    x = np.zeros((len(at), min(wide, int(code[-1]) + 1 - lo)), np.float32)
                    x[owner[a:z], code[a:z] - lo] = 1
                    common += x[one] @ x[two].T
                near = common * (numerator + denominator) >= numerator * (size[one][:, None] + size[two][None, :])
                ok = np.zeros((len(at), len(at)), bool)
                ok[np.ix_(one, two)] = near
                ok[np.ix_(two, one)] = near.T
                np.fill_diagonal(ok, False)
                linked = ok @ m[at]
                hit = np.flatnonzero(linked)
                who += c[at[hit]].tolist()
                links += linked[hit].tolist()
                edges = _tree(ok)
                left += [int(c[at[p]]) for p, _ in edges]
                right += [int(c[at[q]]) for _, q in edges]
            yield pa.RecordBatch.from_arrays([pa.array(who + left, pa.int64()), pa.array([None] * len(who) + right, pa.int64()), pa.array(links + [0] * len(left), pa.int64())], names=["a", "b", "links"])

    met = dealt.repartitionByRange("component", "i", "j").sortWithinPartitions("component", "i", "j").mapInArrow(test, "a bigint, b bigint, links bigint")
    met = lasting.saved(met, "set-links")
    scratch.clear()
    release(spark)
    found = components(spark, met.where("b is not null").select("a", "b")).withColumnRenamed("node", "c")
    named = found.join(classes.select("c", "least"), "c").groupBy("component").agg(F.min("least").alias("named"))
    linked = met.where("b is null").groupBy(F.col("a").alias("c")).agg(F.sum("links").alias("links"))
    info = classes.select("k1", "k2", "c", "least", "m").join(linked, "c", "left").join(found.join(named, "component").drop("component"), "c", "left")
    info = info.select("k1", "k2", F.col("least").alias("class_id"), F.coalesce("named", "least").alias("component_id"), (F.coalesce("links", F.lit(0)) + F.col("m") - 1).alias("n_links"))
    alone = rows.where(~usable).select("id", F.col("id").alias("class_id"), F.col("id").alias("component_id"), F.lit(0).cast("bigint").alias("n_links"))
    joined = rows.where(usable).select("id", "k1", "k2").join(info, ["k1", "k2"]).select("id", "class_id", "component_id", "n_links")
    return joined.unionByName(alone).withColumnRenamed("id", "doc_id")


_WORDS = r"""regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"""

ORACLE = f"""
WITH RECURSIVE w AS (SELECT doc_id, {_WORDS} AS w FROM documents),
s AS MATERIALIZED (
  SELECT DISTINCT doc_id, hash(array_to_string(w[i:i + 4], ' ')) AS x FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
common AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.x = b.x AND a.doc_id <> b.doc_id GROUP BY a.doc_id, b.doc_id),
link AS MATERIALIZED (SELECT x, y, c = p.n AND c = q.n AS same FROM common JOIN n p ON x = p.doc_id JOIN n q ON y = q.doc_id WHERE 9 * c >= 4 * (p.n + q.n)),
reach(x, y) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.x, l.y FROM reach r JOIN link l ON r.y = l.x)
SELECT d.doc_id, least(d.doc_id, coalesce(k.same, d.doc_id)) AS class_id, c.c AS component_id, coalesce(k.n, 0)::BIGINT AS n_links
FROM documents d LEFT JOIN (SELECT x, count(*) AS n, min(y) FILTER (same) AS same FROM link GROUP BY x) k ON d.doc_id = k.x
JOIN (SELECT x, min(y) AS c FROM reach GROUP BY x) c ON d.doc_id = c.x
"""
