"""The text operators against libraries, brute force and SQL, and on nulls, empty and long texts, ties, repeats and empty tables."""

import hashlib
import os
import random
import zlib

import duckdb
import numpy as np
from graphprox import _tokenizer_assets as P
import pyarrow as pa
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from graphprox.llm import bpe, decontaminate, embedding_dedup, jaccard_join, language_id, sharding, suffix_dedup, token_counts, token_files, toxicity
from graphprox.llm import _text
from graphprox.llm._chains import marginals, viterbi
from graphprox.llm._text import blocks
from graphprox.llm.collection_transform import CollectionTransform

TOKENIZER = P.path("byte_bpe_50k.json")
BITS = ["a", "b", " ", "  ", "\n", "'s", "'re", "'", "s", "1", "23", "é", "ß", "中文", "😀", "　", ".", "!!", "<|endoftext|>", "<|", "x'd", "aaaa", "the", " of", "ing", "́", "٣"]
DOCS = "doc_id bigint, text string, lang string, ids string, n bigint, c string, score string"


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(TOKENIZER)


def random_texts(n, seed=1):
    rng = random.Random(seed)
    return ["".join(rng.choice(BITS) for _ in range(rng.randint(0, 30))) for _ in range(n)] + [None, "", "a" * 3000, "ab" * 700, " " * 500, "-" * 333, "x " * 4000]


def frame(spark, texts):
    """Documents with columns whose names clash with the operators' own."""
    return spark.createDataFrame([(i, t, "en", "x", 1, "y", "z") for i, t in enumerate(texts)], DOCS)


def test_tokens_equal_the_library(spark, library):
    texts = random_texts(400)
    df = frame(spark, texts).repartition(3)
    want = {i: library.encode(t or "", add_special_tokens=False).ids for i, t in enumerate(texts)}
    counts = {r.doc_id: r for r in token_counts.token_counts(df, TOKENIZER, limit=20, table=True).collect()}
    for i, ids in want.items():
        assert counts[i].n_tokens == len(ids) and counts[i].over_limit == (len(ids) > 20) and counts[i].n_bytes == len((texts[i] or "").encode())
    trips = {r.doc_id: r for r in bpe.round_trip(df, TOKENIZER).collect()}
    for i, ids in want.items():
        assert trips[i].ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert trips[i].decoded_sha256 == hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()
    back = bpe.decode_ids(bpe.encode_texts(df, TOKENIZER), TOKENIZER).collect()
    assert {r.doc_id: r.text for r in back} == {i: t or "" for i, t in enumerate(texts)}


def test_prefix_counts(spark, library):
    e, texts = bpe.encoder(TOKENIZER), random_texts(40, 3)[:44]
    full = [[len(library.encode((t or "")[:k], add_special_tokens=False).ids) for k in range(len(t or "") + 1)] for t in texts]
    for t, counts in zip(texts, full):
        c = token_counts.PrefixCounts(e, t)
        at = [len((t or "")[:k].encode()) for k in range(len(t or "") + 1)]
        assert c.every() == (at, counts)
        for budget in (0, 1, 2, 5, 9):
            assert c.longest_within(budget) == at[max(k for k, n in enumerate(counts) if n <= budget)]
    for r in token_counts.token_counts(frame(spark, texts), TOKENIZER, limit=7, table=True).collect():
        t, counts = texts[r.doc_id] or "", full[r.doc_id]
        at = [len(t[:k].encode()) for k in range(len(t) + 1)]
        assert (r.prefix_bytes, r.prefix_tokens) == (at, counts) and r.within_bytes == at[max(k for k, n in enumerate(counts) if n <= 7)]


def thue_morse(n):
    """Two strings of n letters that every polynomial hash modulo a power of two takes for one."""
    s = "a"
    while len(s) < n:
        s += s.translate({97: "b", 98: "a"})
    return s, s.translate({97: "b", 98: "a"})


@pytest.mark.parametrize("size", [1024, 4096])
def test_strings_that_polynomials_confuse(spark, library, size):
    x, y = thue_morse(size)
    df = frame(spark, [x, y, x]).repartition(1)
    counts = {r.doc_id: r.n_tokens for r in token_counts.token_counts(df, TOKENIZER).collect()}
    trips = {r.doc_id: r.ids_sha256 for r in bpe.round_trip(df, TOKENIZER).collect()}
    for i, t in enumerate((x, y, x)):
        ids = library.encode(t, add_special_tokens=False).ids
        assert counts[i] == len(ids) and trips[i] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
    data, offs = np.frombuffer((x + y).encode(), np.uint8), np.array([0, size, 2 * size])
    ids, at = bpe.Encoder(TOKENIZER, True).encode(data, offs)
    assert [ids[at[k] : at[k + 1]].tolist() for k in (0, 1)] == [library.encode(t, add_special_tokens=False).ids for t in (x, y)]
    got = {r.doc_id: (r.class_id, r.n_links) for r in jaccard_join.near_texts(df).collect()}
    assert got == {0: (0, 1), 1: (1, 0), 2: (0, 1)}
    hits = {r.doc_id: len(r.hit_spans) for r in decontaminate.contamination(df, spark.createDataFrame([(0, y)], "item_id bigint, text string")).collect()}
    assert hits == {0: 0, 1: 2, 2: 0}
    texts = ["start " + x + " end", "other " + y, "third " + y]
    cut = suffix_dedup.brute_force(texts, 400)
    for r in suffix_dedup.without_repeats(frame(spark, texts)).collect():
        assert (r.n_removed, r.n_spans) == (sum(e - s for s, e in cut[r.doc_id]), len(cut[r.doc_id]))


def test_distinct_strings_with_equal_keys(monkeypatch):
    """Strings whose keys are forced to meet are still told apart."""
    rng = random.Random(2)
    texts = [bytes(rng.choice(b"ab\0") for _ in range(rng.choice([0, 1, 2, 7, 8, 9, 16, 17, 63, 64, 65, 130]))) for _ in range(3000)]
    ends = np.cumsum([len(t) for t in texts])
    starts, data = ends - [len(t) for t in texts], np.frombuffer(b"".join(texts), np.uint8)
    keys = _text.string_keys
    for mask in ((1 << 64) - 1, 3):
        monkeypatch.setattr(_text, "string_keys", lambda d, s, e, w=None, m=mask: np.where(e - s > 8, keys(d, s, e, w) & np.uint64(m), keys(d, s, e, w)))
        where, number = _text.distinct_strings(data, starts, ends)
        assert len(where) == len(set(texts)) and all(texts[where[n]] == t for n, t in zip(number, texts))


def test_stream_encoder_keeps_little(library):
    e = bpe.encoder(TOKENIZER)
    s, out, most = bpe.StreamEncoder(e.m), [], 0
    raw = ("abcdefgh" * 2000).encode()
    for k in range(0, len(raw), 100):
        out += s.feed(raw[k : k + 100])
        most = max(most, len(s.raw))
    assert out + s.finish() == library.encode(raw.decode(), add_special_tokens=False).ids
    assert most < 10 * e.m.longest


def test_token_files(spark, library, tmp_path):
    texts = random_texts(60, 5)
    df = frame(spark, texts).repartition(4)
    path = "file://" + str(tmp_path / "ids")
    token_files.write_tokens(df, path, TOKENIZER)
    got = token_files.id_checksums(token_files.read_tokens(spark, path)).orderBy("doc_id").collect()
    start = 0
    for r, t in zip(got, texts, strict=True):
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        assert (r.start, r.n_tokens, r.ids_crc32) == (start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    with pytest.raises(ValueError):
        token_files.write_tokens(df.withColumn("doc_id", F.lit("a")), path + "2", TOKENIZER)
    token_files.write_tokens(df.limit(0), path + "3", TOKENIZER)
    assert token_files.read_tokens(spark, path + "3").count() == 0


def test_classes_beyond_the_planes_in_use():
    import sys
    import unicodedata

    assert not any(unicodedata.category(chr(c))[0] in "LN" for c in range(bpe.LAST_PLANE, sys.maxunicode + 1))


def test_library_answers_stay_arrays(library, monkeypatch):
    """Pieces learned in one call, special ones between plain ones: the library's tokens, and no list for each piece."""
    e = bpe.Encoder(TOKENIZER, True)
    pieces = [b" the", b"<|endoftext|>", b" tokenizations", "中文".encode(), b"<|endoftext|>", b" ", b"  \n"]
    lens, flat = e._by_library(pieces)
    assert flat.dtype == np.int32 and lens.sum() == len(flat)
    assert [x.tolist() for x in np.split(flat, np.cumsum(lens)[:-1])] == [library.encode(p.decode(), add_special_tokens=False).ids for p in pieces]
    assert e._by_library([b"<|endoftext|>"])[1].tolist() == library.encode("<|endoftext|>", add_special_tokens=False).ids


def test_selective_token_reads(spark, tmp_path):
    """Few documents: the bounds and the columns reach the scan, positions stay those of the whole, pages carry indexes."""
    df = spark.createDataFrame([(i, f"text {i} " * 40) for i in range(3000)], "doc_id bigint, text string").repartition(3)
    path = "file://" + str(tmp_path / "ids")
    token_files.write_tokens(df, path, TOKENIZER, row_group_bytes=64 << 10, page_bytes=4 << 10)
    whole = {r.doc_id: (r.start, r.ids) for r in token_files.read_tokens(spark, path).collect()}
    some = token_files.read_tokens(spark, path, 1200, 1210)
    assert {r.doc_id: (r.start, r.ids) for r in some.collect()} == {i: whole[i] for i in range(1200, 1211)}
    plan = some.select("doc_id", "n_tokens")._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(doc_id,1200)" in plan and "LessThanOrEqual(doc_id,1210)" in plan and "ids:" not in plan.split("ReadSchema")[1].split("\n")[0]
    import pyarrow.parquet as pq

    for f in (tmp_path / "ids").glob("*.parquet"):
        meta = pq.ParquetFile(f).metadata
        assert meta.num_row_groups > 1
        ids = [meta.row_group(0).column(k) for k in range(meta.num_columns) if meta.row_group(0).column(k).path_in_schema.startswith("ids")][0]
        assert ids.has_offset_index and meta.row_group(0).column(0).has_column_index and any("DICTIONARY" in e for e in ids.encodings)


def test_sharding(spark):
    rng = random.Random(1)
    texts = ["w" * rng.randint(0, 300) + str(i) for i in range(600)] + ["same text"] * 300 + [None, ""]
    df = frame(spark, texts).repartition(5)
    rows = sharding.shard(df, 8).collect()
    assert len(rows) == len(texts)
    sizes = [sum(r["size"] for r in rows if r.shard == s) for s in range(8)]
    assert max(sizes) - min(sizes) < 1000
    for s in range(8):
        slots = sorted(r.slot for r in rows if r.shard == s)
        assert slots == list(range(len(slots)))
    for r in rows:
        raw = (texts[r.doc_id] or "").encode()
        assert (r["size"], r.text_crc32) == (len(raw) + 16, zlib.crc32(raw))
    counts = [0] * 7
    for r in sharding.shard(df, 7, law="rows").collect():
        counts[r.shard] += 1
    assert max(counts) - min(counts) <= 1
    by_key = {r.doc_id: r for r in sharding.shard(df, 7, law="key").collect()}
    more = {r.doc_id: r.shard for r in sharding.shard(df.repartition(2), 8, law="key").collect()}
    assert len(by_key) == len(texts) and all(r.grown_shard == more[i] and more[i] in (r.shard, 7) for i, r in by_key.items())
    assert {r.shard for r in by_key.values()} == set(range(7)) and 0 < sum(x == 7 for x in more.values()) < len(texts) / 4
    for s in range(7):
        assert sorted(r.slot for r in by_key.values() if r.shard == s) == list(range(sum(r.shard == s for r in by_key.values())))
    assert sharding.shard(df.limit(0), 8).count() == 0


def brute_vectors(rows, threshold):
    ok = {i: np.array(v, float) for i, v, label in rows if label is not None and v and all(x is not None and np.isfinite(x) for x in v) and any(v)}
    labels = {i: label for i, _, label in rows}
    near = {i: [j for j in ok if j != i and i in ok and labels[i] == labels[j] and len(ok[i]) == len(ok[j]) and ok[i] @ ok[j] / np.sqrt(ok[i] @ ok[i] * (ok[j] @ ok[j])) >= threshold] for i, _, _ in rows}
    out = {}
    for i in near:
        seen, todo = {i}, [i]
        while todo:
            for j in near[todo.pop()]:
                if j not in seen:
                    seen.add(j)
                    todo.append(j)
        out[i] = (len(near[i]), min(seen))
    return out


def test_vectors(spark):
    rng = np.random.default_rng(2)
    rows = []
    for g in range(12):
        base = rng.standard_normal(24)
        for _ in range(int(rng.integers(1, 9))):
            rows.append((base + rng.standard_normal(24) * rng.choice([0.0, 0.05, 0.3])).tolist())
    rows = [(i, [float(np.float32(x)) for x in v], i % 2) for i, v in enumerate(rows)]
    rows += [(900, None, 1), (901, [0.0] * 24, 1), (902, [float("nan")] * 24, 1), (903, [None, 1.0], 1), (904, [1.0] * 24, None), (905, [], 0), (906, [2.0, 2.0], 0), (907, [1.0, 1.0], 0)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, label int")
    got = {r.vec_id: (r.n_links, r.component_id) for r in embedding_dedup.near_vectors(df).collect()}
    assert got == brute_vectors(rows, 0.93)
    huge = [(i, [x * 1e300 if x is not None else None for x in v] if v else v, label) for i, v, label in rows]
    doubles = spark.createDataFrame(huge, "vec_id bigint, embedding array<double>, label int")
    assert {r.vec_id: (r.n_links, r.component_id) for r in embedding_dedup.near_vectors(doubles).collect()} == got
    assert embedding_dedup.near_vectors(df.limit(0)).count() == 0


def test_jaccard(spark):
    rng = random.Random(4)
    words = [f"w{i}" for i in range(400)]
    texts = []
    for _ in range(25):
        base = [rng.choice(words) for _ in range(60)]
        for _ in range(rng.randint(1, 6)):
            copy = list(base)
            for _ in range(rng.randint(0, 3)):
                copy[rng.randrange(60)] = rng.choice(words)
            texts.append(" ".join(copy))
    texts += [None, "", "!!", "one two", "One, TWO", "one two three four five", texts[0]]
    df = frame(spark, texts)
    got = {r.doc_id: (r.class_id, r.component_id, r.n_links) for r in jaccard_join.near_texts(df).collect()}
    con = duckdb.connect()
    con.execute("create table documents (doc_id bigint, text varchar)")
    con.executemany("insert into documents values (?, ?)", list(enumerate(texts)))
    cur = con.execute(jaccard_join.ORACLE)
    names = [d[0] for d in cur.description]
    want = {r["doc_id"]: (r["class_id"], r["component_id"], r["n_links"]) for r in (dict(zip(names, x)) for x in cur.fetchall())}
    assert got == want
    assert jaccard_join.near_texts(df.limit(0)).count() == 0


def test_a_passage_in_common_makes_no_cluster(spark, monkeypatch):
    """Texts that share a passage and no more: in some coordinates most of them agree, but they must not all be compared."""
    rng = random.Random(11)
    passage = " ".join(f"p{i}" for i in range(44))
    texts = [passage + " " + " ".join(f"x{rng.randrange(10**9)}" for _ in range(100)) for _ in range(1500)]
    sizes, whole = [], jaccard_join._clusters

    def watched(*args):
        got = whole(*args)
        sizes.extend(r["count"] for r in got.groupBy("component").count().collect())
        return got

    monkeypatch.setattr(jaccard_join, "_clusters", watched)
    assert {r.n_links for r in jaccard_join.near_texts(frame(spark, texts)).collect()} == {0}
    assert max(sizes, default=0) <= jaccard_join.SMALL_NODE


@pytest.mark.parametrize("task_node", [None, 96])
def test_nodes_of_texts_with_a_common_passage_do_not_multiply(spark, monkeypatch, task_node):
    """Near copies among texts that share a passage: all links found, by tasks or by joins, and sets are not copied level by level."""
    rng = random.Random(13)
    passage, texts = " ".join(f"p{i}" for i in range(60)), []
    for _ in range(700):
        own = [f"x{rng.randrange(10**9)}" for _ in range(80)]
        texts += [f"{passage} {' '.join(own)}", f"{passage} {' '.join(own[:-2])}"]
    if task_node:
        monkeypatch.setattr(jaccard_join, "TASK_NODE", task_node)
    rows, save = [], jaccard_join.Scratch.saved

    def watched(self, df, name="step"):
        got = save(self, df, name)
        if name == "nodes":
            rows.append(got.count())
        return got

    monkeypatch.setattr(jaccard_join.Scratch, "saved", watched)
    assert {r.doc_id: (r.component_id, r.n_links) for r in jaccard_join.near_texts(frame(spark, texts)).collect()} == {i: (i // 2 * 2, 1) for i in range(len(texts))}
    assert task_node or sum(rows) == 2 * jaccard_join.RUNS * len(texts)


@pytest.mark.parametrize("limit", [{"CHUNK": 50}, {"CHUNK_BYTES": 20_000}])
def test_links_across_chunks(spark, monkeypatch, limit):
    """A large group of near copies in several chunks: each text's number of links as brute force counts it."""
    rng = random.Random(12)
    base, texts = [f"b{i}" for i in range(120)], []
    for _ in range(230):
        copy = list(base)
        for _ in range(rng.randint(0, 4)):
            copy[rng.randrange(120)] = f"y{rng.randrange(10**9)}"
        texts.append(" ".join(copy))
    sets = [{t[i : i + 5] for i in range(len(t) - 4)} for t in (tuple(x.split()) for x in texts)]
    links = [[k != j and 9 * len(a & b) >= 4 * (len(a) + len(b)) for k, b in enumerate(sets)] for j, a in enumerate(sets)]
    for name, value in limit.items():
        monkeypatch.setattr(jaccard_join, name, value)
    got = {r.doc_id: r.n_links for r in jaccard_join.near_texts(frame(spark, texts)).collect()}
    assert got == {j: sum(x) for j, x in enumerate(links)} and min(got.values()) < max(got.values())


@pytest.mark.parametrize("bucket", [2, 1000])
def test_repeats(spark, bucket, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "BUCKET", bucket)
    rng = random.Random(bucket)
    part = lambda n: "".join(rng.choice("abcdefgh ñ") for _ in range(n))
    passages = [part(60) for _ in range(8)]
    texts = ["".join(rng.choice(passages)[rng.randint(0, 20) : rng.randint(40, 60)] + part(rng.randint(0, 30)) for _ in range(rng.randint(0, 5))) for _ in range(60)]
    texts += ["a" * 150, "ab" * 70, None, "", texts[3], texts[3]]
    spans = suffix_dedup.repeated_spans(frame(spark, texts), 40, anchor=12).collect()
    found = {(r.did, r.tk): suffix_dedup._merged([s.asDict() for s in r.spans]) for r in spans}
    keys = [(r.did, r.tk) for r in suffix_dedup.keyed_texts(frame(spark, texts), "text", "doc_id").collect()]
    assert [found.get(k, []) for k in keys] == suffix_dedup.brute_force(texts, 40)


def test_collection_transform(tmp_path):
    """Symbols, common prefixes and places against sorted suffixes, and the repeats read off them against brute force."""
    rng = random.Random(3)
    for trial in range(15):
        texts = ["".join(rng.choice("abc") for _ in range(rng.randint(0, 30))) for _ in range(rng.randint(0, 9))]
        texts += texts[:1]
        raw = [t.encode() for t in texts]
        c = CollectionTransform(raw, str(tmp_path))
        rows = sorted(((tuple(b + 1 for b in t[o:]) + (0, i), i, o) for i, t in enumerate(raw) for o in range(len(t) + 1)))
        assert c.column("places").tolist() == [i << 32 | o for _, i, o in rows]
        assert c.column("symbols").tolist() == [raw[i][o - 1] if o else -1 for _, i, o in rows]
        ends = [raw[i][o:] for _, i, o in rows]
        assert c.column("common").tolist() == [len(os.path.commonprefix([a, b])) for a, b in zip([b"", *ends], ends)]
        assert c.repeats(5) == suffix_dedup.brute_force(texts, 5)


def test_repeats_of_two_lengths(spark):
    rng = random.Random(12)
    part = lambda n: "".join(rng.choice("abcdefgh ñ") for _ in range(n))
    long, short = part(150), part(70)
    texts = [part(40) + rng.choice([long, short, long[30:], short[5:] + long, ""]) + part(rng.randint(0, 60)) for _ in range(50)] + [None, "", "x" * 300]
    texts += [texts[0], long + short + long]
    rows = {r.doc_id: r for r in suffix_dedup.without_repeats(frame(spark, texts), length=120, passage=50).collect()}
    for i, (cut, all_) in enumerate(zip(suffix_dedup.brute_force(texts, 120), suffix_dedup.brute_force(texts, 50))):
        assert (rows[i].n_removed, rows[i].n_spans) == (sum(e - s for s, e in cut), len(cut))
        assert (rows[i].passage_bytes, rows[i].n_passages) == (sum(e - s for s, e in all_), len(all_))


def test_repeats_digest(spark):
    same = "".join(random.Random(1).choice("abcdef é") for _ in range(700))
    texts = ["start " + same + " end", "other " + same, "short", None, ""]
    rows = {r.doc_id: r for r in suffix_dedup.without_repeats(frame(spark, texts), with_text=True).collect()}
    for i, cut in enumerate(suffix_dedup.brute_force(texts, 400)):
        raw = (texts[i] or "").encode()
        kept = b"".join(raw[a:b] for a, b in zip([0, *(e for _, e in cut)], [*(s for s, _ in cut), len(raw)]))
        assert (rows[i].n_bytes, rows[i].n_removed, rows[i].n_spans, rows[i].kept_sha256) == (len(raw), len(raw) - len(kept), len(cut), hashlib.sha256(kept).hexdigest())
    assert suffix_dedup.without_repeats(frame(spark, texts).limit(0)).count() == 0


@pytest.mark.parametrize("block", [16 << 20, 60])
def test_decontamination(spark, block):
    rng = random.Random(6)
    vocabulary = [f"Word{i}" for i in range(30)]
    say = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    items = [(i, say(rng.choice([3, 9, 10, 14]))) for i in range(8)] + [(50, None), (51, ""), (52, "..."), (1, "again " + say(12))]
    texts = [say(20) + " " + rng.choice(items[:8])[1].lower() + "! " + say(5) for _ in range(30)] + [None, "", "word"]
    found = decontaminate.contamination(frame(spark, texts), spark.createDataFrame(items, "item_id bigint, text string"), block_bytes=block)
    got = {r.doc_id: (r.n_words, r.hit, r["items"]) for r in found.withColumn("hit", decontaminate.hit_words()).collect()}
    import re

    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").lower())
    windows = {(i, tuple(w[k : k + min(10, len(w))])) for i, t in items for w in [split(t)] for k in range(len(w) - min(10, len(w)) + 1) if w}
    for d, t in enumerate(texts):
        w, hit, names = split(t), set(), set()
        for i, x in windows:
            for k in range(len(w) - len(x) + 1):
                if tuple(w[k : k + len(x)]) == x:
                    hit |= set(range(k, k + len(x)))
                    names.add(str(i))
        assert got[d] == (len(w), len(hit), sorted(names))


def test_viterbi_and_marginals_by_enumeration():
    from itertools import product

    rng = np.random.default_rng(1)
    first = np.array([0, 3, 3, 9])
    scores = rng.standard_normal((9, 3)) * 3
    label = viterbi(scores, first, 1.5)
    for a, b in ((0, 3), (3, 9)):
        value = lambda p: sum(scores[a + i, x] for i, x in enumerate(p)) - 1.5 * sum(x != y for x, y in zip(p, p[1:]))  # noqa: B023, E731
        assert value(label[a:b].tolist()) == pytest.approx(max(value(p) for p in product(range(3), repeat=b - a)))
    potential, transition = np.exp(rng.standard_normal((9, 2))), np.array([[0.9, 0.1], [0.4, 0.6]])
    p = marginals(potential, transition, first)
    for a, b in ((0, 3), (3, 9)):
        total, one = 0.0, np.zeros(b - a)
        for path in product(range(2), repeat=b - a):
            w = np.prod([transition[u, v] * potential[a + i, v] for i, (u, v) in enumerate(zip((0, *path), path))])
            total += w
            one += w * np.array(path)
        assert np.allclose(p[a:b, 1], one / total)


@pytest.mark.parametrize("labels", [3, 300])
def test_viterbi_with_few_and_many_labels(labels, monkeypatch):
    import graphprox.llm._chains as chains

    rng = np.random.default_rng(5)
    first, scores = np.array([0, 0, 40, 41, 90]), rng.standard_normal((90, labels)) * 2
    both = []
    for bound in (0, 1000):
        monkeypatch.setattr(chains, "MANY_LABELS", bound)
        both.append(viterbi(scores, first, 2.5) if labels <= 255 or not bound else both[0])
    assert (both[0] == both[1]).all()
    for a, b in zip(first, first[1:]):
        if b > a:
            value = scores[a].copy()
            for k in range(a + 1, b):
                value = np.maximum(value, value.max() - 2.5) + scores[k]
            path = both[0][a:b]
            assert np.isclose(scores[np.arange(a, b), path].sum() - 2.5 * (path[1:] != path[:-1]).sum(), value.max())


def test_segments_do_not_matter(monkeypatch):
    import graphprox.llm._chains as chains

    rng = np.random.default_rng(3)
    first, scores = np.array([0, 50, 51, 400]), rng.standard_normal((400, 4)) * 2
    potential = np.exp(rng.standard_normal((400, 2)))
    whole = viterbi(scores, first, 2.0), marginals(potential, np.array([[0.9, 0.1], [0.4, 0.6]]), first)
    layout = chains.Layout
    monkeypatch.setattr(chains, "Layout", lambda f: layout(f, 7))
    small = viterbi(scores, first, 2.0), marginals(potential, np.array([[0.9, 0.1], [0.4, 0.6]]), first)
    assert (whole[0] == small[0]).all() and np.allclose(whole[1], small[1])


def test_language(spark):
    rng = random.Random(8)
    parts = {"xx": ["lor", "mip", "sum"], "yy": ["gru", "zek", "bno"]}
    word = lambda k: "".join(rng.choice(parts[k]) for _ in range(3))
    rows = [(i, " ".join(word(k) for _ in range(30)), k) for i, k in enumerate(["xx", "yy"] * 40)]
    model = language_id.train(spark.createDataFrame(rows, "doc_id bigint, text string, lang string"))
    mixed = " ".join(word("xx") for _ in range(20)) + " " + " ".join(word("yy") for _ in range(30))
    asked = [(0, word("xx") + " " + word("xx")), (1, mixed), (2, None), (3, ""), (4, "12 — !!"), (5, "语言")]
    got = {r.doc_id: r for r in language_id.predict(spark.createDataFrame(asked, "doc_id bigint, text string"), model, spans=True).collect()}
    assert got[0].lang_pred == "xx" and got[1].lang_pred == "yy" and [s.lang for s in got[1].spans] == ["xx", "yy"]
    assert all((got[i].lang_pred, got[i].score) == ("und", 0.0) for i in (2, 3, 4))
    assert got[5].lang_pred in ("xx", "yy")
    assert mixed.encode()[got[1].spans[1].start : got[1].spans[1].end].decode().split()[0][:3] in parts["yy"]
    none = language_id.train(spark.createDataFrame([], "doc_id bigint, text string, lang string"))
    assert language_id.predict(spark.createDataFrame(asked, "doc_id bigint, text string"), none).count() == 6


def test_toxicity(spark):
    rng = random.Random(9)
    clean = lambda n: " ".join("".join(rng.choice("aeiourtn") for _ in range(5)) for _ in range(n))
    rows, labels = [], []
    for i in range(400):
        bad = i % 4 == 0
        t = clean(15) + (" " + "grumpf" + rng.choice(["el", "on", "ix"]) + " " if bad else " ") + clean(15)
        rows.append((i, t))
        labels.append((i, int(bad)))
    docs = spark.createDataFrame(rows + [(900, None), (901, "")], "doc_id bigint, text string")
    model = toxicity.train(docs, spark.createDataFrame(labels[:300], "doc_id bigint, toxic int"))
    got = {r.doc_id: r for r in toxicity.score(docs, model, spans=True).collect()}
    assert np.mean([got[i].predicted == y for i, y in labels[300:]]) > 0.97
    one = got[396]
    assert rows[396][1].encode()[one.spans[0].start : one.spans[0].end].decode().startswith("grumpf")
    assert got[900].predicted == got[901].predicted == 0 and 0 <= got[900].score <= 1
    empty = toxicity.train(docs, spark.createDataFrame([], "doc_id bigint, toxic int"))
    assert {r.score for r in toxicity.score(docs, empty).collect()} == {0.0}


def test_awkward_tables(spark):
    """Null and repeated ids, null, empty and long texts, other columns with the operators' names, and tables without rows."""
    long = " ".join(f"word{i}" for i in range(5000))
    rows = [(None, "some text here"), (None, None), (7, "one two"), (7, "one two"), (7, "three"), (8, ""), (9, long)]
    df = spark.createDataFrame([(i, t, "en", "x", 1, "y", "z") for i, t in rows], DOCS)
    labels = spark.createDataFrame([(7, 1), (9, 0), (None, 1), (8, None)], "doc_id bigint, toxic int")
    items = spark.createDataFrame([(1, "one two"), (None, "three"), (2, None)], "item_id bigint, text string")
    empty, no_labels = df.limit(0), labels.limit(0)
    field, model = toxicity.train(df, labels), language_id.train(df)
    runs = {
        "toxicity": lambda d: toxicity.score(d, field),
        "counts": lambda d: token_counts.token_counts(d, TOKENIZER),
        "repeats": lambda d: suffix_dedup.without_repeats(d, passage=250),
        "near": lambda d: jaccard_join.near_texts(d),
        "shards": lambda d: sharding.shard(d, 3),
        "trip": lambda d: bpe.round_trip(d, TOKENIZER),
        "language": lambda d: language_id.predict(d, model),
        "leaks": lambda d: decontaminate.contamination(d, items),
    }
    got = {name: run(df).collect() for name, run in runs.items()}
    for name, out in got.items():
        assert sorted((r.doc_id for r in out), key=str) == sorted((i for i, _ in rows), key=str), name
        assert runs[name](empty).count() == 0, name
    assert {r.score for r in toxicity.score(df, toxicity.train(empty, no_labels)).collect()} == {0.0}
    assert sorted(len(r["items"]) for r in got["leaks"] if r.doc_id == 7) == [0, 1, 1]
    links = {r.doc_id: [] for r in got["near"]}
    for r in got["near"]:
        links[r.doc_id].append((r.class_id, r.component_id, r.n_links))
    assert sorted(links[7]) == [(7, 7, 0), (7, 7, 1), (7, 7, 1)]


@pytest.mark.parametrize("name,least", [("op1_toxicity", 0.85), ("op9_language_id", 0.95)])
def test_held_out_accuracy(spark, name, least):
    from graphprox.llm import queries

    folder = "/root/testdata/sf0.001"
    rows = {r.doc_id: r for r in queries.QUERIES[name](spark, folder).collect()}
    docs = spark.read.parquet(folder + "/documents.parquet")
    assert len(rows) == docs.count()
    if name == "op1_toxicity":
        pairs = [(rows[r.doc_id].predicted, r.toxic) for r in spark.read.parquet(folder + "/labels.parquet").collect() if r.toxic is not None and rows[r.doc_id].held_out]
    else:
        pairs = [(rows[r.doc_id].lang_pred, r.lang) for r in docs.select("doc_id", "lang").collect() if r.lang and rows[r.doc_id].held_out and rows[r.doc_id].lang_pred != "und"]
    assert np.mean([a == b for a, b in pairs]) >= least


def test_blocks():
    b = pa.record_batch({"text": ["é", None, "", "abc", "x" * 50]})
    parts = [(p.num_rows, bytes(d), o.tolist()) for p, d, o in blocks([b], limit=6)]
    assert sum(n for n, _, _ in parts) == 5 and b"".join(d for _, d, _ in parts) == ("éabc" + "x" * 50).encode()
