"""The pipeline's stages on a small corpus with planted cases, and on awkward tables."""

import random

import pytest

import corpus_pipeline as pipeline


@pytest.fixture(scope="module")
def corpus(spark, tmp_path_factory):
    rng = random.Random(3)
    word = lambda: "".join(rng.choice(["ka", "lo", "mi", "tu", "re", "so"]) for _ in range(3))
    say = lambda n: " ".join(word() for _ in range(n))
    item, passage, near = say(14), say(80), say(120)
    texts = [say(60) for _ in range(20)]
    texts += [near, near + " extra", near.replace(" ", "  "), "12345 -- 67", None, "", say(30) + " " + item + " " + say(30), say(40) + " " + passage, passage + " " + say(40)]
    rows = [(i, t, "en" if i % 5 else None, "src", len(t or ""), "clash", 7) for i, t in enumerate(texts)]
    folder = str(tmp_path_factory.mktemp("corpus"))
    spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint, score string, n_tokens bigint").write.parquet(folder + "/documents.parquet")
    spark.createDataFrame([(1, item)], "item_id bigint, text string").write.parquet(folder + "/benchmark.parquet")
    return folder, texts


def test_stages(spark, corpus):
    folder, texts = corpus
    docs = spark.read.parquet(folder + "/documents.parquet")
    columns = docs.columns
    kept = {}
    for name, stage in pipeline.STAGES:
        docs = stage(spark, docs, folder)
        if name != "token_ids":
            assert docs.columns == columns
        kept[name] = {r.doc_id: r for r in docs.collect()}
        docs = spark.createDataFrame(list(kept[name].values()), docs.schema)
    every = set(range(len(texts)))
    assert set(kept["language"]) == every - {23, 24, 25}
    assert set(kept["near_duplicates"]) == every - {21, 22, 23, 24, 25}
    a, b = kept["repeated_passages"][27].text, kept["repeated_passages"][28].text
    assert len(a) < len(texts[27]) - 400 and len(b) < len(texts[28]) - 400
    assert all(kept["repeated_passages"][i].text == texts[i] for i in range(21))
    assert set(kept["benchmark_passages"]) == set(kept["near_duplicates"]) - {26}
    assert set(kept["token_ids"]) == set(kept["benchmark_passages"])


def test_passages_of_fifty_words(spark, corpus):
    """A passage of 51 short words in two documents goes from both; one of 30 words stays."""
    rng = random.Random(4)
    say = lambda n: " ".join("".join(rng.choice("aeioutnsr") for _ in range(rng.randint(3, 6))) for _ in range(n))
    long, short = say(51), say(30)
    texts = [say(40) + " " + long + " " + say(50), long + " " + say(60), say(30) + " " + short + " " + say(30), say(30) + " " + short]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = {r.doc_id: r.text for r in dict(pipeline.STAGES)["repeated_passages"](spark, docs, corpus[0]).collect()}
    assert (got[2], got[3]) == (texts[2], texts[3])
    assert all(long not in got[i] for i in (0, 1)) and len(got[0]) > 300


def test_repeated_ids_and_rows(spark, corpus):
    """Documents that share an id are judged by their own texts; rows alike in all are one document."""
    rng = random.Random(5)
    say = lambda n: " ".join("".join(rng.choice("aeioutnsr") for _ in range(5)) for _ in range(n))
    a, b, c = say(40), say(40), say(40)
    rows = [(1, a), (1, b), (2, b), (3, c), (3, c), (None, a), (None, None), (4, ""), (5, "")]
    stage = dict(pipeline.STAGES)["near_duplicates"]
    got = sorted(map(tuple, stage(spark, spark.createDataFrame(rows, "doc_id bigint, text string"), corpus[0]).collect()), key=str)
    assert got == sorted([(None, a), (1, b), (3, c), (None, None), (4, ""), (5, "")], key=str)


def test_empty_table(spark, corpus):
    folder, _ = corpus
    docs = spark.read.parquet(folder + "/documents.parquet").limit(0)
    for _, stage in pipeline.STAGES:
        docs = stage(spark, docs, folder)
        assert docs.count() == 0
        docs = spark.createDataFrame([], docs.schema)
