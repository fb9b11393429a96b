"""A corpus in five stages: language, near duplicates, repeated passages, benchmark passages, token ids.

Each stage takes the documents that its predecessor kept and returns a data frame; all but the last return the
columns of ``documents``. Every stage is written as Parquet before the next one reads it.
"""

from __future__ import annotations

from graphprox import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphprox.llm import bpe, decontaminate, jaccard_join, language_id, suffix_dedup
from graphprox.llm._text import saved, ship

TOKENIZER = "byte_bpe_50k.json"


def _carried(docs: DataFrame) -> tuple[DataFrame, list[str], str, str]:
    """(documents with columns named by place, those names, that of the text, that of the id): no operator's names can clash with them."""
    names = [f"c{i}" for i in range(len(docs.columns))]
    return docs.toDF(*names), names, names[docs.columns.index("text")], names[docs.columns.index("doc_id")]


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a letter in them go; the others stay as they are, in whatever language.

    The model learns from the labelled documents at hand.
    """
    ship(spark)
    model = language_id.train(docs)
    rows, names, text, _ = _carried(docs)
    # without any labelled document the model knows no language but still tells letters: their score is over 0
    kept = language_id.predict(rows, model, text=text, keep=tuple(names)).where((F.col("lang_pred") != "und") | (F.col("score") > 0))
    return kept.select(*names).toDF(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of documents linked by similarity 0.8 and more, that with the smallest id stays.

    Documents go by a hash of id and text, so those that share an id are judged apart; rows alike in both are one document.
    """
    ship(spark)
    rows, names, text, doc_id = _carried(docs)
    rows = rows.withColumn("key", F.xxhash64(doc_id, text))
    found = jaccard_join.near_texts(rows, text=text, doc_id="key").select(F.col("doc_id").alias("key"), "component_id").distinct()
    first = found.join(rows.select("key", F.col(doc_id).alias("id")).distinct().hint("merge"), "key").groupBy("component_id").agg(F.min(F.struct("id", "key")).alias("one"))
    kept = rows.join(first.select("one.key").hint("merge"), "key", "left_semi").dropDuplicates(["key"])
    return kept.select(*names).toDF(*docs.columns)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of 250 bytes and more, some fifty words, that stand in several places are cut out of all of them; every document stays, with the rest."""
    ship(spark)
    rows, names, text, doc_id = _carried(docs)
    cut = suffix_dedup.without_repeats(rows, suffix_dedup.PASSAGE, text=text, doc_id=doc_id, keep=tuple(names), with_text=True)
    changed = {text: F.when(F.col("n_removed") > 0, F.col("kept_text")).otherwise(F.col(text))}
    if "n_chars" in docs.columns:
        chars = names[docs.columns.index("n_chars")]
        changed[chars] = F.when(F.col("n_removed") > 0, F.length("kept_text")).otherwise(F.col(chars)).cast(docs.schema["n_chars"].dataType)
    return cut.select(*[changed.get(c, F.col(c)).alias(c) for c in names]).toDF(*docs.columns)


def benchmark_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold ten consecutive words of a benchmark item, or all of a shorter one, go."""
    ship(spark)
    rows, names, text, _ = _carried(docs)
    return decontaminate.decontaminated(rows, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), text=text).toDF(*docs.columns)


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Tokens of each document, and hashes of its ids and of the text that they decode to."""
    ship(spark)
    return bpe.round_trip(docs, _tokenizer_assets.path(TOKENIZER))


STAGES = [("language", language), ("near_duplicates", near_duplicates), ("repeated_passages", repeated_passages), ("benchmark_passages", benchmark_passages), ("token_ids", token_ids)]

#: Language scores and token ids are not for SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs, _ = saved(spark, stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
