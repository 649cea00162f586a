"""A corpus pipeline of five stages; each reads what the one before it wrote.

All stages but the last return the columns of documents (doc_id, text, lang, source,
n_chars), in that order.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tailsieve.llm import byte_bpe, fingerprint_index, jaccard_join, language_id, mixing
from tailsieve.llm.common import scratch

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def _documents(df: DataFrame) -> DataFrame:
    return df.select(*COLUMNS)


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language the models accept; lang keeps its value, a null becomes the prediction."""
    out = language_id.identify(_documents(docs), language_id.fit(docs.select("doc_id", "text", "lang")))
    return _documents(out.where("not rejected").withColumn("lang", F.coalesce("lang", "lang_pred")))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, the one of smallest id, of each group linked by five-word shingles at similarity 0.8 or more.

    Documents without id or words are in no group and stay; rows that repeat an id stay one row.
    """
    groups = jaccard_join.jaccard_components(docs.select("doc_id", "text"), k=5, num=80, den=100)
    gone = groups.where("component_id is not null and doc_id <> component_id").select("doc_id").distinct()
    return _documents(docs.join(gone, "doc_id", "left_anti"))


def drop_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without passages of 20 words and more that occur earlier; untouched texts keep their white space."""
    docs = _documents(docs)
    size = docs.agg(F.sum(F.length("text"))).first()[0] or 0
    out = fingerprint_index.substring_dedup(docs, size)
    return _documents(out.withColumn("n_chars", F.length("text").cast("long")))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix copies it."""
    out = mixing.mix(_documents(docs))
    return _documents(out.withColumn("copy", F.explode(F.array_repeat(F.lit(1), F.col("copies").cast("int")))))


def encode_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every row: doc_id, ids."""
    return byte_bpe.encode(docs)


STAGES = [
    ("language_id", identify_language),
    ("near_copies", drop_near_copies),
    ("repeated_passages", drop_repeated_passages),
    ("mix_sources", mix_sources),
    ("byte_bpe", encode_tokens),
]

#: Language models and byte pairs are beyond SQL; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        path = scratch(spark, f"pipeline-{name}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
