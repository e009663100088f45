"""From raw documents to packed sequences: five stages, each over all that the one before it kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joinsize.llm import boilerplate, mixing, near_dup, packing, toxicity
from joinsize.llm.common import forget, settle, settled, table
from joinsize.llm.queries import tokenizer_path

#: Near duplicates here share 80 of 100 shingles of five words; twelve chunks keep a missed pair below one in a million.
NEAR = near_dup.NearDup(words=5, percent=80, chunks=12)


def measured(docs: DataFrame, columns: list[str]) -> DataFrame:
    """The columns of documents, n_chars as the text is now."""
    return docs.withColumn("n_chars", F.length("text").cast("long")).select(*columns)


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.keep_clean(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def drop_boilerplate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return measured(boilerplate.drop_lines(docs), docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_dup.keep_one(docs, NEAR)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return measured(mixing.mixture(docs), docs.columns)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, tokenizer_path())


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_boilerplate),
    ("near_dedup", drop_near_duplicates),
    ("mixing", mix_sources),
    ("packing", pack_sequences),
]
#: A trained model and a tokenizer have no SQL; the tests hold each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, made = table(spark, sf_dir, "documents"), []
    for _, stage in STAGES[:-1]:
        before = settled()
        docs = settle(stage(spark, docs, sf_dir))
        # The next stage reads this one's documents; what they were made from can go.
        forget(spark, *[x for x in settled() if x not in before and x != docs.settled_at], *made)
        made = [docs.settled_at]
    return STAGES[-1][1](spark, docs, sf_dir)
