"""The registered queries of this subpackage: each applies one operator to its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import blocks, boilerplate, language, licenses, mixing, near_dup, packing, secrets, toxicity, voronoi
from .common import held_out, table

TOKENIZER_FILE = "word_bpe_49k.json"


def tokenizer_path() -> str:
    from joinsize import _tokenizer_assets

    return _tokenizer_assets.path(TOKENIZER_FILE)


def op1_noisy_or_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = toxicity.train(docs, table(spark, sf_dir, "labels"))
    scored = toxicity.score(docs, model)
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "n_sentences", F.size("offending").cast("long").alias("n_offending"), toxicity.spans_text(F.col("offending")).alias("spans"))


def op2_secret_ownership(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.report(*secrets.scan(table(spark, sf_dir, "documents")))


def op3_binary_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    packed = packing.pack(table(spark, sf_dir, "documents"), tokenizer_path(), with_ids=False)
    return packed.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "bucket")


def op4_block_matrix_knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    data = table(spark, sf_dir, "embeddings")
    return blocks.nearest(data.where("vec_id % 50 = 0"), data)


def op5_site_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = boilerplate.drop_lines(table(spark, sf_dir, "documents"))
    return kept.select("doc_id", F.col("__lines").alias("n_lines"), F.col("__dropped").alias("n_dropped"), F.length("text").cast("long").alias("n_chars"), F.md5("text").alias("kept_md5"))


def op6_voronoi_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    data = table(spark, sf_dir, "embeddings")
    return voronoi.top(data.where("vec_id % 50 = 0"), data)


def op7_license_digests(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = licenses.scan(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "canonical_sha256", "license", F.array_join("notices", ",").alias("notices"), F.col("n_license_lines").cast("long").alias("n_license_lines"))


def op8_cross_parsing_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = language.identify(docs, language.train(docs))
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def op9_hamming_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.clustered(table(spark, sf_dir, "documents"))


def op10_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken", "n_shards")


QUERIES = {
    f.__name__: f
    for f in (
        op1_noisy_or_toxicity,
        op2_secret_ownership,
        op3_binary_packing,
        op4_block_matrix_knn,
        op5_site_line_dedup,
        op6_voronoi_topk,
        op7_license_digests,
        op8_cross_parsing_language,
        op9_hamming_near_dup,
        op10_source_mixing,
    )
}
#: Models have no SQL (1, 8), nor has a tokenizer (3): tests hold them against brute force and held-out labels.
ORACLES: dict[str, str] = {
    "op2_secret_ownership": secrets.sql(),
    "op4_block_matrix_knn": blocks.sql(),
    "op5_site_line_dedup": boilerplate.sql(),
    "op6_voronoi_topk": voronoi.sql(),
    "op7_license_digests": licenses.sql(),
    "op9_hamming_near_dup": near_dup.sql(),
    "op10_source_mixing": mixing.sql(),
}
