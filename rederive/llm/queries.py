"""The queries of the training-data operators, on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rederive.llm.common import shared_path, staged, table


def tokenizer_path() -> str:
    from rederive import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op3_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rederive.llm.ngram_join import similar_documents

    return similar_documents(table(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id")


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rederive.llm.line_dedup import line_dedup

    out = line_dedup(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rederive.llm.decontaminate import leaks

    return leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op6_vector_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rederive.llm.vector_join import cosine_links

    return cosine_links(table(spark, sf_dir, "embeddings"))


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rederive.llm.substring_dedup import substring_dedup

    out = substring_dedup(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2("text", 256).alias("kept_sha256"))


def held_out(doc_id: str = "doc_id"):
    """Rows kept from training: crc32 of the id as text, modulo 5, is 0."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5 == 0, F.lit(True))


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rederive.llm.language_id import fit_calibrated, predict

    docs = table(spark, sf_dir, "documents")
    model = fit_calibrated(docs.where(~held_out()).select("text", "lang"))
    return predict(docs.select("doc_id", "text"), model).select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "cross_entropy", "rejected")


def op2_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rederive.llm.token_store import TokenStore

    path = shared_path(spark, "tokens")
    return TokenStore.write(table(spark, sf_dir, "documents"), path, tokenizer_path()).checksums()


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rederive.llm import quality

    stats = staged(quality.with_statistics(table(spark, sf_dir, "documents")), "statistics")
    model = quality.fit(stats, table(spark, sf_dir, "labels").where(~held_out()))
    return quality.score(stats, model).select("doc_id", held_out().alias("held_out"), "score", "predicted")


def op9_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rederive.llm.html_extract import extract_main_text

    return extract_main_text(table(spark, sf_dir, "pages").select("page_id", "url", "html"))


def op10_vector_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rederive.llm.packing import pack_documents

    return pack_documents(table(spark, sf_dir, "documents"), tokenizer_path())


def queries() -> dict:
    return {k: f for k, f in globals().items() if k.startswith("op") and k[2].isdigit()}


def oracle_sql() -> dict[str, str]:
    from rederive.llm.line_dedup import ORACLE

    return {"op4_line_dedup": ORACLE}
