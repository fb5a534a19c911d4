"""A training corpus from documents, in stages; each is written as Parquet and read again as the next one's documents.

1. language_id: learns on the documents it gets; those without a letter or far from every learned language go.
2. line_dedup: runs of three lines or more, or of 50 words or more, that stand earlier go; documents that lose all their words by it go.
3. ngram_join: of each group of near duplicates (five-word shingles, Jaccard 0.8) the one with the least doc_id stays.
4. decontamination: documents that hold half of a benchmark item or more, in any order, go.
5. packing: what is left is cut and packed into sequences of 1024 tokens; a row for each piece.

Every stage takes a DataFrame with the columns of `documents`, in any order and with any others besides; an empty table
gives an empty result.  n_chars follows the text where lines were deleted.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rederive.llm import common
from rederive.llm.decontaminate import without_leaks
from rederive.llm.language_id import fit_calibrated, predict
from rederive.llm.line_dedup import T_WORDS, line_dedup
from rederive.llm.ngram_join import similar_documents
from rederive.llm.packing import pack_documents
from rederive.llm.queries import tokenizer_path


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return predict(docs, fit_calibrated(docs.select("text", "lang")), reject=True)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    # each row is generated first: a filter would be pushed below the texts' projection and split them once for each line
    out = line_dedup(docs, words=T_WORDS).select(F.explode(F.array(F.struct("*"))).alias("row")).select("row.*")
    out = out.where("n_removed = 0 or trim(both ' \t\n\r' from text) <> ''")
    changed = F.col("n_removed") > 0
    columns = {"n_chars": F.when(changed, F.length("text").cast("long")).otherwise(F.col("n_chars"))} if "n_chars" in docs.columns else {}
    return out.withColumns(columns).select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    gone = similar_documents(docs).where("doc_id <> component_id").select("doc_id")
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return without_leaks(docs, common.table(spark, sf_dir, "benchmark"))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    # the executors' heaps have grown over the stages before: little is left for the workers
    return pack_documents(docs, tokenizer_path(), thrifty=True)


STAGES = [("language_id", language_id), ("line_dedup", lines), ("ngram_join", near_duplicates), ("decontamination", decontamination), ("packing", packing)]
#: Language models and token ids are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    mark = len(common._written)
    for name, stage in STAGES:
        docs = common.staged(stage(spark, docs, sf_dir), name)
        common.drop_since(spark, mark, keep=docs)  # the stage's own tables and its predecessor's rows
    return docs
