"""A training-corpus pipeline: language ID, line dedup, near-duplicate removal, decontamination, tokenisation.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; all but the last return the columns of docs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from rangefold.llm import bpe, decontaminate, langid, linededup, neardup
from rangefold.llm.common import crc_mod, table, written
from rangefold.llm.queries import vocab_json


def _packed(docs: DataFrame) -> DataFrame:
    """The id, the text and the whole row, so that no column can clash with an operator's."""
    return docs.select("doc_id", "text", F.struct(*docs.columns).alias("__row"))


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which a language was found; those without a letter go."""
    samples = langid.training_text(docs, "doc_id", "text", "lang", crc_mod("doc_id", 5) != 0)
    found = langid.identify(_packed(docs), samples, keep=("__row",))
    return found.where(F.col("lang_pred") != langid.UNKNOWN).select("__row.*")


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the lines that match an earlier line; n_chars follows the text."""
    out = linededup.without_lines(docs)
    return out.withColumn("n_chars", F.length("text").cast(dict(docs.dtypes)["n_chars"])) if "n_chars" in docs.columns else out


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near-duplicates, the one with the smallest id; repeated rows are one."""
    gone = neardup.classes(docs).where("class_id <> doc_id").select("doc_id")
    return docs.join(gone, "doc_id", "left_anti").dropDuplicates(["doc_id", "text"]).select(docs.columns)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that are not contaminated by the benchmark."""
    found = decontaminate.decontaminate(_packed(docs), table(spark, sf_dir, "benchmark"), keep=("__row",))
    return found.where("not contaminated").select("__row.*")


def tokenise(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of ids and of the decoded text."""
    return bpe.encode(docs, vocab_json())


STAGES = [("language_id", language_id), ("line_dedup", line_dedup), ("near_duplicates", near_duplicates), ("benchmark_decontamination", benchmark_decontamination), ("bpe", tokenise)]

#: SQL can't express these stages; tests hold them against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = written(docs)
    return docs
