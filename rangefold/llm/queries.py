"""The registered queries of these operators: name -> (spark, sf_dir) -> DataFrame, and DuckDB SQL where it can say the same."""

from __future__ import annotations

from collections.abc import Callable
from functools import cache

from pyspark.sql import DataFrame, SparkSession, functions as F

from rangefold.llm import bpe, chat, decontaminate, langid, linededup, neardup, quality, repeats, rules, secrets
from rangefold.llm.common import crc_mod, table


@cache
def vocab_json(name: str = "byte_bpe_50k.json") -> str:
    from rangefold import _tokenizer_assets

    with open(_tokenizer_assets.path(name), encoding="utf-8") as f:
        return f.read()


def op7_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.classes(table(spark, sf_dir, "documents"))


def op8_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode(table(spark, sf_dir, "documents"), vocab_json())


def op1_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.remove_repeats(table(spark, sf_dir, "documents"))


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    model = quality.train(docs, labels, crc_mod("doc_id", 4) != 2)
    return quality.classify(docs, model).select("doc_id", (crc_mod("doc_id", 4) == 2).alias("held_out"), "score", "predicted")


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    found = rules.apply(docs, rules.train(docs, labels, crc_mod("doc_id", 4) != 2))
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "rule")


def op3_preferences(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = chat.format_pairs(chat.paired_replies(table(spark, sf_dir, "conversations")))
    size = lambda c: F.expr(f"aggregate({c}, 0L, (a, x) -> a + x.end - x.start)")
    listed = lambda c: F.expr(f"array_join(transform({c}, x -> concat(x.start, ':', x.end)), ',')").alias(c)
    return found.select("pair_id", "n_prefix", "prompt", "chosen", "rejected", listed("chosen_spans"), listed("rejected_spans"), size("chosen_spans").alias("chosen_trained"), size("rejected_spans").alias("rejected_trained"))


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate.decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated")


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    samples = langid.training_text(docs, "doc_id", "text", "lang", crc_mod("doc_id", 5) != 0)
    found = langid.identify(docs, samples)
    return found.select("doc_id", (crc_mod("doc_id", 5) == 0).alias("held_out"), "lang_pred", "score")


def op9_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = secrets.scan(docs, secrets.transition_scores(docs))
    counts = [F.expr(f"cast(size(filter(base, x -> x.kind = '{k}')) as bigint)").alias(f"n_{k}") for k in secrets.BASE]
    return found.select("doc_id", *counts, F.sha2(F.expr(secrets.joined("base")), 256).alias("base_sha256"), F.expr(secrets.joined("found")).alias("spans"))


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linededup.report(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_repeats": op1_repeats,
    "op2_quality": op2_quality,
    "op3_preferences": op3_preferences,
    "op4_decontamination": op4_decontamination,
    "op5_language_id": op5_language_id,
    "op6_quality_rules": op6_quality_rules,
    "op7_near_duplicates": op7_near_duplicates,
    "op8_bpe": op8_bpe,
    "op9_secrets": op9_secrets,
    "op10_line_dedup": op10_line_dedup,
}
ORACLES: dict[str, str] = {"op3_preferences": chat.SQL}
