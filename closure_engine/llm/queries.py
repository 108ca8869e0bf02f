"""Registered queries of this subpackage, and the SQL of those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from . import decontamination, fm_dedup, lm_scoring, ngram_join, oracles, packing, pii, quality_rules, suffix_dedup, token_files, toxicity


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_pii(spark, sf_dir):
    return pii.find(_table(spark, sf_dir, "documents"))


def op2_ngram_join(spark, sf_dir):
    return ngram_join.link(_table(spark, sf_dir, "documents"))


def op3_decontamination(spark, sf_dir):
    return decontamination.contaminated(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op4_lm_scoring(spark, sf_dir):
    scored = lm_scoring.score_corpus(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))
    return scored.select("doc_id", "n_words", *[F.round(c, 6).alias(c) for c in ("target_loss", "background_loss", "difference")])


def op5_packing(spark, sf_dir):
    pieces = packing.pack(_table(spark, sf_dir, "documents"), with_ids=False)
    return pieces.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "bucket")


def op6_suffix_dedup(spark, sf_dir):
    return suffix_dedup.remove_repeats(_table(spark, sf_dir, "documents"), with_text=False)


def op7_toxicity(spark, sf_dir):
    docs = _table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.fit_chain(docs, toxicity.labelled(_table(spark, sf_dir, "labels"))))


def op8_token_files(spark, sf_dir):
    return token_files.round_trip(_table(spark, sf_dir, "documents"))


def op9_fm_dedup(spark, sf_dir):
    return fm_dedup.remove_earlier(_table(spark, sf_dir, "documents"), with_text=False)


def op10_quality_rules(spark, sf_dir):
    return quality_rules.quality_verdicts(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def queries():
    own = (op1_pii, op2_ngram_join, op3_decontamination, op4_lm_scoring, op5_packing, op6_suffix_dedup, op7_toxicity, op8_token_files, op9_fm_dedup, op10_quality_rules)
    return {f.__name__: f for f in own}


def oracle_sql():
    return {"op1_pii": oracles.OP1, "op2_ngram_join": oracles.OP2, "op4_lm_scoring": oracles.OP4, "op6_suffix_dedup": oracles.OP6, "op9_fm_dedup": oracles.OP9}
