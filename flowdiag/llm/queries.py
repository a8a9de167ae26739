"""Queries over the corpus tables, one for each operator of this folder, and their SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import ann, common, language, linededup, mixing, packing, quality, rules, secrets, simhash, toxicity


def op1_secret_grammar(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.digest(secrets.scan(common.table(spark, sf_dir, "documents")))


def op2_toxicity_cnn(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.digest(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels"))


def op3_difference_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from flowdiag import _tokenizer_assets

    return packing.pack(common.table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op4_learned_partitions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.digest(common.table(spark, sf_dir, "embeddings"))


def op5_pareto_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.digest(mixing.mix(common.table(spark, sf_dir, "documents")))


def op6_cuckoo_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linededup.digest(common.table(spark, sf_dir, "documents"))


def op7_rule_cascade(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rules.verdicts(common.table(spark, sf_dir, "documents"))


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.digest(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels"))


def op9_language_bigru(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.digest(common.table(spark, sf_dir, "documents"))


def op10_pivot_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.digest(common.table(spark, sf_dir, "documents"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_secret_grammar": op1_secret_grammar,
        "op2_toxicity_cnn": op2_toxicity_cnn,
        "op3_difference_packing": op3_difference_packing,
        "op4_learned_partitions": op4_learned_partitions,
        "op5_pareto_mix": op5_pareto_mix,
        "op6_cuckoo_lines": op6_cuckoo_lines,
        "op7_rule_cascade": op7_rule_cascade,
        "op8_quality_rules": op8_quality_rules,
        "op9_language_bigru": op9_language_bigru,
        "op10_pivot_simhash": op10_pivot_simhash,
        "pipeline": pipeline,
    }


def oracle_sql() -> dict[str, str]:
    return {"op6_cuckoo_lines": linededup.ORACLE, "op7_rule_cascade": rules.ORACLE}
