"""One query for each training-data operator, on its whole table with production parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ranked_align.llm import decontaminate, fingerprint, language, mixing, nearsketch, pages, pii, plans, sharding, substring, templates


def op1_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contaminated(plans.documents(spark, sf_dir), plans.documents(spark, sf_dir, "benchmark"))


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.remove_repeats(plans.documents(spark, sf_dir), width=20, with_text=False)


def op3_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint.edits(plans.documents(spark, sf_dir))


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.digest(plans.documents(spark, sf_dir))


def op5_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find(plans.documents(spark, sf_dir))


def op6_line_templates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return templates.digest(plans.documents(spark, sf_dir))


def op7_page_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pages.main_text(plans.documents(spark, sf_dir, "pages"))


def op8_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearsketch.near_duplicates(plans.documents(spark, sf_dir), width=4, percent=80)


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.plan(plans.documents(spark, sf_dir))


def op10_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.identify(plans.documents(spark, sf_dir)).drop("clear")


QUERIES = {
    "op1_decontaminate": op1_decontaminate,
    "op2_substring_dedup": op2_substring_dedup,
    "op3_fingerprints": op3_fingerprints,
    "op4_sharding": op4_sharding,
    "op5_pii": op5_pii,
    "op6_line_templates": op6_line_templates,
    "op7_page_text": op7_page_text,
    "op8_near_dedup": op8_near_dedup,
    "op9_mixing": op9_mixing,
    "op10_language": op10_language,
}
ORACLE_SQL: dict[str, str] = {"op2_substring_dedup": substring.ORACLE, "op4_sharding": sharding.ORACLE, "op6_line_templates": templates.ORACLE, "op8_near_dedup": nearsketch.ORACLE, "op9_mixing": mixing.ORACLE}
