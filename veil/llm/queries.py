"""The queries of this subpackage, by name, with DuckDB SQL where SQL can express them."""

from __future__ import annotations

from veil.llm import decontaminate, language_id, licences, mixing, quality, simhash, substring, suffix, tokencount, urls
from veil.llm.common import Scratch, read


def op1_language_id(spark, sf_dir):
    return language_id.language_query(read(spark, sf_dir, "documents"))


def op2_target_mixing(spark, sf_dir):
    return mixing.mixing_query(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"), Scratch(spark, "mixing"))


def op3_simhash(spark, sf_dir):
    return simhash.simhash_query(read(spark, sf_dir, "documents"), Scratch(spark, "simhash"))


def op4_license_scan(spark, sf_dir):
    return licences.scan(read(spark, sf_dir, "documents"), Scratch(spark, "licences"))


def op5_substring_dedup(spark, sf_dir):
    return substring.substring_dedup(read(spark, sf_dir, "documents"), digests=True)


def op6_token_counts(spark, sf_dir):
    return tokencount.count_query(read(spark, sf_dir, "documents"))


def op7_quality_rules(spark, sf_dir):
    return quality.quality_query(read(spark, sf_dir, "documents"))


def op8_suffix_dedup(spark, sf_dir):
    return suffix.suffix_query(read(spark, sf_dir, "documents"))


def op9_url_reputation(spark, sf_dir):
    return urls.url_query(read(spark, sf_dir, "pages"), Scratch(spark, "urls"))


def op10_decontamination(spark, sf_dir):
    return decontaminate.contamination_query(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"), Scratch(spark, "decontamination"))


def queries() -> dict:
    return {k: f for k, f in globals().items() if k.startswith("op") and k[2].isdigit()}


def oracle_sql() -> dict[str, str]:
    return {"op4_license_scan": licences.SQL, "op7_quality_rules": quality.SQL, "op9_url_reputation": urls.SQL, "op10_decontamination": decontaminate.SQL, "op5_substring_dedup": substring.SQL, "op8_suffix_dedup": suffix.SQL}
