"""The registered queries of this subpackage and their DuckDB counterparts."""

from __future__ import annotations

import re

from . import decontamination, language_id, licenses, line_dedup, mixing, personal_data, quality, sharding, topk
from .common import read
from .near_dedup import ORACLE as NEAR_DUPLICATES_SQL
from .near_dedup import near_duplicates


def op1_minhash_near_dedup(spark, sf_dir):
    return near_duplicates(read(spark, sf_dir, "documents"), width=4, percent=80)


def op2_personal_data(spark, sf_dir):
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    return personal_data.digest(personal_data.find_personal_data(docs))


def op3_license_scan(spark, sf_dir):
    return licenses.digest(read(spark, sf_dir, "documents"))


def op4_decontamination(spark, sf_dir):
    return decontamination.contaminated(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))


def op5_quality(spark, sf_dir):
    return quality.classify(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))


def op6_language_id(spark, sf_dir):
    return language_id.identify(read(spark, sf_dir, "documents"))


def op7_exact_top_k(spark, sf_dir):
    return topk.top_k(read(spark, sf_dir, "embeddings"))


def op8_mixing(spark, sf_dir):
    return mixing.digest(read(spark, sf_dir, "documents"))


def op9_line_dedup(spark, sf_dir):
    return line_dedup.digest(read(spark, sf_dir, "documents"))


def op10_sampled_splitters(spark, sf_dir):
    return sharding.digest(read(spark, sf_dir, "documents"))


def queries() -> dict:
    return {name: f for name, f in globals().items() if re.match(r"op\d+_", name)}


def oracle_sql() -> dict:
    return {
        "op1_minhash_near_dedup": NEAR_DUPLICATES_SQL,
        "op2_personal_data": personal_data.oracle(),
        "op3_license_scan": licenses.oracle(),
        "op7_exact_top_k": topk.ORACLE,
        "op8_mixing": mixing.oracle(),
        "op9_line_dedup": line_dedup.ORACLE,
        "op10_sampled_splitters": sharding.oracle(),
    }
