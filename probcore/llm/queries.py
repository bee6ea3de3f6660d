"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from . import decontaminate, html_extract, lm_scoring, near_dedup, packing, quality, secrets, substring_dedup, suffix_dedup, url_filter
from .store import table

QUERIES = {
    "op1_html_extraction": lambda spark, sf: html_extract.main_texts(table(spark, sf, "pages")),
    "op2_quality_rules": lambda spark, sf: quality.judge(table(spark, sf, "documents"), table(spark, sf, "labels")),
    "op3_lm_scoring": lambda spark, sf: lm_scoring.score(table(spark, sf, "documents")),
    "op4_decontamination": lambda spark, sf: decontaminate.contained(table(spark, sf, "documents"), table(spark, sf, "benchmark")),
    "op5_best_fit_packing": lambda spark, sf: packing.pack(table(spark, sf, "documents")),
    "op6_substring_dedup": lambda spark, sf: substring_dedup.digest(table(spark, sf, "documents")),
    "op7_suffix_dedup": lambda spark, sf: suffix_dedup.digest(table(spark, sf, "documents")),
    "op8_secret_scan": lambda spark, sf: secrets.digest(table(spark, sf, "documents")),
    "op9_near_dedup": lambda spark, sf: near_dedup.classes(table(spark, sf, "documents")),
    "op10_url_filter": lambda spark, sf: url_filter.judge(table(spark, sf, "pages")),
}

SQL = {
    "op4_decontamination": decontaminate.oracle_sql(),
    "op6_substring_dedup": substring_dedup.oracle_sql(),
    "op7_suffix_dedup": suffix_dedup.oracle_sql(),
    "op8_secret_scan": secrets.oracle_sql(),
    "op10_url_filter": url_filter.oracle_sql(),
}
