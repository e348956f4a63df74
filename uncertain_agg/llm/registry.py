"""Queries of the training-data operators, over whole tables."""

from __future__ import annotations

from collections.abc import Callable

import corpus_pipeline
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, lines, lm_score, mixing, oracles, quality, simhash, substring, tokens, toxicity, urls
from .common import table

Query = Callable[[SparkSession, str], DataFrame]


def queries() -> dict[str, Query]:
    docs = lambda s, d: table(s, d, "documents")
    return {
        "op1_simhash": lambda s, d: simhash.near_duplicates(docs(s, d)),
        "op2_toxicity": lambda s, d: toxicity.toxicity(docs(s, d), table(s, d, "labels")),
        "op3_decontaminate": lambda s, d: decontaminate.decontaminate(docs(s, d), table(s, d, "benchmark")),
        "op4_url_reputation": lambda s, d: urls.url_verdicts(table(s, d, "pages"), docs(s, d), table(s, d, "labels")),
        "op5_mix_sources": lambda s, d: mixing.mix(docs(s, d)),
        "op6_token_counts": lambda s, d: tokens.token_counts(docs(s, d)),
        "op7_substring_dedup": lambda s, d: substring.substring_dedup(docs(s, d)),
        "op8_lm_score": lambda s, d: lm_score.lm_scores(docs(s, d)).withColumns({"log_score": F.round("log_score", 4), "mean_log_score": F.round("mean_log_score", 6)}),
        "op9_quality": lambda s, d: quality.quality(docs(s, d), table(s, d, "labels")),
        "op10_line_dedup": lambda s, d: lines.line_report(docs(s, d), short=True, whole=True),
        "pipeline": corpus_pipeline.run,
    }


def oracle_sql() -> dict[str, str]:
    return dict(oracles.SQL)
