"""Queries and DuckDB statements of this subpackage, for __spark_entry__."""

from __future__ import annotations

import functools
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from profilefold.functions.shipping import ship

from . import chat, embeddings, jaccard, licenses, warc
from .chat import op8_chat_rotation
from .decontaminate import op5_decontamination
from .embeddings import op9_embedding_near_dedup
from .jaccard import op3_ngram_jaccard
from .language_id import op10_language_id
from .licenses import op1_license_scan
from .mixing import op6_mix_sources
from .quality import op2_quality_classifier
from .secrets import op7_secret_scan
from .warc import op4_warc_roundtrip

OPERATORS = (
    op1_license_scan, op2_quality_classifier, op3_ngram_jaccard, op4_warc_roundtrip, op5_decontamination, op6_mix_sources, op7_secret_scan,
    op8_chat_rotation, op9_embedding_near_dedup, op10_language_id,
)


def _shipped(query: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    @functools.wraps(query)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ship(spark)
        return query(spark, sf_dir)

    return run


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: _shipped(f) for f in OPERATORS}


def oracle_sql() -> dict[str, str]:
    return {
        "op1_license_scan": licenses.oracle(),
        "op3_ngram_jaccard": jaccard.ORACLE,
        "op4_warc_roundtrip": warc.ORACLE,
        "op8_chat_rotation": chat.oracle(),
        "op9_embedding_near_dedup": embeddings.ORACLE,
    }
