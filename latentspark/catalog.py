"""Registry of the library's queries and their SQL oracles."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from latentspark import registry
from latentspark.queries import chains, experiments, mixtures, placing, profiles, replicas, streams, surround, topics  # noqa: F401


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topics.lda_top_words(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(registry.QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(registry.ORACLES)
