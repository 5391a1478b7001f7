"""Versioned store of the two knowledge bases."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def save(kb: DataFrame, folder: str, version: int) -> None:
    kb.write.mode("overwrite").parquet(f"{folder}/version={version}")


def load(spark: SparkSession, folder: str, version: int) -> DataFrame:
    return spark.read.parquet(f"{folder}/version={version}")


def merge(a: DataFrame, b: DataFrame, keys: list[str]) -> DataFrame:
    """Sums of all other columns by key."""
    values = [c for c in a.columns if c not in keys]
    return a.unionByName(b).groupBy(*keys).agg(*[F.sum(c).alias(c) for c in values])
