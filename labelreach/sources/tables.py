"""The given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

NAMES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table; columns that a plan doesn't use are pruned at the scan."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
