"""Materialised views that runs share: one table for each (input, trunk, layer)."""

from __future__ import annotations

import hashlib
from collections.abc import Callable

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession


def digest(*parts: object) -> str:
    return hashlib.sha256("|".join(map(str, parts)).encode()).hexdigest()[:16]


def get_or_build(spark: SparkSession, path: str, key: str, build: Callable[[], DataFrame]) -> tuple[DataFrame, bool]:
    """(view, whether it was built now). A view counts once its write has been committed."""
    try:
        return spark.read.parquet(f"{path}/{key}"), False
    except AnalysisException:
        build().write.mode("overwrite").parquet(f"{path}/{key}")
        return spark.read.parquet(f"{path}/{key}"), True
