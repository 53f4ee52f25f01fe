"""Repeatable samples by numeric keys, and stratified samples."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def key_sample(df: DataFrame, key: str, percent: int) -> DataFrame:
    """Rows whose scrambled key falls below a percentage; the same rows in every engine and run."""
    return df.where(F.pmod(F.col(key) * 7919 + 104729, F.lit(100)) < percent)


def stratified(df: DataFrame, column: str, fractions: dict, seed: int = 1) -> DataFrame:
    return df.sampleBy(column, fractions, seed)
