"""Sorts, limits and top-k."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def sort(df: DataFrame, *keys) -> DataFrame:
    return df.orderBy(*(F.asc_nulls_first(k) if isinstance(k, str) else k for k in keys))


def sort_local(df: DataFrame, *keys: str) -> DataFrame:
    return df.sortWithinPartitions(*keys)


def page(df: DataFrame, n: int, skip: int, *keys: str) -> DataFrame:
    return df.orderBy(*keys).offset(skip).limit(n)


def topk(df: DataFrame, k: int, *keys) -> DataFrame:
    return df.orderBy(*keys).limit(k)


def by_range(df: DataFrame, *cols: str) -> DataFrame:
    return df.repartitionByRange(*cols).sortWithinPartitions(*cols)
