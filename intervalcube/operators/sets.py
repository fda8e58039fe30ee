"""Set operations on cubes; all keep duplicates apart from `subtract_distinct`."""

from __future__ import annotations

from pyspark.sql import DataFrame


def union(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.unionByName(b)


def common(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.intersectAll(b.select(*a.columns))


def minus(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.exceptAll(b.select(*a.columns))


def subtract_distinct(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.subtract(b.select(*a.columns))


def differs(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of one side only."""
    return minus(a, b).unionByName(minus(b.select(*a.columns), a))
