"""Aggregations: grouping sets, skewed keys, reports."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import CubeSpec


def group(df: DataFrame, by: tuple[str, ...], spec: CubeSpec) -> DataFrame:
    return df.groupBy(*by).agg(*spec.leaf_aggregates()).select(*by, "n_tuples", *spec.finals())


def grouping(df: DataFrame, sets: list[tuple[str, ...]], spec: CubeSpec) -> DataFrame:
    """Several group-bys in one pass, with the mask of the bound dimensions."""
    mask = F.lit(0).cast("long")
    for i, x in enumerate(spec.dims):
        mask = mask.bitwiseOR(F.shiftleft((1 - F.grouping(x)).cast("long"), i))
    rows = df.groupingSets([[F.col(x) for x in s] for s in sets], *(F.col(x) for x in spec.dims)).agg(mask.alias("bound_mask"), *spec.leaf_aggregates())
    return rows.select(*spec.dims, "bound_mask", "n_tuples", *spec.finals())


def group_salted(df: DataFrame, by: tuple[str, ...], spec: CubeSpec, salts: int, salt_on: tuple[str, ...]) -> DataFrame:
    """Two phases for keys that hold a large share of all rows: by key and salt, then by key."""
    first = df.withColumn("__salt", F.pmod(F.xxhash64(*salt_on), F.lit(salts))).groupBy(*by, "__salt").agg(*spec.leaf_aggregates())
    return first.groupBy(*by).agg(*spec.merge_aggregates()).select(*by, "n_tuples", *spec.finals())


def header(df: DataFrame, by: str, of: str) -> DataFrame:
    """A header table: each value with the set of values that go with it."""
    return df.groupBy(by).agg(F.array_sort(F.collect_set(of)).alias(of))


def percentiles(df: DataFrame, by: tuple[str, ...], column: str, points: list[float], exact: bool = True) -> DataFrame:
    """Holistic, so from base rows; within an interval it is the same for all cells, so the general ends suffice."""
    how = F.percentile(column, points) if exact else F.percentile_approx(column, points)
    return df.groupBy(*by).agg(how.alias(f"{column}_percentiles"))


def pivot(cuboid: DataFrame, row: str, column: str, value: str) -> DataFrame:
    return cuboid.groupBy(row).pivot(column).agg(F.first(value))
