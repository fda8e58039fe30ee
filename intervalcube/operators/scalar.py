"""Projections, filters and predicates around a cube: thin, narrow, inside whole-stage code."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def project(df: DataFrame, mapping: dict[str, str | Column]) -> DataFrame:
    """New name -> old name or expression."""
    return df.select(*((F.col(x) if isinstance(x, str) else x).alias(name) for name, x in mapping.items()))


def derive(df: DataFrame, **exprs: Column) -> DataFrame:
    return df.withColumns(exprs)


def bucket(c: str | Column, width: float) -> Column:
    return F.floor((F.col(c) if isinstance(c, str) else c) / width).cast("long")


def json_field(c: str, path: str, kind: str) -> Column:
    return F.get_json_object(c, path).cast(kind)


def where(df: DataFrame, predicate: Column | str) -> DataFrame:
    return df.filter(predicate)


def same(a: str | Column, b) -> Column:
    """Equality that holds between nulls."""
    return (F.col(a) if isinstance(a, str) else a).eqNullSafe(b)


def pick(condition: Column, a, b) -> Column:
    return F.when(condition, a).otherwise(b)


def dedup(df: DataFrame, *cols: str) -> DataFrame:
    return df.dropDuplicates(list(cols) or None)


def sample(df: DataFrame, fraction: float | dict, seed: int, by: str | None = None) -> DataFrame:
    """Rows drawn at random; a dict of fractions draws by stratum."""
    return df.sampleBy(by, fraction, seed) if by else df.sample(fraction=fraction, seed=seed)


def normal_double(c: str) -> Column:
    """A double as a dimension: one zero, one NaN."""
    return F.when(F.isnan(c), F.lit(float("nan"))).when(F.col(c) == 0, F.lit(0.0)).otherwise(F.col(c))
