"""Window functions over cells and nodes; each one shuffle and sort on its partition."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def fan_out(nodes: DataFrame, parent: tuple[str, ...]) -> DataFrame:
    return nodes.withColumn("fan_out", F.count(F.lit(1)).over(W.partitionBy(*parent)))


def ranked(df: DataFrame, by: tuple[str, ...], order, kind: str = "row_number", n: int = 4) -> DataFrame:
    w = W.partitionBy(*by).orderBy(*order)
    how = {"row_number": F.row_number, "rank": F.rank, "dense_rank": F.dense_rank, "percent_rank": F.percent_rank, "cume_dist": F.cume_dist, "ntile": lambda: F.ntile(n)}[kind]
    return df.withColumn(kind, how().over(w))


def adjacent(df: DataFrame, by: tuple[str, ...], order: tuple[str, ...], column: str) -> DataFrame:
    w = W.partitionBy(*by).orderBy(*order)
    return df.withColumn(f"before_{column}", F.lag(column).over(w)).withColumn(f"after_{column}", F.lead(column).over(w))


def moving(df: DataFrame, by: tuple[str, ...], order: str, column: str, rows: tuple[int, int] | None = None, values: tuple[int, int] | None = None) -> DataFrame:
    w = W.partitionBy(*by).orderBy(order)
    w = w.rowsBetween(*rows) if rows else w.rangeBetween(*values) if values else w.rowsBetween(W.unboundedPreceding, 0)
    return df.withColumn(f"moving_{column}", F.sum(column).over(w))


def edge_value(df: DataFrame, by: tuple[str, ...], order: str, column: str) -> DataFrame:
    w = W.partitionBy(*by).orderBy(order).rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return df.withColumn(f"first_{column}", F.first(column).over(w)).withColumn(f"last_{column}", F.last(column).over(w)).withColumn(f"second_{column}", F.nth_value(column, 2).over(w))


def share(cuboid: DataFrame, of: tuple[str, ...], column: str) -> DataFrame:
    """Each cell's part of the cell it rolls up to."""
    return cuboid.withColumn("share", F.col(column) / F.sum(column).over(W.partitionBy(*of)))
