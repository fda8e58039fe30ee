"""The leaf table: distinct tuples with merged measure states. Everything after it works on leaves, not on base rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.storage import cut
from ..spec import N, CubeSpec


def build_leaves(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """One scan and one shuffle of distinct tuples, after partial aggregation in each task."""
    return df.groupBy(*spec.dims).agg(*spec.leaf_aggregates())


def merge_leaves(a: DataFrame, b: DataFrame, spec: CubeSpec) -> DataFrame:
    """Leaves of the union of two tables from their leaves."""
    return a.unionByName(b).groupBy(*spec.dims).agg(*spec.merge_aggregates())


def reduce_leaves(leaves: DataFrame, spec: CubeSpec, keep: tuple[str, ...] | None = None) -> DataFrame:
    """Trie reduction on leaves: drop the first of the remaining dimensions and merge what becomes equal."""
    return leaves.groupBy(*(keep if keep is not None else spec.dims[1:])).agg(*spec.merge_aggregates())


def reduction_chain(leaves: DataFrame, spec: CubeSpec, name: str = "chain") -> list[DataFrame]:
    """Leaf tables of n, n - 1, ..., 1 dimensions, each from the one before, each written once."""
    out = [leaves]
    for k in range(1, spec.n):
        out.append(cut(reduce_leaves(out[-1], spec, spec.dims[k:]), f"{name}{k}"))
    return out


def constants(leaves: DataFrame, spec: CubeSpec) -> tuple[int, int]:
    """(mask of dimensions with a single value in the whole table, number of leaves); one row to the driver."""
    row = leaves.agg(F.count(F.lit(1)).alias("m"), *(c.alias(f"k{i}") for i, c in enumerate(constancy(spec)))).first()
    return sum(1 << i for i in range(spec.n) if row[f"k{i}"]), row["m"]


def constancy(spec: CubeSpec):
    """For each dimension: has the group one value? Null is a value like any other."""
    out = []
    for x in spec.dims:
        n = F.count(x)
        out.append(((n == F.count(F.lit(1))) & (F.min(x) == F.max(x))) | (n == 0))
    return out
