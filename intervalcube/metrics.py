"""Cost and accuracy measures of a cube."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .baselines.cubes import quotient_cube
from .functions.lattice import interval_cells
from .functions.masks import IMPLIED, interval_cells_count
from .plans import counting, cubing, trie
from .plans.leaves import build_leaves
from .plans.trie_local import ImplicationTrie
from .sources.storage import cut, output_bytes, write
from .spec import CubeSpec


def timed_write(make: Callable[[], DataFrame], path: str) -> float:
    """Seconds of one run with its output written as Parquet."""
    begin = time.perf_counter()
    write(make(), path)
    return time.perf_counter() - begin


def timed_noop(make: Callable[[], DataFrame]) -> float:
    """Seconds of one run whose output goes nowhere."""
    begin = time.perf_counter()
    write(make(), fmt="noop")
    return time.perf_counter() - begin


def speedup(ours: float, theirs: float) -> float:
    return theirs / ours


def tuple_ratio(cube: DataFrame) -> DataFrame:
    """intervals, cells of the full cube (from the masks, without it), and their ratio; the smaller the better."""
    rows = cube.agg(F.count(F.lit(1)).cast("long").alias("intervals"), F.sum(interval_cells_count()).cast("long").alias("cells"))
    return rows.withColumn("tuple_ratio", F.round(F.col("intervals") / F.col("cells"), 6))


def tuple_ratios(df: DataFrame, specs: list[CubeSpec]) -> list[DataFrame]:
    """The tuple ratio of a table's cube for several specs of the same dimensions, such as their orders; nodes are only counted
    (`plans.counting`) where every interval counts."""
    specs = [s.resolve(df) for s in specs]
    if not all(counting.supports(s) for s in specs):
        return [tuple_ratio(cubing.interval_cube(df, s)) for s in specs]
    leaves = counting.distinct_leaves(df, specs[0].dims)
    return [counting.tuple_ratio(leaves, s) for s in specs]


def node_ratio(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Nodes of the initial trie against the prefix tree's, in the same order of dimensions."""
    spec = spec.resolve(df)
    leaves = cut(build_leaves(df, spec), "leaves")
    ours = trie.trie_nodes(leaves, spec).agg(F.count(F.lit(1)).cast("long").alias("trie_nodes"))
    theirs = trie.prefix_nodes(leaves, spec).agg(F.count(F.lit(1)).cast("long").alias("prefix_nodes"))
    return ours.join(theirs, F.lit(True)).withColumn("node_ratio", F.round(F.col("trie_nodes") / F.col("prefix_nodes"), 6))


def cells_per_interval(cube: DataFrame) -> DataFrame:
    size = F.pow(F.lit(2.0), F.bit_count(IMPLIED))
    return cube.agg(F.round(F.avg(size), 6).alias("mean_cells"), F.max(size).cast("long").alias("most_cells"))


def optimality_gap(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Intervals against the classes of cells with equal tuple sets, the least that any cover needs."""
    spec = spec.resolve(df)
    ours = cubing.interval_cube(df, spec).agg(F.count(F.lit(1)).cast("long").alias("intervals"))
    best = quotient_cube(df, spec).agg(F.count(F.lit(1)).cast("long").alias("classes"))
    return ours.join(best, F.lit(True)).withColumn("gap", F.round(F.col("intervals") / F.col("classes"), 6))


def local_stats(df: DataFrame, spec: CubeSpec) -> dict[str, int]:
    """Recursive calls, merged nodes and initial nodes of one trie in the driver; for bounded tables."""
    spec = spec.resolve(df)
    built = ImplicationTrie(spec.n)
    for row in df.select(*spec.dims).distinct().toLocalIterator():
        built.insert(tuple(row))
    stats: dict[str, int] = {}
    for _ in built.intervals(stats):
        pass
    return stats


def stored_size(spark: SparkSession, cube: DataFrame, path: str) -> dict[str, int]:
    write(cube, path, compression="zstd")
    return {"rows": spark.read.parquet(path).count(), "bytes": output_bytes(spark, path)}


def lossless_faults(cube: DataFrame, full: DataFrame, spec: CubeSpec, values: list[str]) -> int:
    """Cells that differ between the expanded interval cube and the full cube, in either direction."""
    got = interval_cells(cube, spec).select(*spec.dims, "bound_mask", *values)
    want = full.select(*spec.dims, "bound_mask", *values)
    return got.exceptAll(want).count() + want.exceptAll(got).count()


def order_sensitivity(df: DataFrame, spec: CubeSpec, orders: list) -> list[dict]:
    """The tuple ratio and seconds in each of several orders."""
    from dataclasses import replace

    out = []
    for order in orders:
        asked = replace(spec, order=order, resolved=False).resolve(df)
        begin = time.perf_counter()
        row = tuple_ratio(cubing.interval_cube(df, asked)).first()
        out.append({"order": list(asked.dims), "tuple_ratio": row["tuple_ratio"], "intervals": row["intervals"], "seconds": time.perf_counter() - begin})
    return out
