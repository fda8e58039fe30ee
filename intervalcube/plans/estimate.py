"""How large will a cube be? Projected from cubes of samples before a large one is started."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.masks import interval_cells_count
from ..spec import CubeSpec
from .cubing import interval_cube


def intervals(df: DataFrame, spec: CubeSpec, fractions: tuple[float, ...] = (0.001, 0.002), seed: int = 0) -> DataFrame:
    """One row: intervals, cells and their ratio on the largest sample, the power with which intervals grow, and the projection.

    Growth slows down as values repeat, so the projection is an upper estimate for dense data.
    """
    spec = spec.resolve(df)
    points = []
    for f in fractions:
        cube = interval_cube(df.sample(fraction=f, seed=seed), spec)
        row = cube.agg(F.count(F.lit(1)).alias("k"), F.coalesce(F.sum(interval_cells_count()), F.lit(0)).cast("double").alias("c")).first()
        points.append((f, row["k"], row["c"]))
    import math

    (f0, k0, _), (f1, k1, c1) = points[0], points[-1]
    power = math.log(max(k1, 1) / max(k0, 1)) / math.log(f1 / f0) if f1 > f0 and k0 else 1.0
    power = min(max(power, 0.0), 1.0)
    return df.sparkSession.createDataFrame([(k1, c1, k1 / c1 if c1 else 1.0, power, k1 * (1 / f1) ** power)], "sample_intervals long, sample_cells double, tuple_ratio double, growth double, projected_intervals double")


def refuse_unbounded(df: DataFrame, spec: CubeSpec, most: float, **options) -> None:
    """Raise if the projection passes `most` and nothing limits the cube."""
    if spec.min_support > 1 or spec.max_dims is not None or spec.cuboids is not None:
        return
    projected = intervals(df, spec, **options).first()["projected_intervals"]
    if projected > most:
        raise ValueError(f"about {projected:.3g} intervals, more than {most:.3g}: set min_support, max_dims or cuboids")
