"""The specialisation order of cells, intervals as sets of cells, and checks of partitions.

A cell is a row with the dimensions and bound_mask; an interval is a row with the dimensions,
fixed_mask and implied_mask. Null is a value: what is not bound is told by the masks alone.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..spec import CubeSpec
from .masks import BOUND, FIXED, IMPLIED, bit_of, has_bit, mask_subset, spread_bits, when_bound


def specialises(a: str, b: str, spec: CubeSpec) -> Column:
    """Cell a (alias) is at least as specific as cell b: it binds what b binds, to the same values."""
    agrees = F.lit(True)
    for i, x in enumerate(spec.dims):
        agrees &= ~has_bit(f"{b}.{BOUND}", i) | F.col(f"{a}.{x}").eqNullSafe(F.col(f"{b}.{x}"))
    return mask_subset(f"{b}.{BOUND}", f"{a}.{BOUND}") & agrees


def check_partial_order(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """(law, violations) for reflexivity, antisymmetry and transitivity; for small tables, tests only."""
    key = F.struct(BOUND, *spec.dims)
    c = cells.select(*spec.dims, BOUND, key.alias("k"))
    below = lambda p, q: c.alias(p).join(c.alias(q), specialises(p, q, spec))
    reflexive = c.alias("a").join(c.alias("b"), (F.col("a.k") == F.col("b.k")) & specialises("a", "b", spec), "left_anti")
    anti = below("a", "b").where(specialises("b", "a", spec) & (F.col("a.k") != F.col("b.k")))
    pairs = below("a", "b").select(F.col("a.k").alias("x"), F.col("b.k").alias("y"))
    steps = pairs.alias("p").join(pairs.alias("q"), F.col("p.y") == F.col("q.x")).select(F.col("p.x").alias("x"), F.col("q.y").alias("y")).distinct()
    count = lambda law, df: df.agg(F.lit(law).alias("law"), F.count(F.lit(1)).alias("violations"))
    return count("reflexive", reflexive).unionByName(count("antisymmetric", anti)).unionByName(count("transitive", steps.exceptAll(pairs)))


def interval_contains(interval: str, cell: str, spec: CubeSpec) -> Column:
    agrees = F.lit(True)
    for i, x in enumerate(spec.dims):
        agrees &= ~has_bit(f"{cell}.{BOUND}", i) | F.col(f"{interval}.{x}").eqNullSafe(F.col(f"{cell}.{x}"))
    f, i = F.col(f"{interval}.{FIXED}"), F.col(f"{interval}.{IMPLIED}")
    return mask_subset(f, f"{cell}.{BOUND}") & mask_subset(f"{cell}.{BOUND}", f.bitwiseOR(i)) & agrees


def interval_cells(cube: DataFrame, spec: CubeSpec) -> DataFrame:
    """One row for each cell of each interval, with the interval's other columns: narrow, no shuffle."""
    k = F.explode(F.sequence(F.lit(0).cast("long"), bit_of(F.bit_count(IMPLIED)) - 1))
    rest = [c for c in cube.columns if c not in (*spec.dims, FIXED, IMPLIED)]
    rows = cube.withColumn("__k", k).withColumn(BOUND, F.col(FIXED).bitwiseOR(spread_bits(F.col("__k"), F.col(IMPLIED), spec.n)))
    return rows.select(*when_bound(spec, BOUND), BOUND, *rest)


def make_interval(cells: DataFrame, specific: str, general: str, spec: CubeSpec) -> DataFrame:
    """Interval rows from pairs of cells (struct columns) of which the first specialises the second."""
    f = F.col(f"{general}.{BOUND}")
    return cells.select(*(F.col(f"{specific}.{x}").alias(x) for x in spec.dims), f.alias(FIXED), F.col(f"{specific}.{BOUND}").bitwiseAND(F.bitwise_not(f)).alias(IMPLIED))


def check_convex(labelled: DataFrame, spec: CubeSpec, label: str = "label") -> DataFrame:
    """Cells that lie between two cells of a class but not in it; none if the partition is convex. For small tables."""
    c = labelled.select(*spec.dims, BOUND, label)
    low, high = c.alias("a"), c.alias("b")
    pairs = low.join(high, (F.col(f"a.{label}") == F.col(f"b.{label}")) & specialises("a", "b", spec))
    ends = pairs.select(F.col(f"a.{label}").alias("in_class"), F.struct(*(F.col(f"a.{x}") for x in spec.dims), F.col(f"a.{BOUND}")).alias("lo"), F.struct(*(F.col(f"b.{x}") for x in spec.dims), F.col(f"b.{BOUND}")).alias("hi"))
    between = c.alias("m").join(ends, mask_subset(f"hi.{BOUND}", f"m.{BOUND}") & mask_subset(f"m.{BOUND}", f"lo.{BOUND}") & (F.col(f"m.{label}") != F.col("in_class")))
    same = F.lit(True)
    for i, x in enumerate(spec.dims):
        same &= ~has_bit(f"m.{BOUND}", i) | F.col(f"m.{x}").eqNullSafe(F.col(f"lo.{x}"))
    return between.where(same).select(*(F.col(f"m.{x}").alias(x) for x in spec.dims), F.col(f"m.{BOUND}").alias(BOUND), "in_class")


def check_partition(cube: DataFrame, full: DataFrame, spec: CubeSpec, values: list[str]) -> DataFrame:
    """(fault, n): cells in several intervals, cells that only one side has or with other values."""
    got = interval_cells(cube, spec).select(*spec.dims, BOUND, *values)
    want = full.select(*spec.dims, BOUND, *values)
    twice = got.groupBy(BOUND, *spec.dims).count().where("count > 1")
    faults = (("twice", twice), ("missing", want.exceptAll(got)), ("extra", got.exceptAll(want)))
    count = lambda name, df: df.agg(F.lit(name).alias("fault"), F.count(F.lit(1)).alias("n"))
    first, *others = (count(*f) for f in faults)
    for x in others:
        first = first.unionByName(x)
    return first


def parents(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Cells one dimension more general, with the dimension that was rolled up."""
    each = F.explode(F.array(*(F.lit(i) for i in range(spec.n))))
    rows = cells.select(*spec.dims, BOUND, each.alias("__i")).withColumn("__bit", bit_of(F.col("__i"))).where(F.col(BOUND).bitwiseAND(F.col("__bit")) != 0)
    up = F.col(BOUND).bitwiseXOR(F.col("__bit"))
    names = F.array(*map(F.lit, spec.dims))
    return rows.withColumn("__up", up).select(*when_bound(spec, "__up"), F.col("__up").alias(BOUND), F.element_at(names, F.col("__i") + 1).alias("rolled_up"))


def children(cells: DataFrame, universe: DataFrame, spec: CubeSpec) -> DataFrame:
    """Cells of `universe` one dimension more specific than those of `cells`: by an equi-join on their parents."""
    down = universe.select(*spec.dims, BOUND, F.explode(F.array(*(F.lit(i) for i in range(spec.n)))).alias("__i"))
    down = down.withColumn("__bit", bit_of(F.col("__i"))).where(F.col(BOUND).bitwiseAND(F.col("__bit")) != 0).withColumn("__up", F.col(BOUND).bitwiseXOR(F.col("__bit")))
    down = down.withColumn("__parent", F.struct(F.col("__up").alias("m"), *when_bound(spec, "__up")))
    keys = cells.select(F.struct(F.col(BOUND).alias("m"), *spec.dims).alias("__parent")).distinct()
    names = F.array(*map(F.lit, spec.dims))
    return down.join(keys, "__parent", "left_semi").select(*spec.dims, BOUND, F.element_at(names, F.col("__i") + 1).alias("drilled_down"))


def cuboid_lattice(spark: SparkSession, spec: CubeSpec) -> DataFrame:
    """Edges of the lattice of cuboids: (specific, general) masks and the dimension between them."""
    i = F.explode(F.array(*(F.lit(i) for i in range(spec.n)))).alias("i")
    edges = spark.range(1 << spec.n).select(F.col("id").alias("specific"), i).withColumn("bit", bit_of(F.col("i"))).where(F.col("specific").bitwiseAND(F.col("bit")) != 0)
    return edges.select("specific", F.col("specific").bitwiseXOR(F.col("bit")).alias("general"), F.element_at(F.array(*map(F.lit, spec.dims)), F.col("i") + 1).alias("dimension"))
