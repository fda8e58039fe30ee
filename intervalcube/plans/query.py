"""A stored interval cube and what it answers: cells, cuboids, roll-up, drill-down, slices, and the full cube.

Every cell lies in exactly one interval, so a cuboid is read by mask predicates and a projection; nothing is
aggregated again unless a predicate is on a dimension that the answer does not show.
"""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.lattice import interval_cells, parents
from ..functions.masks import BOUND, FIXED, IMPLIED, has_bit, interval_cells_count, mask_subset, spread_bits
from ..sources.storage import cut, sorted_by_mask
from ..spec import N, CubeSpec
from . import cubing
from .leaves import build_leaves, merge_leaves

#: Dimensions up to which each FIXED mask has a folder of its own; beyond, folders are by lead and number of FIXED dimensions.
FOLDER_DIMS = 12
#: FIXED masks that a cuboid lists; beyond, rows are tested one by one.
MOST_MASKS = 4096


@dataclass
class IntervalCube:
    """Intervals with measure states; `spec` has the dimensions in the cube's order. `leaves` is kept for updates."""

    spec: CubeSpec
    data: DataFrame
    leaves: DataFrame | None = None

    @classmethod
    def build(cls, df: DataFrame, spec: CubeSpec, strategy: str = "hybrid", **options) -> IntervalCube:
        spec = spec.resolve(df)
        leaves = cut(build_leaves(df, spec), "leaves")
        if strategy == "declarative":
            return cls(spec, cubing.interval_cube(df, spec, strategy, states=True), leaves)
        data = cubing.from_leaves(leaves, spec, strategy, **options)
        return cls(spec, data if spec.having is None else data.where(spec.having), leaves)

    def _finals(self, df: DataFrame, *keep: str) -> DataFrame:
        return df.select(*keep, N, *self.spec.finals())

    # ------------------------------------------------ reading

    def table(self) -> DataFrame:
        """Dimensions, masks, n_tuples and measures."""
        return cubing.finished(self.data, self.spec)

    def candidate_masks(self, names: tuple[str, ...]) -> list[int] | None:
        """FIXED masks that the intervals of a cuboid's cells can have: subsets that keep its first dimension; None if they
        are more than MOST_MASKS."""
        places = sorted(self.spec.dims.index(x) for x in set(names))
        if not places:
            return [0]
        first, rest = (places[:1], places[1:]) if not self.spec.absorb_root else ([], places)
        if 1 << len(rest) > MOST_MASKS:
            return None
        return [sum(1 << i for i in (*first, *c)) for k in range(len(rest) + 1) for c in combinations(rest, k)]

    def _of_cuboid(self, names: tuple[str, ...]) -> DataFrame:
        mask, masks = self.spec.mask(names), self.candidate_masks(names)
        rows = self.data.where(F.col(FIXED).isin(masks) if masks is not None else mask_subset(FIXED, mask))
        if "mask_group" in self.data.columns:
            rows = rows.where(F.col("mask_group").isin(self._groups(mask)))
        return rows.where(mask_subset(mask, F.col(FIXED).bitwiseOR(F.col(IMPLIED))))

    def _groups(self, mask: int) -> list[int]:
        """Folders of the masks that are subsets of this one: a first dimension and a number of dimensions."""
        places = [i for i in range(self.spec.n) if mask >> i & 1]
        firsts = places if self.spec.absorb_root else places[:1]
        found = [i * 64 + k for i in firsts for k in range(1, sum(p >= i for p in places) + 1)]
        return found if found and not self.spec.absorb_root else [-1, *found]

    def cuboid(self, *names: str) -> DataFrame:
        """One group-by: no aggregation, no duplicates."""
        return self._finals(self._of_cuboid(names), *names)

    def cell(self, **values) -> DataFrame:
        """The aggregate of one cell, as one row (none if no tuple has these values)."""
        rows = self._of_cuboid(tuple(values))
        for x, v in values.items():
            rows = rows.where(F.col(x).eqNullSafe(F.lit(v)))
        return self._finals(rows, *values)

    def rollup(self, cell: dict, dim: str) -> DataFrame:
        return self.cell(**{x: v for x, v in cell.items() if x != dim})

    def drilldown(self, cell: dict, dim: str) -> DataFrame:
        rows = self._of_cuboid((*cell, dim))
        for x, v in cell.items():
            rows = rows.where(F.col(x).eqNullSafe(F.lit(v)))
        return self._finals(rows, *cell, dim)

    def query(self, group_by: tuple[str, ...], where: Column | str | None = None, filters: tuple[str, ...] = ()) -> DataFrame:
        """A slice or dice. `filters`: dimensions that `where` reads beside those shown; then states are merged once more."""
        names = tuple(dict.fromkeys((*group_by, *filters)))
        rows = self._of_cuboid(names)
        rows = rows if where is None else rows.where(where)
        if set(names) != set(group_by):
            rows = rows.groupBy(*group_by).agg(*self.spec.merge_aggregates())
        return self._finals(rows, *group_by)

    def topk(self, group_by: tuple[str, ...], measure: str, k: int) -> DataFrame:
        return self.cuboid(*group_by).orderBy(F.desc(measure), *group_by).limit(k)

    def iceberg(self, least: int) -> DataFrame:
        return self.table().where(F.col(N) >= least)

    def expand(self) -> DataFrame:
        """The full cube, without loss: dimensions, bound_mask, n_tuples and measures."""
        return interval_cells(self.table(), self.spec)

    def locate(self, cells: DataFrame) -> DataFrame:
        """Each cell (dimensions, bound_mask) with its interval's masks and aggregates: an equi-join on candidate FIXED masks.

        A cell's interval has a subset of its bound dimensions FIXED; of the candidates one meets.
        """
        n = self.spec.n
        k = F.explode(F.sequence(F.lit(0).cast("long"), F.call_function("shiftleft", F.lit(1).cast("long"), F.bit_count(BOUND)) - 1))
        asked = cells.select(*self.spec.dims, BOUND, k.alias("__k")).withColumn("__f", spread_bits(F.col("__k"), F.col(BOUND), n)).drop("__k")
        key = lambda mask: F.struct(F.col(mask).alias("m"), *(F.when(has_bit(mask, i), F.col(x)).alias(f"v{i}") for i, x in enumerate(self.spec.dims)))
        asked = asked.withColumn("__key", key("__f"))
        held = self.table().withColumn("__key", key(FIXED)).select("__key", FIXED, IMPLIED, *(F.col(x).alias(f"__{x}") for x in self.spec.dims), N, *(m.name for m in self.spec.measures))
        met = asked.join(held, "__key").where(mask_subset(BOUND, F.col(FIXED).bitwiseOR(F.col(IMPLIED))))
        for i, x in enumerate(self.spec.dims):
            met = met.where(~has_bit(BOUND, i) | F.col(x).eqNullSafe(F.col(f"__{x}")))
        return met.select(*self.spec.dims, BOUND, FIXED, IMPLIED, N, *(m.name for m in self.spec.measures))

    def lattice_edges(self) -> DataFrame:
        """Roll-up edges between intervals: from each interval's general end to the intervals of its parents."""
        general = self.data.select(*(F.when(has_bit(FIXED, i), F.col(x)).alias(x) for i, x in enumerate(self.spec.dims)), F.col(FIXED).alias(BOUND))
        up = parents(general, self.spec)
        below = self._general_ends()
        at = self.locate(up.drop("rolled_up").distinct()).select(*(F.col(x).alias(f"__p{i}") for i, x in enumerate(self.spec.dims)), F.col(BOUND).alias("__pb"), self._key(FIXED, self.spec.dims).alias("to_interval"))
        on = reduce(lambda a, b: a & b, (F.col(x).eqNullSafe(F.col(f"__p{i}")) for i, x in enumerate(self.spec.dims)), F.col(BOUND) == F.col("__pb"))
        return below.join(at, on).select("from_interval", "to_interval", "rolled_up")

    def _general_ends(self) -> DataFrame:
        """Parents with the text of the general end they come from."""
        general = self.data.select(*self.spec.dims, FIXED)
        each = F.explode(F.array(*(F.lit(i) for i in range(self.spec.n))))
        rows = general.withColumn("__i", each).where(F.col(FIXED).bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("__i"))) != 0)
        rows = rows.withColumn("from_interval", self._key(FIXED, self.spec.dims)).withColumn(BOUND, F.col(FIXED).bitwiseXOR(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("__i"))))
        dims = [F.when(has_bit(BOUND, i), F.col(x)).alias(x) for i, x in enumerate(self.spec.dims)]
        return rows.select(*dims, BOUND, "from_interval", F.element_at(F.array(*map(F.lit, self.spec.dims)), F.col("__i") + 1).alias("rolled_up"))

    def _key(self, mask: str, dims: tuple[str, ...]) -> Column:
        parts = [F.when(has_bit(mask, i), F.coalesce(F.col(x).cast("string"), F.lit("\\N"))).otherwise("*") for i, x in enumerate(dims)]
        return F.concat_ws("|", *parts)

    def render(self) -> DataFrame:
        """One text for each dimension: the value, the value with ~ if it is only implied, or *; null reads \\N."""
        out = []
        for i, x in enumerate(self.spec.dims):
            text = F.coalesce(F.col(x).cast("string"), F.lit("\\N"))
            out.append(F.when(has_bit(FIXED, i), text).when(has_bit(IMPLIED, i), F.concat(text, F.lit("~"))).otherwise("*").alias(x))
        return self.data.select(*out, N, *self.spec.finals())

    def create_view(self, name: str) -> None:
        self.table().createOrReplaceTempView(name)

    def cells_count(self) -> DataFrame:
        return self.data.agg(F.sum(interval_cells_count()).alias("cells"))

    # ------------------------------------------------ storing and updating

    def save(self, path: str) -> None:
        """Parquet in folders by FIXED mask (or groups of masks), sorted by values inside; zstd on top."""
        rows = self.data
        by = FIXED
        if self.spec.n > FOLDER_DIMS:
            lead = F.bit_count(F.col(FIXED).bitwiseAND(-F.col(FIXED)) - 1)
            rows, by = rows.withColumn("mask_group", F.when(F.col(FIXED) == 0, -1).otherwise(lead * 64 + F.bit_count(FIXED)).cast("int")), "mask_group"
        sorted_by_mask(rows, by, self.spec.dims).write.mode("overwrite").option("compression", "zstd").partitionBy(by).parquet(f"{path}/intervals")
        if self.leaves is not None:
            self.leaves.write.mode("overwrite").option("compression", "zstd").parquet(f"{path}/leaves")

    @classmethod
    def load(cls, spark: SparkSession, path: str, spec: CubeSpec) -> IntervalCube:
        data = spark.read.parquet(f"{path}/intervals").withColumn(FIXED, F.col(FIXED).cast("long"))
        leaves = spark.read.parquet(f"{path}/leaves")
        names = [*cubing.output_columns(spec), *(["mask_group"] if "mask_group" in data.columns else [])]
        return cls(replace(spec, resolved=True), data.select(*names), leaves)

    def update(self, new_rows: DataFrame, strategy: str = "hybrid", **options) -> IntervalCube:
        """The cube of the old and the new rows. Units (a first FIXED dimension and its value) that no new row touches stay
        as they are; the others are cubed again from their merged leaves. With absorb_root, constants of the whole table can
        change, so everything is."""
        spec = self.spec
        if self.leaves is None:
            raise ValueError("this cube was made without leaves")
        fresh = cut(build_leaves(new_rows, spec), "new-leaves")
        leaves = cut(merge_leaves(self.leaves, fresh, spec), "leaves")
        if spec.absorb_root or spec.having or spec.cuboids:
            return IntervalCube(spec, cubing.from_leaves(leaves, spec, strategy, **options), leaves)
        parts = []
        old = self.data
        for i, x in enumerate(spec.dims):
            lead = F.col(FIXED).bitwiseAND(-F.col(FIXED)) == (1 << i)
            touched = fresh.select(F.col(x).alias("__v")).distinct()
            kept = old.where(lead).join(touched, F.col(x).eqNullSafe(F.col("__v")), "left_anti")
            unit = leaves.join(touched, F.col(x).eqNullSafe(F.col("__v")), "left_semi")
            # only intervals that begin with this dimension: star the earlier ones, keep those with this lead
            later = replace(spec, dims=spec.dims[i:], emit_apex=False)
            cubed = cubing.from_leaves(cut(unit.groupBy(*spec.dims[i:]).agg(*spec.merge_aggregates()), f"unit{i}"), later, strategy, **options)
            cubed = cubed.where(F.col(FIXED).bitwiseAND(F.lit(1).cast("long")) == 1)
            shifted = [F.call_function("shiftleft", F.col(m), F.lit(i)).alias(m) for m in (FIXED, IMPLIED)]
            blank = [F.lit(None).cast(leaves.schema[y].dataType).alias(y) for y in spec.dims[:i]]
            parts += [kept.select(*cubing.output_columns(spec)), cubed.select(*blank, *spec.dims[i:], *shifted, N, *(s.name for s in spec.states()))]
        if spec.emit_apex:
            parts.append(cubing.apex(leaves, spec, 0).select(*cubing.output_columns(spec)))
        return IntervalCube(spec, reduce(DataFrame.unionByName, parts), leaves)


def check_semantics(cube: IntervalCube) -> DataFrame:
    """Congruence of roll-up: pairs of intervals that roll up to each other, none if the partition keeps the order of cells."""
    edges = cube.lattice_edges().select("from_interval", "to_interval").where("from_interval <> to_interval").distinct()
    back = edges.select(F.col("to_interval").alias("from_interval"), F.col("from_interval").alias("to_interval"))
    return edges.intersect(back)


def aggregate(source: IntervalCube | DataFrame, by: tuple[str, ...], spec: CubeSpec | None = None, where: Column | str | None = None, filters: tuple[str, ...] = ()) -> DataFrame:
    """Answer a GROUP BY from a cube if there is one, else from the base table with the same measures."""
    if isinstance(source, IntervalCube):
        return source.query(by, where, filters)
    rows = source if where is None else source.where(where)
    return rows.groupBy(*by).agg(*spec.leaf_aggregates()).select(*by, N, *spec.finals())
