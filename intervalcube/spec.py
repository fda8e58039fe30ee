"""What is cubed: dimensions in an order, measures with mergeable states, and limits."""

from __future__ import annotations

import random
from collections.abc import Callable, Sequence
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Masks are longs: one bit for each dimension.
MOST_DIMENSIONS = 62
N = "n_tuples"


@dataclass(frozen=True)
class State:
    """One column of a measure's mergeable state: how it begins at base rows, and how states merge."""

    name: str
    begin: Callable[[], Column]
    merge: str  # sum, min, max, bit_or, union (of distinct values), all (values), sketch

    def merged(self) -> Column:
        c = F.col(self.name)
        how = {"sum": F.sum, "min": F.min, "max": F.max, "bit_or": F.bit_or, "all": lambda x: F.flatten(F.collect_list(x)), "union": lambda x: F.array_distinct(F.flatten(F.collect_list(x))), "sketch": lambda x: F.hll_union_agg(x)}[self.merge]
        return how(c).alias(self.name)


@dataclass(frozen=True)
class Measure:
    """An aggregate: distributive (count, count_if, sum, min, max, any_value, bool_and, bool_or, bit_or, min_by, max_by), algebraic (avg,
    var_pop, stddev_pop, covar_pop), with a set state (distinct, approx_distinct) or holistic (percentile).

    `column` is a column of the base table, or None for a count of tuples; of count_if, bool_and and bool_or it is a condition in SQL. Sums of
    decimals and longs do not depend on the order of rows; cast doubles first where that matters. any_value is the least value, so that
    reruns agree. `by`: min_by and max_by give `column` where `by` is least or greatest (of ties the least or greatest value),
    covar_pop the covariance with it; rows in which it is null do not count. A percentile (the share `at` of the values lie below, between
    neighbours in proportion) carries all values of a cell's tuples in its state: for cells of bounded size.
    """

    kind: str
    column: str | None = None
    name: str = ""
    by: str | None = None
    at: float = 0.5

    def __post_init__(self):
        if self.kind not in {"count", "count_if", "sum", "min", "max", "any_value", "bool_and", "bool_or", "bit_or", "min_by", "max_by", "avg", "var_pop", "stddev_pop", "covar_pop", "distinct", "approx_distinct", "percentile"}:
            raise ValueError(f"no measure {self.kind}")
        if (self.by is not None) != (self.kind in ("min_by", "max_by", "covar_pop")):
            raise ValueError(f"{self.kind}: `by` is for min_by, max_by and covar_pop")
        if not self.name:
            object.__setattr__(self, "name", f"{self.kind}_{self.column}" if self.column else self.kind)

    def states(self) -> list[State]:
        x, a = self.column, self.name
        if self.kind == "count":
            return [State(a, lambda: F.count(F.col(x) if x else F.lit(1)), "sum")]
        if self.kind in ("sum", "min", "max"):
            return [State(a, lambda: {"sum": F.sum, "min": F.min, "max": F.max}[self.kind](x), self.kind)]
        if self.kind == "any_value":
            return [State(a, lambda: F.min(x), "min")]
        if self.kind == "count_if":
            return [State(a, lambda: F.count_if(F.expr(x)), "sum")]
        if self.kind in ("bool_and", "bool_or"):
            how = {"bool_and": "min", "bool_or": "max"}[self.kind]
            return [State(a, lambda: getattr(F, how)(F.expr(x).cast("boolean")), how)]
        if self.kind == "bit_or":
            return [State(a, lambda: F.bit_or(x), "bit_or")]
        if self.kind in ("min_by", "max_by"):
            how = self.kind[:3]
            return [State(f"{a}__pair", lambda: getattr(F, how)(F.when(F.col(self.by).isNotNull(), F.struct(F.col(self.by).alias("by"), F.col(x).alias("value")))), how)]
        if self.kind == "percentile":
            return [State(f"{a}__values", lambda: F.collect_list(F.col(x).cast("double")), "all")]
        if self.kind == "covar_pop":
            number = lambda c: F.col(c).cast("double")
            both = lambda v: F.when(F.col(x).isNotNull() & F.col(self.by).isNotNull(), v)
            parts = {"sum": lambda: F.sum(both(number(x))), "other": lambda: F.sum(both(number(self.by))), "product": lambda: F.sum(both(number(x) * number(self.by))), "count": lambda: F.count(both(F.lit(1)))}
            return [State(f"{a}__{k}", f, "sum") for k, f in parts.items()]
        if self.kind == "distinct":
            return [State(f"{a}__set", lambda: F.collect_set(x), "union")]
        if self.kind == "approx_distinct":
            return [State(f"{a}__sketch", lambda: F.hll_sketch_agg(x), "sketch")]
        out = [State(f"{a}__sum", lambda: F.sum(x), "sum"), State(f"{a}__count", lambda: F.count(x), "sum")]
        if self.kind != "avg":
            out.append(State(f"{a}__square", lambda: F.sum(F.col(x).cast("double") * F.col(x)), "sum"))
        return out

    def final(self) -> Column:
        a = self.name
        if self.kind in ("count", "count_if", "sum", "min", "max", "any_value", "bool_and", "bool_or", "bit_or"):
            return F.col(a)
        if self.kind in ("min_by", "max_by"):
            return F.col(f"{a}__pair.value").alias(a)
        if self.kind == "percentile":
            values = F.array_sort(f"{a}__values")
            place = (F.size(values) - 1) * F.lit(self.at)
            low, high = F.get(values, F.floor(place).cast("int")), F.get(values, F.ceil(place).cast("int"))
            return (low + (high - low) * (place - F.floor(place))).alias(a)
        if self.kind == "covar_pop":
            n = F.nullif(F.col(f"{a}__count"), F.lit(0))
            return (F.col(f"{a}__product") / n - F.col(f"{a}__sum") / n * (F.col(f"{a}__other") / n)).alias(a)
        if self.kind == "distinct":
            return F.size(f"{a}__set").cast("long").alias(a)
        if self.kind == "approx_distinct":
            return F.hll_sketch_estimate(f"{a}__sketch").alias(a)
        n = F.nullif(F.col(f"{a}__count"), F.lit(0))
        mean = F.col(f"{a}__sum") / n
        if self.kind == "avg":
            return mean.alias(a)
        variance = F.greatest(F.col(f"{a}__square") / n - mean * mean, F.lit(0.0))
        return (variance if self.kind == "var_pop" else F.sqrt(variance)).alias(a)


Order = str | Sequence[str] | tuple[str, int]


@dataclass(frozen=True)
class CubeSpec:
    """Dimensions, measures and limits of a cube.

    order: "given", "card_desc" (preferred: early values imply later ones), "card_asc", ("random", seed) or a list.
    absorb_root: values that all tuples share are IMPLIED in every row, the apex included.
    min_support: cells of fewer tuples are left out. having: further condition on an interval's row, by column
    names; with having_prunes it must hold for a cell whenever it holds for a more specific one.
    cuboids: only intervals that meet one of these sets of dimensions. max_dims: at most so many FIXED ones.
    """

    dims: tuple[str, ...]
    measures: tuple[Measure, ...] = ()
    order: Order = "card_desc"
    absorb_root: bool = False
    emit_apex: bool = True
    min_support: int = 1
    having: str | None = None
    having_prunes: bool = False
    cuboids: tuple[tuple[str, ...], ...] | None = None
    max_dims: int | None = None
    resolved: bool = field(default=False, compare=False)

    def __post_init__(self):
        object.__setattr__(self, "dims", tuple(self.dims))
        object.__setattr__(self, "measures", tuple(self.measures))
        if not 1 <= len(self.dims) <= MOST_DIMENSIONS:
            raise ValueError(f"1 to {MOST_DIMENSIONS} dimensions")
        names = [*self.dims, N, *(s.name for s in self.states())]
        if len({x.lower() for x in names}) != len(names):
            raise ValueError(f"names clash: {names}")

    @property
    def n(self) -> int:
        return len(self.dims)

    def states(self) -> list[State]:
        return [s for m in self.measures for s in m.states()]

    def mask(self, names: Sequence[str]) -> int:
        return sum(1 << self.dims.index(x) for x in set(names))

    def cuboid_masks(self) -> list[int] | None:
        return None if self.cuboids is None else sorted({self.mask(c) for c in self.cuboids})

    def check(self, df: DataFrame) -> None:
        for x in self.dims:
            kind = df.schema[x].dataType
            if isinstance(kind, (T.ArrayType, T.MapType, T.StructType)):
                raise TypeError(f"dimension {x} is nested ({kind.simpleString()}): extract or explode it first")

    def resolve(self, df: DataFrame) -> CubeSpec:
        """Put the dimensions in their order; one pass for the cardinalities if the order needs them, ties as given."""
        if self.resolved:
            return self
        self.check(df)
        dims = list(self.dims)
        if self.order in ("card_desc", "card_asc"):
            found = cardinalities(df, self.dims)
            dims.sort(key=lambda x: -found[x])
            if self.order == "card_asc":
                dims = dims[::-1]
        elif isinstance(self.order, (list, tuple)) and len(self.order) == 2 and self.order[0] == "random" and isinstance(self.order[1], int):
            random.Random(self.order[1]).shuffle(dims)
        elif self.order != "given":
            if sorted(self.order) != sorted(dims):
                raise ValueError("the order must list the dimensions")
            dims = list(self.order)
        return replace(self, dims=tuple(dims), order="given", resolved=True)

    def leaf_aggregates(self) -> list[Column]:
        return [F.count(F.lit(1)).alias(N), *(s.begin().alias(s.name) for s in self.states())]

    def merge_aggregates(self) -> list[Column]:
        return [F.sum(N).alias(N), *(s.merged() for s in self.states())]

    def finals(self) -> list[Column]:
        return [m.final() for m in self.measures]


def cardinalities(df: DataFrame, dims: Sequence[str], exact: bool = False) -> dict[str, int]:
    """Distinct values of each dimension, null counted as one. Sketches by default: one pass, no shuffle of values."""
    if exact:
        return {x: df.select(x).distinct().count() for x in dims}
    counts = [F.approx_count_distinct(x, 0.02).alias(f"c{i}") for i, x in enumerate(dims)]
    nulls = [F.max(F.col(x).isNull().cast("int")).alias(f"z{i}") for i, x in enumerate(dims)]
    row = df.agg(*counts, *nulls).first()
    return {x: row[f"c{i}"] + (row[f"z{i}"] or 0) for i, x in enumerate(dims)}
