"""Predicates on dimension masks; all are built-in bit expressions inside whole-stage code."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from ..spec import CubeSpec

FIXED, IMPLIED, BOUND = "fixed_mask", "implied_mask", "bound_mask"


def _col(x: Column | str | int) -> Column:
    return F.lit(x).cast("long") if isinstance(x, int) else F.col(x) if isinstance(x, str) else x


def mask_subset(a: Column | str | int, b: Column | str | int) -> Column:
    """Every bit of a is in b."""
    return _col(a).bitwiseAND(F.bitwise_not(_col(b))) == 0


def cell_rank(mask: Column | str | int) -> Column:
    """How many dimensions a cell binds."""
    return F.bit_count(_col(mask))


def zero() -> Column:
    """The empty mask."""
    return F.lit(0).cast("long")


def bit_of(i: Column) -> Column:
    """The mask with the bit of an index."""
    return F.call_function("shiftleft", F.lit(1).cast("long"), i)


def has_bit(mask: Column | str | int, i: int) -> Column:
    return _col(mask).bitwiseAND(F.lit(1 << i).cast("long")) != 0


def lead_of(mask: Column | str) -> Column:
    """Index of the smallest dimension of a mask; null for the empty one."""
    m = _col(mask)
    lowest = m.bitwiseAND(-m)
    return F.when(m != 0, F.bit_count(lowest - 1))


def interval_cells_count(implied: Column | str = IMPLIED) -> Column:
    """Cells of an interval, exact also for many implied dimensions."""
    return F.pow(F.lit(2.0), F.bit_count(_col(implied))).cast("decimal(38,0)")


def spread_bits(k: Column, mask: Column, n: int) -> Column:
    """Put the low bits of k on the set bits of mask, one after another."""
    out, place = F.lit(0).cast("long"), F.lit(0)
    for i in range(n):
        bit = has_bit(mask, i)
        digit = F.getbit(k, place)
        out = out.bitwiseOR(F.when(bit & (digit == 1), F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")))
        place = place + bit.cast("int")
    return out


def when_bound(spec: CubeSpec, mask: Column | str, prefix: str = "") -> list[Column]:
    """The dimensions, null where the mask does not bind them."""
    return [F.when(has_bit(mask, i), F.col(f"{prefix}{x}")).alias(x) for i, x in enumerate(spec.dims)]


def register_sql(spark: SparkSession) -> None:
    """The mask predicates as temporary SQL functions."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION mask_subset(a BIGINT, b BIGINT) RETURNS BOOLEAN RETURN (a & ~b) = 0")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cell_rank(m BIGINT) RETURNS INT RETURN bit_count(m)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION in_interval(m BIGINT, f BIGINT, i BIGINT) RETURNS BOOLEAN RETURN (f & ~m) = 0 AND (m & ~(f | i)) = 0")
