"""Joins that building and checking a cube needs, each with the strategy that its sizes ask for."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: A side is sent to all tasks only if its estimated size is known and at most this many bytes.
BROADCAST_BYTES = 32 << 20


def size_estimate(df: DataFrame) -> int:
    """The optimiser's estimate of a plan's size in bytes."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def small(df: DataFrame) -> DataFrame:
    """Marked for broadcast if it is proven small, else as it is."""
    return F.broadcast(df) if size_estimate(df) <= BROADCAST_BYTES else df


def star(fact: DataFrame, *dims: tuple[DataFrame, Column]) -> DataFrame:
    """A fact table with dimension tables: the fact is not shuffled for the small ones."""
    for dim, on in dims:
        fact = fact.join(small(dim), on)
    return fact


def inner(a: DataFrame, b: DataFrame, on, strategy: str | None = None) -> DataFrame:
    """strategy: merge, shuffle_hash, broadcast or the planner's choice."""
    return a.join(b.hint(strategy) if strategy else b, on)


def attach(df: DataFrame, dim: DataFrame, on) -> DataFrame:
    return df.join(dim, on, "left")


def compare(a: DataFrame, b: DataFrame, keys: list[str], values: list[str]) -> DataFrame:
    """Two tables side by side on null-safe keys, with which side a row is on."""
    left = a.select(F.struct(*keys).alias("key"), F.struct(*values).alias("left"))
    right = b.select(F.struct(*keys).alias("key"), F.struct(*values).alias("right"))
    return left.join(right, "key", "full").select("key.*", "left", "right")


def keep(a: DataFrame, b: DataFrame, on) -> DataFrame:
    return a.join(b, on, "left_semi")


def drop(a: DataFrame, b: DataFrame, on) -> DataFrame:
    return a.join(b, on, "left_anti")


def asof(events: DataFrame, states: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """Each event with the value of the last state of its key at or before it: one sort of the union, no theta join."""
    both = events.select("*", F.lit(None).cast(states.schema[value].dataType).alias(value), F.lit(1).alias("__event"))
    rest = [c for c in events.columns if c not in (key, at)]
    marks = states.select(F.col(key), F.col(at), F.col(value), *(F.lit(None).cast(events.schema[c].dataType).alias(c) for c in rest), F.lit(0).alias("__event"))
    w = W.partitionBy(key).orderBy(at, "__event").rowsBetween(W.unboundedPreceding, 0)
    return both.unionByName(marks).withColumn(value, F.last(value, ignorenulls=True).over(w)).where("__event = 1").drop("__event")


def range_lookup(df: DataFrame, column: str, limits: list[int], name: str) -> DataFrame:
    """How many of a short sorted list of limits are at most the column: an expression, no join."""
    return df.withColumn(name, F.size(F.filter(F.array(*map(F.lit, limits)), lambda t: t <= F.col(column))))


def within(a: DataFrame, b: DataFrame, key: str, at: str, seconds: int) -> DataFrame:
    """Pairs of rows of equal key whose times are at most `seconds` apart: an equi-join on time buckets, then the exact test."""
    slot = F.floor(F.unix_micros(F.col(at).cast("timestamp")) / (seconds * 1_000_000)).cast("long")
    left = a.withColumn("__slot", F.explode(F.array(slot - 1, slot, slot + 1)))
    right = b.select(*(F.col(c).alias(f"other_{c}") for c in b.columns), slot.alias("__other"))
    met = left.join(right, (F.col(key) == F.col(f"other_{key}")) & (F.col("__slot") == F.col("__other")))
    gap = F.abs(F.unix_micros(F.col(at).cast("timestamp")) - F.unix_micros(F.col(f"other_{at}").cast("timestamp")))
    return met.where(gap <= seconds * 1_000_000).drop("__slot", "__other")
