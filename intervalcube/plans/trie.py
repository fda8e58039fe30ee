"""The implication trie as a node table: one rollup, one fan-out count, and what follows from them.

A node row has the dimensions of the node's key and its ancestors' (null where there is no value yet), key_mask, lead (index of
the dimension on which it differs from its siblings), the states, and leaves.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.masks import BOUND, FIXED, IMPLIED, has_bit, zero
from ..spec import N, CubeSpec
from .leaves import build_leaves



def _depth(spec: CubeSpec) -> Column:
    out = F.lit(0)
    for x in spec.dims:
        out = out + (1 - F.grouping(x).cast("int"))
    return out


def _prefixes(leaves: DataFrame, spec: CubeSpec) -> DataFrame:
    """All prefixes with the constancy and value of every dimension, one rollup of the leaves."""
    copies = leaves.select(*(F.col(x).alias(f"c{i}") for i, x in enumerate(spec.dims)), *leaves.columns)
    const = [((F.grouping(x) == 0) | ((F.count(f"c{i}") == F.count(F.lit(1))) & (F.min(f"c{i}") == F.max(f"c{i}"))) | (F.count(f"c{i}") == 0)).alias(f"k{i}") for i, x in enumerate(spec.dims)]
    values = [F.min(f"c{i}").alias(f"m{i}") for i in range(spec.n)]
    return copies.rollup(*spec.dims).agg(_depth(spec).alias("depth"), *const, *values, F.count(F.lit(1)).alias("leaves"), *spec.merge_aggregates()).where("depth > 0")


def trie_nodes(leaves: DataFrame, spec: CubeSpec) -> DataFrame:
    """A prefix is a node if it is of length one or its parent prefix has several children."""
    pre = _prefixes(leaves, spec)
    parent = [F.when(F.col("depth") > i + 1, F.col(x)) for i, x in enumerate(spec.dims)]
    fan = pre.withColumn("siblings", F.count(F.lit(1)).over(W.partitionBy("depth", *parent)))
    key = zero()
    for i in range(spec.n):
        key = key.bitwiseOR(F.when(F.col(f"k{i}"), F.lit(1 << i).cast("long")).otherwise(zero()))
    dims = [F.when(F.col(f"k{i}"), F.col(f"m{i}")).alias(x) for i, x in enumerate(spec.dims)]
    return fan.where("depth = 1 or siblings > 1").select(*dims, key.alias("key_mask"), (F.col("depth") - 1).cast("int").alias("lead"), "leaves", N, *(s.name for s in spec.states()))


def prefix_nodes(leaves: DataFrame, spec: CubeSpec) -> DataFrame:
    """The prefix tree's nodes: one for each distinct prefix."""
    rows = leaves.rollup(*spec.dims).agg(_depth(spec).alias("depth"), *spec.merge_aggregates())
    return rows.where("depth > 0").select(*spec.dims, "depth", N, *(s.name for s in spec.states()))


def trie_stats(nodes: DataFrame, spec: CubeSpec) -> DataFrame:
    """One row: leaves, interior nodes, bound T - 1, mean fan-out and the mean form of the bound, depth's bound."""
    one = nodes.agg(F.count(F.lit(1)).alias("nodes"), F.count_if(F.col("leaves") == 1).alias("leaf_nodes"))
    tall = one.withColumn("interior", F.col("nodes") - F.col("leaf_nodes"))
    # nodes are children of the root or of interior nodes
    tall = tall.withColumn("mean_fan_out", F.col("nodes") / (F.col("interior") + 1))
    return tall.select(F.col("nodes").cast("long").alias("nodes"), F.col("leaf_nodes").cast("long").alias("leaves"), F.col("interior").cast("long").alias("interior"), (F.col("leaf_nodes") - 1).cast("long").alias("interior_bound"), F.round("mean_fan_out", 6).alias("mean_fan_out"), F.round((F.col("leaf_nodes") - 1) / F.greatest(F.col("mean_fan_out") - 1, F.lit(1e-9)), 3).alias("mean_bound"), F.lit(spec.n).alias("depth_bound"))


def node_path(nodes: DataFrame, spec: CubeSpec) -> DataFrame:
    """Each node with its leads' mask: a dimension leads somewhere above it if some ancestor-or-self node has it as lead.

    An ancestor is a node with a smaller lead whose key is part of this node's; found by an equi-join on
    the values of each shorter prefix of leads, dimension by dimension.
    """
    out = nodes.withColumn("lead_mask", F.call_function("shiftleft", F.lit(1).cast("long"), F.col("lead")))
    for i, _ in enumerate(spec.dims[:-1]):
        up = nodes.where(F.col("lead") == i).select(F.col("key_mask").alias("up_mask"), *(F.col(x).alias(f"u{j}") for j, x in enumerate(spec.dims[: i + 1])), F.lit(1).alias(f"has{i}"))
        up = up.select(*(f"u{j}" for j in range(i + 1)), f"has{i}").distinct()
        on = F.lit(True)
        for j, x in enumerate(spec.dims[: i + 1]):
            on &= F.col(x).eqNullSafe(F.col(f"u{j}"))
        deep = (F.col("lead") > i) & F.coalesce(F.col(f"has{i}") == 1, F.lit(False))
        out = out.join(up, on, "left").drop(*(f"u{j}" for j in range(i + 1)))
        out = out.withColumn("lead_mask", F.col("lead_mask").bitwiseOR(F.when(deep, F.lit(1 << i).cast("long")).otherwise(zero()))).drop(f"has{i}")
    return out


def node_intervals(nodes: DataFrame, spec: CubeSpec) -> DataFrame:
    """The interval that each node stands for: its leads are FIXED, the rest of its path's keys IMPLIED."""
    found = node_path(nodes, spec)
    return found.select(*spec.dims, F.col("lead_mask").alias(FIXED), F.col("key_mask").bitwiseAND(F.bitwise_not(F.col("lead_mask"))).alias(IMPLIED), N, *(s.name for s in spec.states()))


def implications(nodes: DataFrame, spec: CubeSpec) -> DataFrame:
    """Which values imply which: of each node with implied values, (given, implied) as maps of dimension names to texts, and its tuples."""
    rows = node_intervals(nodes, spec).where(F.col(IMPLIED) != 0)
    pick = lambda mask: F.map_from_entries(F.array_compact(F.array(*(F.when(has_bit(mask, i), F.struct(F.lit(x), F.col(x).cast("string"))) for i, x in enumerate(spec.dims)))))
    return rows.select(pick(FIXED).alias("given"), pick(IMPLIED).alias("implied"), FIXED, IMPLIED, N)


def implies(df: DataFrame, given: dict, target: str) -> DataFrame:
    """One row: do tuples with the given values all have one value of `target`, and which? No tuples imply nothing."""
    rows = df
    for x, v in given.items():
        rows = rows.where(F.col(x).eqNullSafe(F.lit(v)))
    n = F.count(F.lit(1))
    one = (n > 0) & (((F.count(target) == n) & (F.min(target) == F.max(target))) | (F.count(target) == 0))
    return rows.agg(one.alias("implied"), F.min(target).cast("string").alias("value"), n.alias("tuples"))


def dependencies(df: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """(determinant, dependent): every value of one dimension implies one value of the other, in the whole table.

    One pass over the leaf table, a row for each dimension and value: grouped once, whatever the number of pairs.
    """
    values = F.array(*(F.col(x).cast("string") for x in dims))
    rows = df.select(*dims).distinct().select(values.alias("t"), F.posexplode(values).alias("a", "v"))
    per_value = rows.groupBy("a", "v").agg(*(((F.count(F.col("t")[b]) == F.count(F.lit(1))) & (F.min(F.col("t")[b]) == F.max(F.col("t")[b])) | (F.count(F.col("t")[b]) == 0)).alias(f"k{b}") for b in range(len(dims))))
    whole = per_value.groupBy("a").agg(*(F.bool_and(f"k{b}").alias(f"k{b}") for b in range(len(dims))))
    names = F.array(*map(F.lit, dims))
    flat = whole.select("a", F.posexplode(F.array(*(F.col(f"k{b}") for b in range(len(dims))))).alias("b", "yes")).where("yes and a <> b")
    return flat.select(F.element_at(names, F.col("a") + 1).alias("determinant"), F.element_at(names, F.col("b") + 1).alias("dependent"))


def validate_trie(nodes: DataFrame, leaves: DataFrame, spec: CubeSpec) -> DataFrame:
    """(property, violations): leaves are the distinct tuples, siblings have distinct leads' values, keys grow along paths, depth and fan-out bounds."""
    count = lambda name, df: df.agg(F.lit(name).alias("property"), F.count(F.lit(1)).cast("long").alias("violations"))
    every = (1 << spec.n) - 1
    tuples = nodes.where(F.col("key_mask") == every).select(*spec.dims)
    found = node_path(nodes, spec)
    same_lead = found.groupBy("lead_mask", *(F.when(has_bit("lead_mask", i), F.col(x)).alias(f"v{i}") for i, x in enumerate(spec.dims))).count().where("count > 1")
    lost = found.where(F.col("lead_mask").bitwiseAND(F.bitwise_not(F.col("key_mask"))) != 0)
    deep = found.where(F.bit_count("lead_mask") > spec.n)
    narrow = nodes.where((F.col("leaves") > 1) & (F.col("key_mask") == every))
    parts = [count("leaves are the distinct tuples", leaves.select(*spec.dims).exceptAll(tuples).unionByName(tuples.exceptAll(leaves.select(*spec.dims)))), count("siblings differ on the lead", same_lead), count("leads belong to the key", lost), count("depth", deep), count("interior nodes have several children", narrow)]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def same_trie(a: DataFrame, b: DataFrame) -> bool:
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def nodes_of(df: DataFrame, spec: CubeSpec) -> DataFrame:
    return trie_nodes(build_leaves(df, spec), spec)


__all__ = ["BOUND", "dependencies", "implications", "implies", "node_intervals", "node_path", "nodes_of", "prefix_nodes", "same_trie", "trie_nodes", "trie_stats", "validate_trie"]
