"""Implication cubing: the interval cube of a table, by several strategies that give the same rows.

Rounds work on a frontier of open nodes at once. A frontier row is one distinct leaf inside one node:
fixed_mask, implied_mask, last (the node's last FIXED dimension), the dimensions that are bound or still to come,
and the states. A round
- expands each row by each dimension behind `last` that is not bound, which stars the dimensions skipped;
- collapses equal rows: the trie reduction of all nodes at once, and the only aggregation of states;
- closes nodes: a dimension that has one value in the node and lies behind its last FIXED one is IMPLIED;
- emits one interval for each node and goes on with nodes of several leaves.
It takes as many rounds as there are dimensions at most, and the frontier shrinks as nodes come to one leaf.

declarative: the full cube, then a test of each cell against its prefixes; exponential, the ground truth.
relational: rounds in DataFrame operators; no node needs to fit anywhere.
local: one Python trie in one task.
hybrid: relational rounds until a node has `local_rows` leaves or fewer, then rounds in numpy within tasks that
hold many small nodes each. A table whose leaves a task could hold is dealt to tasks at once (`dealt`), without rounds,
where no limit prunes.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.masks import FIXED, IMPLIED, bit_of, has_bit, zero
from ..sources.storage import cut
from ..spec import N, CubeSpec
from . import dealt, rounds_local
from .leaves import build_leaves, constancy, constants, reduction_chain

STRATEGIES = ("hybrid", "relational", "local", "declarative")
#: Leaves of a node up to which it is finished within a task.
LOCAL_ROWS = 50_000


def output_columns(spec: CubeSpec) -> list[str]:
    return [*spec.dims, FIXED, IMPLIED, N, *(s.name for s in spec.states())]


def interval_cube(df: DataFrame, spec: CubeSpec, strategy: str = "hybrid", local_rows: int = LOCAL_ROWS, states: bool = False, waves: bool = False) -> DataFrame:
    """The interval cube: dimensions, fixed_mask, implied_mask, n_tuples and measures (or their states).

    waves: one first dimension after the other, each on leaves reduced by those before. A wave's shuffle is one copy of its
    leaves and it can be repeated alone; without waves the first round's shuffle is a copy for each dimension.
    An empty table has an empty cube.
    """
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy must be one of {STRATEGIES}")
    spec = spec.resolve(df)
    if strategy == "declarative":
        cube = declarative(df, spec)
    else:
        cube = from_leaves(cut(build_leaves(df, spec), "leaves"), spec, strategy, local_rows, waves)
    cube = cube if spec.having is None else cube.where(spec.having)
    return cube if states else finished(cube, spec)


def finished(cube: DataFrame, spec: CubeSpec) -> DataFrame:
    return cube.select(*spec.dims, FIXED, IMPLIED, N, *spec.finals())


def from_leaves(leaves: DataFrame, spec: CubeSpec, strategy: str = "hybrid", local_rows: int = LOCAL_ROWS, waves: bool = False) -> DataFrame:
    if strategy != "relational" and not rounds_local.supports(leaves, spec):
        strategy = "relational"
    root, m = constants(leaves, spec)
    if not m:
        return leaves.select(*spec.dims, zero().alias(FIXED), zero().alias(IMPLIED), N, *(s.name for s in spec.states())).limit(0)
    if not spec.absorb_root:
        root = 0
    parts = [apex(leaves, spec, root)] if spec.emit_apex else []
    if strategy == "local":
        parts.append(_in_one_task(leaves, spec, root))
    elif strategy == "hybrid" and not waves and LOCAL_ROWS <= local_rows < m <= dealt.MOST_LEAVES and dealt.supports(spec):
        parts.append(dealt.intervals(leaves, spec, m))
    elif waves and not root:
        for i, part in enumerate(reduction_chain(leaves, spec, "wave")):
            blank = [F.lit(None).cast(leaves.schema[x].dataType).alias(x) for x in spec.dims[:i]]
            parts += rounds(part.select(*blank, *spec.dims[i:], *_states(spec)), spec, root, m, local_rows if strategy == "hybrid" else 0, first=i)
    else:
        parts += rounds(leaves, spec, root, m, local_rows if strategy == "hybrid" else 0)
    out = parts[0] if parts else leaves.limit(0)
    for part in parts[1:]:
        out = out.unionByName(part)
    return out.select(*output_columns(spec))


def apex(leaves: DataFrame, spec: CubeSpec, root: int) -> DataFrame:
    """The interval of the cell that binds nothing; below min_support it has no row, like all others."""
    bound = [(F.first(x) if root >> i & 1 else F.lit(None).cast(leaves.schema[x].dataType)).alias(x) for i, x in enumerate(spec.dims)]
    row = leaves.agg(*bound, *spec.merge_aggregates()).where(F.col(N) >= spec.min_support)
    row = row.withColumn(FIXED, zero()).withColumn(IMPLIED, F.lit(root).cast("long"))
    wanted = spec.cuboid_masks()
    return row if wanted is None or any(not m & ~root for m in wanted) else row.limit(0)


def _states(spec: CubeSpec) -> list[str]:
    return [N, *(s.name for s in spec.states())]


def rounds(leaves: DataFrame, spec: CubeSpec, root: int, m: int, local_rows: int, first: int | None = None) -> list[DataFrame]:
    """Emitted intervals, as one DataFrame for each round (and one for each round's nodes finished in tasks).

    first: only intervals whose first FIXED dimension is this one.
    """
    out = []
    frontier = leaves.select(F.lit(0).cast("long").alias(FIXED), F.lit(root).cast("long").alias(IMPLIED), F.lit(-1).alias("last"), *spec.dims, *_states(spec))
    if m <= local_rows and first is None:
        return [_in_buckets(frontier.withColumn("node", F.lit(0).cast("long")), spec, m, local_rows)]
    for depth in range(spec.n):
        if spec.max_dims is not None and depth >= spec.max_dims:
            break
        wider = expand(frontier, spec)
        wider = wider.where(F.col("last") == first) if first is not None and not depth else wider
        rows = cut(collapse(wider, spec), f"round{depth}")
        nodes = cut(close(rows, spec), f"nodes{depth}")
        out.append(emit(nodes, spec))
        facts = nodes.agg(F.count_if((F.col("leaves") > 1) & (F.col("leaves") > local_rows)).alias("large"), F.coalesce(F.sum(F.when((F.col("leaves") > 1) & (F.col("leaves") <= local_rows), F.col("leaves"))), F.lit(0)).alias("small")).first()
        if not facts["large"] and not facts["small"]:
            break
        again = next_frontier(rows, nodes, spec)
        if facts["small"]:
            out.append(_in_buckets(again.where(F.col("leaves") <= local_rows), spec, facts["small"], local_rows))
        if not facts["large"]:
            break
        frontier = again.where(F.col("leaves") > local_rows).drop("leaves", "node")
    return out


def expand(frontier: DataFrame, spec: CubeSpec) -> DataFrame:
    """One row for each dimension that can be the next FIXED one: a generate, no shuffle."""
    options = F.array(*(F.when((F.col("last") < i) & ~has_bit(IMPLIED, i), F.lit(i)) for i in range(spec.n)))
    rows = frontier.withColumn("lead", F.explode(F.array_compact(options)))
    bit = bit_of(F.col("lead"))
    bound = F.col(FIXED).bitwiseOR(F.col(IMPLIED))
    dims = [F.when((F.col("lead") <= i) | (bound.bitwiseAND(F.lit(1 << i).cast("long")) != 0), F.col(x)).alias(x) for i, x in enumerate(spec.dims)]
    rows = rows.select(F.col(FIXED).bitwiseOR(bit).alias(FIXED), IMPLIED, F.col("lead").alias("last"), *dims, *_states(spec))
    wanted = spec.cuboid_masks()
    if wanted is not None:  # some cuboid asked for must still be below
        rows = rows.where(_any(F.lit(w).cast("long").bitwiseAND(F.col(FIXED)) == F.col(FIXED) for w in wanted))
    return rows


def _any(conditions: Iterator[Column]) -> Column:
    out = F.lit(False)
    for c in conditions:
        out = out | c
    return out


def collapse(rows: DataFrame, spec: CubeSpec) -> DataFrame:
    return rows.groupBy(FIXED, IMPLIED, "last", *spec.dims).agg(*spec.merge_aggregates())


def node_key(spec: CubeSpec) -> Column:
    """What tells nodes apart: the FIXED dimensions and their values."""
    return F.struct(F.col(FIXED), *(F.when(has_bit(FIXED, i), F.col(x)).alias(f"v{i}") for i, x in enumerate(spec.dims)))


def close(rows: DataFrame, spec: CubeSpec) -> DataFrame:
    """One row for each node, with the dimensions that its leaves have in common."""
    const = [c.alias(f"const{i}") for i, c in enumerate(constancy(spec))]
    dims = [F.first(x).alias(x) for x in spec.dims]
    nodes = rows.groupBy(node_key(spec).alias("key")).agg(F.first(IMPLIED).alias("before"), F.first("last").alias("last"), F.count(F.lit(1)).alias("leaves"), *const, *dims, *spec.merge_aggregates())
    more = zero()
    for i in range(spec.n):
        more = more.bitwiseOR(F.when((F.col("last") < i) & F.col(f"const{i}"), F.lit(1 << i).cast("long")).otherwise(zero()))
    nodes = nodes.withColumn(IMPLIED, F.col("before").bitwiseOR(more)).withColumn(FIXED, F.col(f"key.{FIXED}"))
    bound = F.col(FIXED).bitwiseOR(F.col(IMPLIED))
    dims = [F.when(bound.bitwiseAND(F.lit(1 << i).cast("long")) != 0, F.col(x)).alias(x) for i, x in enumerate(spec.dims)]
    nodes = nodes.select("key", FIXED, IMPLIED, "last", "leaves", *dims, *_states(spec)).where(F.col(N) >= spec.min_support)
    return nodes.where(spec.having) if spec.having and spec.having_prunes else nodes


def emit(nodes: DataFrame, spec: CubeSpec) -> DataFrame:
    wanted = spec.cuboid_masks()
    if wanted is not None:
        bound = F.col(FIXED).bitwiseOR(F.col(IMPLIED))
        nodes = nodes.where(_any((F.lit(w).cast("long").bitwiseAND(F.col(FIXED)) == F.col(FIXED)) & (F.lit(w).cast("long").bitwiseAND(F.bitwise_not(bound)) == 0) for w in wanted))
    return nodes.select(*output_columns(spec))


def next_frontier(rows: DataFrame, nodes: DataFrame, spec: CubeSpec) -> DataFrame:
    """Leaves of nodes that have several, with what the node implies. Large nodes are split by adaptive execution."""
    open_nodes = nodes.where("leaves > 1").select("key", F.col(IMPLIED).alias("now"), "leaves", F.xxhash64("key").alias("node"))
    met = rows.withColumn("key", node_key(spec)).join(open_nodes, "key")
    return met.select(FIXED, F.col("now").alias(IMPLIED), "last", *spec.dims, *_states(spec), "leaves", "node")


def _in_buckets(frontier: DataFrame, spec: CubeSpec, total: int, local_rows: int) -> DataFrame:
    """Finish whole nodes within tasks; a bucket has about `local_rows` leaves of several nodes, and never part of one."""
    n = max(1, math.ceil(total / local_rows), min(total // 500, frontier.sparkSession.sparkContext.defaultParallelism))
    schema = T.StructType([*(frontier.schema[x] for x in spec.dims), T.StructField(FIXED, T.LongType()), T.StructField(IMPLIED, T.LongType()), *(frontier.schema[x] for x in _states(spec))])

    expanded = "leaves" not in frontier.columns and total <= local_rows and n > 1

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in rounds_local.finish(pa.Table.from_batches(list(batches)), spec, expanded):
            yield from part.to_batches()

    if expanded:
        # one small table: its units, a first FIXED dimension and value each, are independent of one another
        rows = collapse(expand(frontier.drop("node"), spec), spec)
        bucket = F.pmod(F.xxhash64(node_key(spec)), F.lit(n))
        return rows.withColumn("bucket", bucket).groupBy("bucket").applyInArrow(finish, schema)
    return frontier.withColumn("bucket", F.pmod(F.col("node"), F.lit(n))).groupBy("bucket").applyInArrow(finish, schema)


def _in_one_task(leaves: DataFrame, spec: CubeSpec, root: int) -> DataFrame:
    from . import trie_local

    schema = T.StructType([*(leaves.schema[x] for x in spec.dims), T.StructField(FIXED, T.LongType()), T.StructField(IMPLIED, T.LongType()), *(leaves.schema[x] for x in _states(spec))])
    return leaves.withColumn("__one", F.lit(0)).groupBy("__one").applyInArrow(lambda part: trie_local.cube_table(part, spec, root, schema.names), schema)


def declarative(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """All cells with the constancy of each dimension; a cell begins an interval if none of its bound dimensions is
    constant in the group of the bound ones before it, and implies the unbound ones that are."""
    leaves = cut(build_leaves(df, spec), "leaves")
    copies = leaves.select(*(F.col(x).alias(f"c{i}") for i, x in enumerate(spec.dims)), *leaves.columns)
    const = [(((F.count(f"c{i}") == F.count(F.lit(1))) & (F.min(f"c{i}") == F.max(f"c{i}"))) | (F.count(f"c{i}") == 0)).alias(f"k{i}") for i in range(spec.n)]
    free = zero()
    for i, x in enumerate(spec.dims):
        free = free.bitwiseOR(F.shiftleft(F.grouping(x).cast("long"), i))
    full = (1 << spec.n) - 1
    cells = copies.cube(*spec.dims).agg(F.bitwise_not(free).bitwiseAND(F.lit(full).cast("long")).alias("mask"), *const, *(F.min(f"c{i}").alias(f"m{i}") for i in range(spec.n)), *spec.merge_aggregates())
    cells = cut(cells, "cells")
    out = cells.select("mask", *spec.dims, *_states(spec))
    first = 0 if spec.absorb_root else 1
    for i in range(first, spec.n):
        least = -1 if spec.absorb_root else 0
        p = cells.where((F.col("mask") > least) & (F.col("mask") < (1 << i)) & F.col(f"k{i}")).select(F.col("mask").alias("pm"), *(F.col(x).alias(f"p{j}") for j, x in enumerate(spec.dims[:i])), F.lit(True).alias(f"hit{i}"), F.col(f"m{i}").alias(f"val{i}"))
        on = F.col("mask").bitwiseAND(F.lit((1 << i) - 1).cast("long")) == F.col("pm")
        for j, x in enumerate(spec.dims[:i]):
            on &= F.when(has_bit("mask", j), F.col(x)).eqNullSafe(F.col(f"p{j}"))
        out = out.join(p, on, "left").drop("pm", *(f"p{j}" for j in range(i)))
    for i in range(first, spec.n):
        out = out.where(~(has_bit("mask", i) & F.coalesce(f"hit{i}", F.lit(False))))
    implied, dims = zero(), []
    for i, x in enumerate(spec.dims):
        if i < first:
            dims.append(F.col(x))
            continue
        is_implied = ~has_bit("mask", i) & F.coalesce(f"hit{i}", F.lit(False))
        implied = implied.bitwiseOR(F.when(is_implied, F.lit(1 << i).cast("long")).otherwise(zero()))
        dims.append(F.when(is_implied, F.col(f"val{i}")).otherwise(F.col(x)).alias(x))
    out = out.select(*dims, F.col("mask").alias(FIXED), implied.alias(IMPLIED), *_states(spec)).where(F.col(N) >= spec.min_support)
    if not spec.emit_apex:
        out = out.where(F.col(FIXED) != 0)
    if spec.max_dims is not None:
        out = out.where(F.bit_count(FIXED) <= spec.max_dims)
    return emit(out, spec)
