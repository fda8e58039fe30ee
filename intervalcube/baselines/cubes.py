"""Related cube methods: what implication cubing is compared with, and what it must agree with.

Each class of method by what it compresses: full, bottom-up and level-wise cubes neither the input nor the output;
prefix and star trees the input; condensed and quotient cubes and coalesced trees the output; implication cubing both.
"""

from __future__ import annotations

import hashlib
from dataclasses import replace
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.masks import BOUND, FIXED, IMPLIED, bit_of, has_bit, zero
from ..plans.leaves import build_leaves, constancy, reduction_chain
from ..sources.storage import cut
from ..spec import N, CubeSpec

#: Fixed table: method -> (compresses the input, compresses the output).
COMPRESSES = {
    "full": (False, False), "bottom_up": (False, False), "level_wise": (False, False), "prefix_tree": (True, False), "star_tree": (True, False),
    "condensed": (False, True), "quotient": (False, True), "coalesced_tree": (False, True), "implication": (True, True),
}


#: Dimensions up to which every cuboid gets a plan of its own.
LATTICE_DIMS = 10
#: Leaves up to which a full cube is one aggregation of all expanded rows.
SMALL_LEAVES = 200_000
#: Expanded rows that a task of a larger cube is made for, and most that one value may have there.
TASK_ROWS, VALUE_ROWS = 1_000_000, 4_000_000


def _cols(spec: CubeSpec) -> list[str]:
    return [*spec.dims, BOUND, N, *(s.name for s in spec.states())]


def _final(df: DataFrame, spec: CubeSpec) -> DataFrame:
    return df.select(*spec.dims, BOUND, N, *spec.finals())


def _states(spec: CubeSpec) -> list[str]:
    return [N, *(s.name for s in spec.states())]


def _grouping_mask(spec: CubeSpec) -> Column:
    out = zero()
    for i, x in enumerate(spec.dims):
        out = out.bitwiseOR(F.shiftleft((1 - F.grouping(x)).cast("long"), i))
    return out


# ---------------------------------------------------------------- full cube


def full_cube(df: DataFrame, spec: CubeSpec, method: str = "cube") -> DataFrame:
    """All cells. "cube": every leaf expanded to every cuboid. "lattice": each cuboid from its smallest parent."""
    spec = spec.resolve(df)
    if method == "cube":
        return _final(_expanded_cube(cut(build_leaves(df, spec), "leaves"), spec).where(F.col(N) >= spec.min_support), spec)
    return _final(lattice_cube(build_leaves(df, spec), spec).where(F.col(N) >= spec.min_support), spec)


def _expanded_cube(leaves: DataFrame, spec: CubeSpec) -> DataFrame:
    """Few leaves: Spark's own cube. Many: for each dimension the cuboids that bind it and none before it, from leaves without those before.

    Leaves are dealt by that dimension's values before they are expanded, and cells are summed where they are: only leaves are
    shuffled, never the 2^n times as many expanded rows. A value of too many leaves for that has its expanded rows shuffled by cell.
    """
    if leaves.count() <= SMALL_LEAVES:
        return leaves.cube(*spec.dims).agg(_grouping_mask(spec).alias(BOUND), *spec.merge_aggregates())
    parts = []
    for i, part in enumerate(reduction_chain(leaves, spec, "full")):
        x, free = spec.dims[i], spec.n - i - 1
        facts = part.groupBy(x).count().agg(F.max("count").alias("most"), F.sum("count").alias("all")).first()
        dealt = facts["most"] << free <= VALUE_ROWS
        dealt = part.repartition(max(1, -(-(facts["all"] << free) // TASK_ROWS)), x) if dealt else part
        above = F.explode(F.sequence(F.lit(0).cast("long"), F.lit((1 << free) - 1).cast("long")))
        rows = dealt.withColumn(BOUND, above).withColumn(BOUND, F.shiftleft(BOUND, i + 1).bitwiseOR(F.lit(1 << i).cast("long")))
        dims = [F.when(has_bit(BOUND, j), F.col(y)).alias(y) for j, y in enumerate(spec.dims) if j > i]
        cells = rows.select(x, *dims, BOUND, *_states(spec)).groupBy(x, *spec.dims[i + 1 :], BOUND).agg(*spec.merge_aggregates())
        blank = [F.lit(None).cast(leaves.schema[y].dataType).alias(y) for y in spec.dims[:i]]
        parts.append(cells.select(*blank, *spec.dims[i:], BOUND, *_states(spec)))
    parts.append(part.agg(*spec.merge_aggregates()).select(*(F.lit(None).cast(leaves.schema[y].dataType).alias(y) for y in spec.dims), zero().alias(BOUND), *_states(spec)))
    return reduce(DataFrame.unionByName, parts).select(*_cols(spec))


def lattice_cube(leaves: DataFrame, spec: CubeSpec) -> DataFrame:
    """Cuboids level by level, each merged from the one computed cuboid with one dimension more that has the fewest rows.

    Each cuboid is a plan of its own, so the dimensions are limited.
    """
    if spec.n > LATTICE_DIMS:
        raise ValueError(f"2^{spec.n} cuboids are too many plans: use the interval cube, or full_cube with method 'cube'")
    every = (1 << spec.n) - 1
    held = {every: cut(leaves, "cuboid-all")}
    size = {every: held[every].count()}
    for rank in range(spec.n - 1, -1, -1):
        masks = [m for m in range(every + 1) if m.bit_count() == rank]
        made = []
        for m in masks:
            parent = min((m | 1 << i for i in range(spec.n) if not m >> i & 1), key=lambda p: size[p])
            names = [x for i, x in enumerate(spec.dims) if m >> i & 1]
            agg = held[parent].groupBy(*names).agg(*spec.merge_aggregates())
            blank = [F.col(x) if m >> i & 1 else F.lit(None).cast(leaves.schema[x].dataType).alias(x) for i, x in enumerate(spec.dims)]
            made.append(agg.select(*blank, *_states(spec), F.lit(m).cast("long").alias(BOUND)))
        level = cut(reduce(DataFrame.unionByName, made), f"level{rank}")  # one job and one table for a level
        counts = {r[BOUND]: r["count"] for r in level.groupBy(BOUND).count().collect()}  # a row for each cuboid
        for m in masks:
            held[m], size[m] = level.where(F.col(BOUND) == m).drop(BOUND), counts.get(m, 0)
        held[rank, "level"] = level
    parts = [held[every].withColumn(BOUND, F.lit(every).cast("long"))] + [held[r, "level"] for r in range(spec.n - 1, -1, -1)]
    return reduce(DataFrame.unionByName, parts).where(F.col(N) > 0).select(*_cols(spec))


# ---------------------------------------------------------------- bottom-up and level-wise


def bottom_up_cube(df: DataFrame, spec: CubeSpec, collapse_duplicates: bool = False, counters: dict | None = None) -> DataFrame:
    """Partition by one more dimension, emit the partitions, go on in those with enough tuples. No value is ever implied.

    Without `collapse_duplicates` every base tuple is carried along; with it equal tuples are merged first.
    """
    spec = spec.resolve(df)
    base = build_leaves(df, spec) if collapse_duplicates else df.select(*spec.dims, F.lit(1).cast("long").alias(N), *(c for c in _row_states(spec)))
    base = cut(base, "bottom-up")
    frontier = base.select(zero().alias(BOUND), F.lit(-1).alias("last"), *spec.dims, *_states(spec))
    out = [base.agg(*spec.merge_aggregates()).select(*(F.lit(None).cast(base.schema[x].dataType).alias(x) for x in spec.dims), zero().alias(BOUND), *_states(spec)).where(F.col(N) >= spec.min_support)]
    scanned = partitions = 0
    for depth in range(spec.n):
        lead = F.explode(F.array_compact(F.array(*(F.when(F.col("last") < i, F.lit(i)) for i in range(spec.n)))))
        rows = frontier.withColumn("lead", lead).withColumn(BOUND, F.col(BOUND).bitwiseOR(bit_of(F.col("lead"))))
        rows = cut(rows.select(BOUND, F.col("lead").alias("last"), *spec.dims, *_states(spec)), f"partitions{depth}")
        key = F.struct(F.col(BOUND), *(F.when(has_bit(BOUND, i), F.col(x)).alias(f"v{i}") for i, x in enumerate(spec.dims)))
        cells = cut(rows.groupBy(key.alias("key")).agg(*spec.merge_aggregates()).where(F.col(N) >= spec.min_support), f"cells{depth}")
        out.append(cells.select(*(F.col(f"key.v{i}").alias(x) for i, x in enumerate(spec.dims)), F.col(f"key.{BOUND}").alias(BOUND), *_states(spec)))
        if counters is not None:
            scanned, partitions = scanned + rows.count(), partitions + cells.count()
        frontier = rows.withColumn("key", key).join(cells.select("key"), "key", "left_semi").drop("key").where(F.col("last") < spec.n - 1)
    if counters is not None:
        counters.update(rows_scanned=scanned, partitions=partitions)
    return _final(reduce(DataFrame.unionByName, out), spec)


def _row_states(spec: CubeSpec) -> list[Column]:
    """States of single base rows, for methods that carry base rows."""
    out = []
    for m in spec.measures:
        for s in m.states():
            x = F.col(m.column) if m.column else F.lit(1).cast("long")
            if m.kind == "count" or s.name.endswith("__count"):
                x = F.when(x.isNotNull(), 1).otherwise(0).cast("long")
            elif s.name.endswith("__square"):
                x = x.cast("double") * x
            elif m.kind not in ("sum", "min", "max", "avg", "var_pop", "stddev_pop"):
                raise ValueError(f"{m.kind}: collapse duplicates for set states")
            out.append(x.alias(s.name))
    return out


def level_wise_cube(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Frequent cells of m + 1 dimensions from those of m: join those that share all but the last, prune by subsets, count.

    Where a cell fits a long, only joined cells that have a leaf are made: those of a frequent cell and a frequent value behind it. A leaf goes on only in frequent cells: it is projected to one dimension more of each, behind the cell's last one. Dimensions that
    can no longer be bound are dropped, and what becomes equal is merged, so cells without the first dimensions carry few rows.
    """
    spec = spec.resolve(df)
    leaves = cut(build_leaves(df, spec), "leaves")
    fields = _fields(leaves, spec)
    return _final(_level_wise_wide(leaves, spec) if fields is None else _level_wise_packed(leaves, spec, fields), spec)


def _fields(leaves: DataFrame, spec: CubeSpec) -> list[tuple[int, int, int | None, DataFrame | None]] | None:
    """Where each dimension's number lies in a long: shift, bits, and the number before an integer's least or a table of values (`v`, `code`).
    0 is null. None if a cell and its mask need more than a long."""
    whole = [x for x in spec.dims if isinstance(leaves.schema[x].dataType, T.IntegralType)]
    ends = leaves.agg(F.lit(0), *(f(x).cast("long").alias(f"{f.__name__}_{x}") for x in whole for f in (F.min, F.max))).first().asDict()
    found, shift = [], 0
    for x in spec.dims:
        low, high = (ends.get(f"{f}_{x}") for f in ("min", "max"))
        if x in whole and (low is None or high - low < 1 << 40):
            base, values, size = (low or 0) - 1, None, (high or 0) - (low or 0) + 1
        else:
            each = cut(leaves.select(F.col(x).alias("v")).where(F.col(x).isNotNull()).distinct().withColumn("id", F.monotonically_increasing_id()), "values")
            parts = sorted((r[0], r[1]) for r in each.groupBy(F.shiftright("id", 33)).count().collect())  # a row for each partition
            before, size = {}, 0
            for part, n in parts:
                before[part], size = size, size + n
            start = F.element_at(F.create_map(*(F.lit(k).cast("long") for pair in before.items() for k in pair)), F.shiftright("id", 33)) if parts else zero()
            base, values = None, cut(each.select("v", (F.col("id").bitwiseAND(F.lit((1 << 33) - 1).cast("long")) + start + 1).alias("code")), "codes")
        found.append((shift, size.bit_length(), base, values))
        shift += size.bit_length()
    return found if shift + spec.n < 63 else None


def _long(x: int) -> Column:
    return F.lit(x).cast("long")


def _level_wise_packed(leaves: DataFrame, spec: CubeSpec, fields: list) -> DataFrame:
    """The same levels with a cell in one long (its mask above its values) and the values behind its last dimension in another."""
    n, total = spec.n, sum(bits for _, bits, _, _ in fields)
    field = [((1 << bits) - 1) << shift for shift, bits, _, _ in fields]
    packed = zero()
    for x, (shift, _, base, values) in zip(spec.dims, fields, strict=True):
        if values is None:
            code = F.coalesce(F.col(x).cast("long") - _long(base), zero())
        else:
            leaves = leaves.join(values.select(F.col("v").alias(f"__v{shift}"), F.col("code").alias(f"__{x}")), F.col(x) == F.col(f"__v{shift}"), "left").drop(f"__v{shift}")
            code = F.coalesce(F.col(f"__{x}"), zero())
        packed = packed.bitwiseOR(F.shiftleft(code, shift))
    rows = cut(leaves.select(zero().alias("cell"), packed.alias("rest"), *_states(spec)), "projected0")
    out, frequent, single = [], None, None
    for rank in range(n + 1):
        if rank:
            wider = rows if rank == 1 else rows.join(frequent.select("cell"), "cell", "left_semi")
            more = []
            for i in range(n):  # one dimension more, behind the last one
                value = F.col("rest").bitwiseAND(_long(field[i]))
                tail = _long(sum(field[i + 1 :]))
                to = F.struct(F.col("cell").bitwiseOR(_long(1 << total + i)).bitwiseOR(value).alias("cell"), F.col("rest").bitwiseAND(tail).alias("rest"), value.bitwiseOR(_long(1 << total + i)).alias("single"))
                more.append(F.when(F.col("cell") < _long(1 << total + i), to))
            wider = wider.withColumn("to", F.explode(F.array_compact(F.array(*more)))).select("to.*", *_states(spec))
            if rank > 1:
                wider = wider.join(single, "single", "left_semi")
            rows = wider.groupBy("cell", "rest").agg(*spec.merge_aggregates())
            if rank > 2:
                rows = cut(rows, f"wider{rank}")
                rows = rows.join(_pruned(rows.select("cell").distinct(), frequent, rank, field, total), "cell", "left_semi")
            rows = cut(rows, f"projected{rank}")
        counted = rows.groupBy("cell").agg(*spec.merge_aggregates()).where(F.col(N) >= spec.min_support)
        frequent = cut(counted, f"frequent{rank}")
        if rank == 1:  # what can be behind another dimension
            single = cut(frequent.where(F.col("cell") >= _long(2 << total)).select(F.col("cell").alias("single")), "single")
        out.append(frequent)
        if rank and frequent.isEmpty():
            break
    cells = reduce(DataFrame.unionByName, out)
    mask = F.shiftrightunsigned("cell", total)
    cells = cells.withColumn(BOUND, mask)
    for i, (x, (shift, _, base, values)) in enumerate(zip(spec.dims, fields, strict=True)):
        code = F.shiftright(F.col("cell").bitwiseAND(_long(field[i])), shift)
        if values is None:
            cells = cells.withColumn(x, F.when(code > 0, code + _long(base)).cast(leaves.schema[x].dataType))
        else:
            cells = cells.join(values.select(F.col("v").alias(x), F.col("code").alias(f"__{x}")), code == F.col(f"__{x}"), "left").drop(f"__{x}")
    return cells.select(*spec.dims, BOUND, *_states(spec))


def _pruned(cells: DataFrame, frequent: DataFrame, rank: int, field: list[int], total: int) -> DataFrame:
    """Cells all of whose parents are frequent."""
    up = F.array(*(F.when(F.col("cell").bitwiseAND(_long(1 << total + i)) != 0, F.col("cell").bitwiseAND(F.bitwise_not(_long(1 << total + i | field[i])))) for i in range(len(field))))
    each = cells.withColumn("up", F.explode(F.array_compact(up)))
    return each.join(frequent.select(F.col("cell").alias("up")), "up", "left_semi").groupBy("cell").count().where(F.col("count") == rank).select("cell")


def _level_wise_wide(leaves: DataFrame, spec: CubeSpec) -> DataFrame:
    """Levels with cells as rows of their dimensions, whatever these need."""
    cell = F.struct(F.col("mask").alias(BOUND), *(F.when(has_bit("mask", i), F.col(x)).alias(f"v{i}") for i, x in enumerate(spec.dims)))
    out, frequent = [], None
    rows = leaves.select(zero().alias("mask"), F.lit(-1).alias("last"), *spec.dims, *_states(spec))
    for rank in range(spec.n + 1):
        if rank:
            more = F.explode(F.array_compact(F.array(*(F.when(F.col("last") < i, F.lit(i)) for i in range(spec.n)))))
            wider = rows.where(F.col("last") < spec.n - 1).withColumn("cell", cell).join(frequent.select("cell"), "cell", "left_semi").withColumn("next", more)
            dims = [F.when((F.col("next") <= i) | has_bit("mask", i), F.col(x)).alias(x) for i, x in enumerate(spec.dims)]
            wider = wider.select(F.col("mask").bitwiseOR(bit_of(F.col("next"))).alias("mask"), F.col("next").alias("last"), *dims, *_states(spec))
            rows = wider.groupBy("mask", "last", *spec.dims).agg(*spec.merge_aggregates())
            if rank > 1:
                rows = rows.withColumn("cell", cell).join(_candidates(frequent, rank, spec), "cell", "left_semi").drop("cell")
            rows = cut(rows, f"projected{rank}")
        counted = rows.groupBy(cell.alias("cell")).agg(*spec.merge_aggregates()).where(F.col(N) >= spec.min_support)
        frequent = cut(counted, f"frequent{rank}")
        out.append(frequent)
        if rank and frequent.isEmpty():
            break
    rows = reduce(DataFrame.unionByName, out)
    return rows.select(*(F.col(f"cell.v{i}").alias(x) for i, x in enumerate(spec.dims)), F.col(f"cell.{BOUND}").alias(BOUND), *_states(spec))


def _candidates(frequent: DataFrame, rank: int, spec: CubeSpec) -> DataFrame:
    """Cells of `rank` dimensions all of whose parents are frequent."""
    n = spec.n
    top = lambda m: reduce(lambda a, i: F.when(has_bit(m, i), F.lit(1 << i).cast("long")).otherwise(a), range(n), zero())
    shared = lambda c: F.struct(F.col(f"{c}.{BOUND}").bitwiseXOR(top(F.col(f"{c}.{BOUND}"))).alias("m"), *(F.when(has_bit(F.col(f"{c}.{BOUND}").bitwiseXOR(top(F.col(f"{c}.{BOUND}"))), i), F.col(f"{c}.v{i}")).alias(f"v{i}") for i in range(n)))
    f = frequent.select("cell").withColumn("shared", shared("cell")).withColumn("top", top(F.col(f"cell.{BOUND}")))
    a, b = f.select("shared", F.col("cell").alias("a"), F.col("top").alias("ta")), f.select("shared", F.col("cell").alias("b"), F.col("top").alias("tb"))
    joined = a.join(b, "shared").where("ta < tb")
    both = F.struct(F.col(f"a.{BOUND}").bitwiseOR(F.col(f"b.{BOUND}")).alias(BOUND), *(F.when(has_bit(F.col(f"a.{BOUND}"), i), F.col(f"a.v{i}")).otherwise(F.col(f"b.v{i}")).alias(f"v{i}") for i in range(n)))
    made = joined.select(both.alias("cell"))
    if rank > 2:  # all subsets one smaller must be frequent: count those that are
        each = made.withColumn("i", F.explode(F.array(*map(F.lit, range(n))))).where(F.col(f"cell.{BOUND}").bitwiseAND(bit_of(F.col("i"))) != 0)
        up = F.struct(F.col(f"cell.{BOUND}").bitwiseXOR(bit_of(F.col("i"))).alias(BOUND), *(F.when((F.col("i") != i), F.col(f"cell.v{i}")).alias(f"v{i}") for i in range(n)))
        kept = each.withColumn("up", up).join(frequent.select(F.col("cell").alias("up")), "up", "left_semi").groupBy("cell").count().where(F.col("count") == rank)
        made = kept.select("cell")
    return made


# ---------------------------------------------------------------- trees


def prefix_tree_cube(df: DataFrame, spec: CubeSpec, local: bool = False) -> DataFrame:
    """The measured competitor: a prefix tree whose equal values of a level are linked, walked level by level from the last.

    In Spark the tree's nodes are a rollup and a level's header table is a grouping by its value: the linked nodes of a value are
    projected on the levels above and merged, which is the tree of that value; it is walked in the same way. `local` builds the
    tree with its links in one task instead, for times and node counts on one machine.
    """
    spec = spec.resolve(df)
    leaves = cut(build_leaves(df, spec), "leaves")
    if local:
        schema = T.StructType([*(leaves.schema[x] for x in spec.dims), T.StructField(BOUND, T.LongType()), *(leaves.schema[x] for x in _states(spec))])
        rows = leaves.withColumn("__one", F.lit(0)).groupBy("__one").applyInArrow(lambda part: _linked_tree(part, spec, schema.names), schema)
        return _final(rows, spec)
    # `open`: levels above the last bound one; a row is a node of the tree of its bound values
    frontier = leaves.select(zero().alias(BOUND), F.lit(spec.n).alias("first"), *spec.dims, *_states(spec))
    apex = leaves.agg(*spec.merge_aggregates()).where(F.col(N) >= spec.min_support)
    out = [apex.select(*(F.lit(None).cast(leaves.schema[x].dataType).alias(x) for x in spec.dims), zero().alias(BOUND), *_states(spec))]
    for depth in range(spec.n):
        level = F.explode(F.array_compact(F.array(*(F.when(F.col("first") > i, F.lit(i)) for i in range(spec.n)))))
        rows = frontier.withColumn("level", level).withColumn(BOUND, F.col(BOUND).bitwiseOR(bit_of(F.col("level"))))
        dims = [F.when((F.col("level") >= i) | has_bit(BOUND, i), F.col(x)).alias(x) for i, x in enumerate(spec.dims)]
        rows = rows.select(BOUND, F.col("level").alias("first"), *dims, *_states(spec)).groupBy(BOUND, "first", *spec.dims).agg(*spec.merge_aggregates())
        rows = cut(rows, f"linked{depth}")
        key = F.struct(F.col(BOUND), *(F.when(has_bit(BOUND, i), F.col(x)).alias(f"v{i}") for i, x in enumerate(spec.dims)))
        cells = cut(rows.groupBy(key.alias("key")).agg(*spec.merge_aggregates()).where(F.col(N) >= spec.min_support), f"header{depth}")
        out.append(cells.select(*(F.col(f"key.v{i}").alias(x) for i, x in enumerate(spec.dims)), F.col(f"key.{BOUND}").alias(BOUND), *_states(spec)))
        frontier = rows.where("first > 0")
        frontier = frontier if spec.min_support <= 1 else frontier.withColumn("key", key).join(cells.select("key"), "key", "left_semi").drop("key")
    return _final(reduce(DataFrame.unionByName, out), spec)


def _linked_tree(part: pa.Table, spec: CubeSpec, names: list[str]) -> pa.Table:
    from ..plans.trie_local import state_merge

    merge, n = state_merge(spec), spec.n
    held = _states(spec)
    rows = list(zip(zip(*(part.column(x).to_pylist() for x in spec.dims), strict=True), zip(*(part.column(x).to_pylist() for x in held), strict=True), strict=True))
    out: list[tuple] = []

    def walk(tuples: list[tuple[tuple, tuple]], levels: int, bound: dict[int, object]) -> None:
        """`tuples` of `levels` values make a tree; header[level][value] lists its linked nodes as (prefix, state)."""
        tree: list[dict[tuple, tuple]] = [{} for _ in range(levels)]
        for values, state in tuples:
            for k in range(levels):
                prefix = values[: k + 1]
                tree[k][prefix] = merge(tree[k].get(prefix), state)
        for level in range(levels - 1, -1, -1):
            header: dict[object, list[tuple[tuple, tuple]]] = {}
            for prefix, state in tree[level].items():
                header.setdefault(prefix[-1], []).append((prefix[:-1], state))
            for value, linked in header.items():
                total = reduce(merge, (s for _, s in linked), None)
                if total[0] < spec.min_support:
                    continue
                here = bound | {level: value}
                out.append((*(here.get(d) for d in range(n)), sum(1 << d for d in here), *total))
                if level:
                    walk(linked, level, here)

    total = reduce(merge, (s for _, s in rows), None)
    if total is not None and total[0] >= spec.min_support:
        out.append((*[None] * n, 0, *total))
        walk(rows, n, {})
    kinds = {**{x: part.schema.field(x).type for x in (*spec.dims, *held)}, BOUND: pa.int64()}
    columns = list(zip(*out, strict=True)) or [[] for _ in names]
    return pa.table({x: pa.array(c, kinds[x]) for x, c in zip(names, columns, strict=True)})


def star_reduce(df: DataFrame, spec: CubeSpec, least: int) -> DataFrame:
    """The leaf table with values of fewer than `least` tuples collapsed: null, and a bit in star_mask (null itself has no bit)."""
    spec = spec.resolve(df)
    leaves = cut(build_leaves(df, spec), "leaves")
    out = leaves.withColumn("star_mask", zero())
    for i, x in enumerate(spec.dims):
        often = leaves.groupBy(x).agg(F.sum(N).alias("__n")).where(F.col("__n") >= least).select(F.col(x).alias("__v"), F.lit(True).alias("__often"))
        out = out.join(often, F.col(x).eqNullSafe(F.col("__v")), "left")  # sent to all tasks only if adaptive execution finds it small
        rare = F.col("__often").isNull()
        out = out.withColumn("star_mask", F.col("star_mask").bitwiseOR(F.when(rare, F.lit(1 << i).cast("long")).otherwise(zero()))).withColumn(x, F.when(~rare, F.col(x))).drop("__v", "__often")
    return out.groupBy(*spec.dims, "star_mask").agg(*spec.merge_aggregates())


def star_tree_cube(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Top-down over star-reduced leaves: a tree's prefixes are cells, and the tree without one level is a child's tree.

    Aggregation is shared: each child's tree merges the nodes of its parent's. Starred values never make a cell.
    """
    spec = spec.resolve(df)
    reduced = cut(star_reduce(df, spec, spec.min_support), "stars")
    # dropped: levels that are gone; from: the first level that may still be dropped
    trees = reduced.select(zero().alias("dropped"), F.lit(0).alias("from"), *spec.dims, "star_mask", *_states(spec))
    out, every = [], (1 << spec.n) - 1
    for depth in range(spec.n + 1):
        trees = cut(trees, f"trees{depth}")
        whole = trees.select(*spec.dims, F.lit(every).cast("long").bitwiseXOR(F.col("dropped")).alias(BOUND), "star_mask", *_states(spec))
        out.append(whole.where((F.col("star_mask") == 0) & (F.col(N) >= spec.min_support)).drop("star_mask"))
        if depth == spec.n:
            break
        level = F.explode(F.array_compact(F.array(*(F.when(F.col("from") <= i, F.lit(i)) for i in range(spec.n)))))
        rows = trees.withColumn("level", level)
        keep = F.bitwise_not(bit_of(F.col("level")))
        dims = [F.when(F.col("level") != i, F.col(x)).alias(x) for i, x in enumerate(spec.dims)]
        rows = rows.select(F.col("dropped").bitwiseOR(bit_of(F.col("level"))).alias("dropped"), (F.col("level") + 1).alias("from"), *dims, F.col("star_mask").bitwiseAND(keep).alias("star_mask"), *_states(spec))
        trees = rows.groupBy("dropped", "from", *spec.dims, "star_mask").agg(*spec.merge_aggregates())
    return _final(reduce(DataFrame.unionByName, out), spec)


# ---------------------------------------------------------------- compressed cubes


def condensed_cube(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Bottom-up, but a partition of a single tuple ends: its cell stands for all cells with later values of that tuple (IMPLIED).

    Rows have fixed_mask and implied_mask as an interval cube has. Equal base tuples count as several.
    """
    spec = spec.resolve(df)
    leaves = cut(build_leaves(df, spec), "leaves")
    frontier = leaves.select(zero().alias(FIXED), F.lit(-1).alias("last"), *spec.dims, *_states(spec))
    apex = leaves.agg(*spec.merge_aggregates()).select(*(F.lit(None).cast(leaves.schema[x].dataType).alias(x) for x in spec.dims), zero().alias(FIXED), zero().alias(IMPLIED), *_states(spec))
    out = [apex.where(F.col(N) >= 1)]
    for depth in range(spec.n):
        lead = F.explode(F.array_compact(F.array(*(F.when(F.col("last") < i, F.lit(i)) for i in range(spec.n)))))
        rows = frontier.withColumn("lead", lead).withColumn(FIXED, F.col(FIXED).bitwiseOR(bit_of(F.col("lead"))))
        rows = cut(rows.select(FIXED, F.col("lead").alias("last"), *spec.dims, *_states(spec)), f"condense{depth}")
        key = F.struct(F.col(FIXED), *(F.when(has_bit(FIXED, i), F.col(x)).alias(f"v{i}") for i, x in enumerate(spec.dims)))
        cells = cut(rows.groupBy(key.alias("key")).agg(F.first("last").alias("last"), *(F.first(x).alias(x) for x in spec.dims), *spec.merge_aggregates()), f"condensed{depth}")
        single = F.col(N) == 1
        after = F.lit((1 << spec.n) - 1).cast("long").bitwiseAND(F.bitwise_not(F.call_function("shiftleft", F.lit(2).cast("long"), F.col("last")) - 1))
        implied = F.when(single, after).otherwise(zero())
        kept = [F.when(has_bit(FIXED, i) | has_bit(IMPLIED, i), F.col(x)).alias(x) for i, x in enumerate(spec.dims)]
        out.append(cells.withColumn(FIXED, F.col(f"key.{FIXED}")).withColumn(IMPLIED, implied).select(*kept, FIXED, IMPLIED, *_states(spec)))
        frontier = rows.withColumn("key", key).join(cells.where(~single).select("key"), "key", "left_semi").drop("key").where(F.col("last") < spec.n - 1)
    return reduce(DataFrame.unionByName, out).select(*spec.dims, FIXED, IMPLIED, N, *spec.finals())


def closed_cells(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """All cells with their closure: the values that all their tuples share (upper_mask, u0..)."""
    spec = spec.resolve(df)
    leaves = cut(build_leaves(df, spec), "leaves")
    copies = leaves.select(*(F.col(x).alias(f"c{i}") for i, x in enumerate(spec.dims)), *leaves.columns)
    source = replace(spec, dims=tuple(f"c{i}" for i in range(spec.n)))
    const = [c.alias(f"k{i}") for i, c in enumerate(constancy(source))]
    rows = copies.cube(*spec.dims).agg(_grouping_mask(spec).alias(BOUND), *const, *(F.min(f"c{i}").alias(f"m{i}") for i in range(spec.n)), *spec.merge_aggregates())
    upper = zero()
    for i in range(spec.n):
        upper = upper.bitwiseOR(F.when(F.col(f"k{i}"), F.lit(1 << i).cast("long")).otherwise(zero()))
    ups = [F.when(F.col(f"k{i}"), F.col(f"m{i}")).alias(f"u{i}") for i in range(spec.n)]
    return rows.where(F.col(N) > 0).select(*spec.dims, BOUND, *ups, upper.alias("upper_mask"), *_states(spec))


def quotient_cube(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Classes of cells with equal tuple sets: upper bound, number of cells, aggregates. Their number is the optimum of cover compression."""
    spec = spec.resolve(df)
    cells = closed_cells(df, spec)
    one = [F.max(c).alias(c) if c not in {s.name for s in spec.states() if s.merge in ("union", "sketch")} else F.first(c).alias(c) for c in _states(spec)]
    rows = cells.groupBy("upper_mask", *(f"u{i}" for i in range(spec.n))).agg(F.count(F.lit(1)).alias("cells"), *one)
    return rows.select(*(F.col(f"u{i}").alias(x) for i, x in enumerate(spec.dims)), "upper_mask", "cells", N, *spec.finals())


def lower_bounds(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Minimal members of each class: cells no parent of which is in the same class."""
    spec = spec.resolve(df)
    cells = cut(closed_cells(df, spec), "closed")
    n = spec.n
    cls = F.struct("upper_mask", *(f"u{i}" for i in range(n)))
    key = lambda mask, cols: F.struct(mask.alias("m"), *(F.when(has_bit(mask, i), F.col(x)).alias(f"v{i}") for i, x in enumerate(cols)))
    each = cells.withColumn("i", F.explode(F.array(*map(F.lit, range(n))))).where(F.col(BOUND).bitwiseAND(bit_of(F.col("i"))) != 0)
    each = each.withColumn("up", key(F.col(BOUND).bitwiseXOR(bit_of(F.col("i"))), spec.dims)).withColumn("class", cls)
    own = cells.select(key(F.col(BOUND), spec.dims).alias("up"), cls.alias("class"))
    inside = each.join(own, ["up", "class"], "left_semi").select(key(F.col(BOUND), spec.dims).alias("me")).distinct()
    return cells.withColumn("me", key(F.col(BOUND), spec.dims)).join(inside, "me", "left_anti").select(*spec.dims, BOUND, "upper_mask")


def class_index(classes: DataFrame, spec: CubeSpec) -> DataFrame:
    """A tree over the classes' upper bounds as rows: (parent path, depth, dimension, value) -> path; a class is a path's end."""
    parts = F.array_compact(F.array(*(F.when(has_bit("upper_mask", i), F.struct(F.lit(i).alias("d"), F.col(x).cast("string").alias("v"))) for i, x in enumerate(spec.dims))))
    text = lambda a: F.concat_ws("|", F.transform(a, lambda p: F.concat_ws("=", p["d"].cast("string"), F.coalesce(p["v"], F.lit("\\N")))))
    rows = classes.withColumn("parts", parts)
    steps = rows.select("*", F.explode(F.sequence(F.lit(1), F.greatest(F.size("parts"), F.lit(1)))).alias("depth")).where(F.col("depth") <= F.size("parts"))
    end = F.element_at(F.col("parts"), F.col("depth"))
    return steps.select(text(F.slice("parts", F.lit(1), F.col("depth") - 1)).alias("parent"), "depth", end["d"].alias("dimension"), end["v"].alias("value"), text(F.slice("parts", F.lit(1), F.col("depth"))).alias("path")).distinct()


def _steps(mask, spec: CubeSpec, name: str = "{}") -> list[Column]:
    """Of each dimension: its text "number=value" if the mask has it, else null."""
    return [F.when(has_bit(mask, i), F.concat(F.lit(f"{i}="), F.coalesce(F.col(name.format(i)).cast("string"), F.lit("\\N")))) for i in range(spec.n)]


def class_links(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """The index's edges between classes: (path, step) -> to_path.

    A class is named by its upper bound's steps ("number=value", in order). A cell that binds one value more than an upper bound is in the
    class that the edge of this value leads to. Edges come from the cells that do so, by one equi-join.
    """
    spec = spec.resolve(df)
    cells = cut(closed_cells(df, spec), "closed")
    key = lambda mask: F.struct(mask.alias("m"), *(F.when(has_bit(mask, i), F.col(x)).alias(f"v{i}") for i, x in enumerate(spec.dims)))
    path = F.array_compact(F.array(*_steps("upper_mask", spec, "u{}")))
    tops = cells.where(F.col(BOUND) == F.col("upper_mask")).select(key(F.col(BOUND)).alias("up"), path.alias("path"))
    each = cells.withColumn("i", F.explode(F.array(*map(F.lit, range(spec.n))))).where(F.col(BOUND).bitwiseAND(bit_of(F.col("i"))) != 0)
    own = F.array(*(F.concat(F.lit(f"{i}="), F.coalesce(F.col(x).cast("string"), F.lit("\\N"))) for i, x in enumerate(spec.dims)))
    each = each.select(key(F.col(BOUND).bitwiseXOR(bit_of(F.col("i")))).alias("up"), F.element_at(own, F.col("i") + 1).alias("step"), path.alias("to_path"))
    return each.join(tops, "up").select("path", "step", "to_path")


def class_lookup(classes: DataFrame, links: DataFrame, cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """Each cell with its class, by a walk through the index: one equi-join for each dimension.

    The walk begins at the class of all tuples. A value that the class's upper bound has already costs nothing, another value for the
    same dimension ends it (there is no such tuple), and else the edge of this value is followed.
    """
    of_class = classes.withColumn("path", F.array_compact(F.array(*_named_steps(spec))))
    root = of_class.orderBy(F.desc(N), F.size("path")).select("path").first()  # one row
    names = [f"q{i}" for i in range(spec.n)]
    now = cells.select(*(F.col(x).alias(q) for x, q in zip(spec.dims, names, strict=True)), F.col(BOUND).alias("q"))
    now = now.withColumn("path", F.array(*map(F.lit, root["path"])).cast("array<string>") if root else F.lit(None).cast("array<string>"))
    for i, step in enumerate(_steps("q", spec, "q{}")):
        asked = now.withColumn("step", F.when(~F.coalesce(F.array_contains("path", step), F.lit(True)), step))
        asked = asked.where(F.col("step").isNull() | ~_has_step("path", i))
        met = asked.join(links.select("path", "step", "to_path"), ["path", "step"], "left")
        now = met.withColumn("path", F.when(F.col("step").isNull(), F.col("path")).otherwise(F.col("to_path"))).drop("step", "to_path").where("path is not null")
    rest = ["upper_mask", N, *(m.name for m in spec.measures)]
    found = now.join(of_class.select("path", *rest), "path")
    return found.select(*(F.col(q).alias(x) for x, q in zip(spec.dims, names, strict=True)), F.col("q").alias(BOUND), *rest)


def _has_step(path: str, i: int) -> Column:
    return F.exists(path, lambda step: step.startswith(f"{i}="))


def _named_steps(spec: CubeSpec) -> list[Column]:
    return [F.when(has_bit("upper_mask", i), F.concat(F.lit(f"{i}="), F.coalesce(F.col(x).cast("string"), F.lit("\\N")))) for i, x in enumerate(spec.dims)]


def coalesced_tree(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """One row: nodes and edges of a tree of prefixes with an extra branch for "all values", equal sub-cubes stored once.

    In memory of one task, like the method itself, so for bounded tables.
    """
    spec = spec.resolve(df)
    leaves = build_leaves(df, spec)
    held = _states(spec)

    def count(part: pa.Table) -> pa.Table:
        rows = list(zip(zip(*(part.column(x).to_pylist() for x in spec.dims), strict=True), zip(*(part.column(x).to_pylist() for x in held), strict=True), strict=True))
        from ..plans.trie_local import state_merge

        merge, seen, stats = state_merge(spec), {}, {"nodes": 0, "edges": 0, "shared": 0}

        def node(tuples: list[tuple[tuple, tuple]]) -> str:
            """Digest of the sub-cube of the tuples' remaining values."""
            table: dict[tuple, tuple] = {}
            for values, state in tuples:
                table[values] = merge(table.get(values), state)
            mark = hashlib.blake2b(repr(sorted(table.items(), key=repr)).encode(), digest_size=16).hexdigest()
            if mark in seen:
                stats["shared"] += 1
                return mark
            seen[mark] = True
            stats["nodes"] += 1
            if not next(iter(table)):
                return mark
            kids: dict[object, list] = {}
            for values, state in table.items():
                kids.setdefault(values[0], []).append((values[1:], state))
            for below in kids.values():
                stats["edges"] += 1
                node(below)
            stats["edges"] += 1
            node([x for below in kids.values() for x in below])
            return mark

        if rows:
            node(rows)
        return pa.table({k: pa.array([v], pa.int64()) for k, v in stats.items()})

    return leaves.withColumn("__one", F.lit(0)).groupBy("__one").applyInArrow(count, "nodes long, edges long, shared long")


# ---------------------------------------------------------------- lossy


def iceberg_cube(df: DataFrame, spec: CubeSpec, least: int) -> DataFrame:
    return full_cube(df, replace(spec, min_support=least))


def approx_cube(df: DataFrame, spec: CubeSpec, fraction: float, seed: int = 0) -> DataFrame:
    """A sample's cube with counts and sums scaled up; cells that the sample misses are absent."""
    spec = spec.resolve(df)
    cube = full_cube(df.sample(fraction=fraction, seed=seed), spec)
    sums = {m.name for m in spec.measures if m.kind in ("sum", "count")} | {N}
    return cube.select(*((F.col(c) / fraction).alias(c) if c in sums else F.col(c) for c in cube.columns))
