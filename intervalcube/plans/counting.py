"""How many intervals and cells a cube has, without building a row of it.

An interval is a node: FIXED dimensions with their values, none of which is constant in the node before it. Its cells are 2 to the
number of dimensions that are IMPLIED there. So nodes are only counted: leaves go to tasks by the value of their first FIXED dimension,
once for each that can be it, and a task decides dimension by dimension for all its nodes at once whether to fix or to skip it.

A row of a task is one long: the node's number, then the number of the row's remaining values among the distinct ones. Fixing the next
dimension keeps the order of the rows; skipping it takes one sort. Nodes of one row have all that remains IMPLIED and go no further.
What one task would take too long for is cut into units of whole nodes, which are counted in the next job.
"""

from __future__ import annotations

import math
import pickle
from collections.abc import Iterator
from decimal import Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.storage import cut
from ..spec import CubeSpec

#: Leaves of a bucket, on average; rows that are dealt at once; row steps (at most) after which a task hands work on; rows of a unit.
BUCKET_ROWS, DEAL_ROWS, MOST_STEPS, UNIT_ROWS = 400_000, 500_000, 1 << 28, 4_000_000
OUT = "intervals long, cells decimal(38,0), unit binary"


def supports(spec: CubeSpec) -> bool:
    """All intervals count: no limit of support, dimensions or cuboids."""
    return spec.min_support == 1 and spec.having is None and spec.cuboids is None and spec.max_dims is None and not spec.absorb_root and spec.emit_apex


def distinct_leaves(df: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    return cut(df.select(*dims).distinct(), "leaves")


def counts(leaves: DataFrame, spec: CubeSpec, most: int = MOST_STEPS, bucket_rows: int = BUCKET_ROWS) -> tuple[int, int]:
    """(intervals, cells) of the cube of these distinct leaves, in spec's order of dimensions."""
    m = leaves.count()
    if not m:
        return 0, 0
    buckets, cores = max(1, math.ceil(m / bucket_rows)), leaves.sparkSession.sparkContext.defaultParallelism
    rows = leaves.select(*(F.col(x).alias(f"c{i}") for i, x in enumerate(spec.dims)), *(F.pmod(F.xxhash64(x), F.lit(buckets)).cast("int").alias(f"b{i}") for i, x in enumerate(spec.dims)))
    rows = rows.repartition(min(max(2 * cores, math.ceil(m / DEAL_ROWS)), math.ceil(m / 20_000)))
    n = spec.n
    dealt = rows.mapInArrow(lambda batches: _deal(batches, n, buckets), "bucket int, rows binary").repartition(n * buckets, "bucket")
    step = cut(dealt.groupBy("bucket").applyInArrow(lambda part: _count_bucket(part, n, buckets, most), OUT), "counts")
    intervals = cells = 1  # the apex
    while True:
        got = step.agg(F.sum("intervals"), F.sum("cells"), F.count("unit")).first()
        intervals, cells = intervals + got[0], cells + int(got[1])
        if not got[2]:
            return intervals, cells
        units = step.where("unit IS NOT NULL").select("unit", F.monotonically_increasing_id().alias("i"))
        units = units.repartition(min(got[2], 16 * cores), "i").select("unit")
        step = cut(units.mapInArrow(lambda batches: _count_units(batches, n, most), OUT), "counts")


def tuple_ratio(leaves: DataFrame, spec: CubeSpec) -> DataFrame:
    """The row of `metrics.tuple_ratio`."""
    intervals, cells = counts(leaves, spec)
    rows = leaves.sparkSession.range(1).select(F.lit(intervals).cast("long").alias("intervals"), F.lit(cells if intervals else None).cast("long").alias("cells"))
    return rows.withColumn("tuple_ratio", F.round(F.col("intervals") / F.col("cells"), 6))


# ---------------------------------------------------------------- dealing


def _codes(column: pa.ChunkedArray) -> tuple[np.ndarray, int]:
    """A number for each value (null is one), in as few bytes as hold it, and how many there are."""
    if pa.types.is_dictionary(column.type):
        column = column.cast(column.type.value_type)
    found = column.combine_chunks()
    found = (found.combine_chunks() if isinstance(found, pa.ChunkedArray) else found).dictionary_encode(null_encoding="encode")
    size = max(1, len(found.dictionary))
    return found.indices.to_numpy(zero_copy_only=False).astype(np.min_scalar_type(size)), size


def _deal(batches: Iterator[pa.RecordBatch], n: int, buckets: int) -> Iterator[pa.RecordBatch]:
    held, size = [], 0
    for batch in batches:
        held.append(batch)
        size += len(batch)
        if size >= DEAL_ROWS:
            yield from _deal_rows(pa.Table.from_batches(held), n, buckets)
            held, size = [], 0
    if size:
        yield from _deal_rows(pa.Table.from_batches(held), n, buckets)


def _deal_rows(rows: pa.Table, n: int, buckets: int) -> Iterator[pa.RecordBatch]:
    """For each dimension that can be the first FIXED one, the distinct rows from it on, by bucket of its value."""
    codes = [_codes(rows.column(f"c{i}")) for i in range(n)]
    key, size = np.zeros(len(rows), np.int64), 1
    keys = []
    for i in range(n - 1, -1, -1):  # a number for the values from each dimension on
        if size * codes[i][1] >= 1 << 62:
            known, key = np.unique(key, return_inverse=True)
            size = len(known)
        key = codes[i][0].astype(np.int64) * size + key
        size *= codes[i][1]
        keys.append(key)
    for i, key in enumerate(reversed(keys)):
        order = np.argsort(key)
        one = key[order]
        order = order[np.concatenate([[True], one[1:] != one[:-1]])]
        where = rows.column(f"b{i}").to_numpy()[order].astype(np.int32)
        by = np.argsort(where, kind="stable")
        order, where = order[by], where[by]
        mine = rows.select([f"c{j}" for j in range(i, n)])
        ends = np.flatnonzero(np.concatenate([where[1:] != where[:-1], [True]])) + 1
        begin = 0
        for end in ends:
            part = mine.take(pa.array(order[begin:end])).combine_chunks()
            part = pa.table({x: c.dictionary_encode() if pa.types.is_string(c.type) or pa.types.is_large_string(c.type) else c for x, c in zip(part.column_names, part.columns, strict=True)})
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, part.schema, options=pa.ipc.IpcWriteOptions(compression="lz4")) as out:
                out.write_table(part)
            yield pa.RecordBatch.from_pydict({"bucket": pa.array([i * buckets + int(where[begin])], pa.int32()), "rows": pa.array([sink.getvalue().to_pybytes()], pa.binary())})
            begin = end


# ---------------------------------------------------------------- counting


def _answer(counter: _Counter) -> pa.Table:
    units = counter.units
    return pa.table({"intervals": pa.array([counter.intervals, *[0] * len(units)], pa.int64()), "cells": pa.array([Decimal(counter.cells), *[Decimal(0)] * len(units)], pa.decimal128(38, 0)), "unit": pa.array([None, *units], pa.binary())})


def _count_bucket(part: pa.Table, n: int, buckets: int, most: int) -> pa.Table:
    lead = part.column("bucket")[0].as_py() // buckets
    tables = [pa.ipc.open_stream(x.as_buffer()).read_all() for x in part.column("rows")]
    del part
    codes = []
    for _ in range(lead, n):  # each column is freed when it is coded
        codes.append(_codes(pa.chunked_array([c.cast(c.type.value_type) if pa.types.is_dictionary(c.type) else c for t in tables for c in t.column(0).chunks])))
        tables = [t.remove_column(0) for t in tables]
    counter = _Counter(n, lead, codes, most)
    counter.begin()
    return _answer(counter)


def _count_units(batches: Iterator[pa.RecordBatch], n: int, most: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for unit in batch.column(0):
            at, sizes, implied, codes = pickle.loads(unit.as_py())
            counter = _Counter(n, at, [(c, int(c.max()) + 1) for c in codes], most)
            counter.resume(sizes, implied)
            yield from _answer(counter).to_batches()


class _Counter:
    """Intervals and cells of the nodes of one task. `codes`: of the dimensions from `first` on."""

    def __init__(self, n: int, first: int, codes: list[tuple[np.ndarray, int]], most: int):
        self.n, self.first, self.most = n, first, most
        self.intervals = self.cells = 0
        self.units: list[bytes] = []
        # suffix s: distinct values of the dimensions from s on, in order; each has the value of s and the suffix after it
        self.value, self.after, self.bits = {}, {}, {n: 0}
        ids, size = np.zeros(len(codes[0][0]), np.int64), 1
        for s in range(n - 1, first - 1, -1):
            known, ids = np.unique(codes[s - first][0].astype(np.int64) * size + ids, return_inverse=True)
            values, after = np.divmod(known, size)
            self.value[s], self.after[s] = values.astype(np.min_scalar_type(codes[s - first][1])), after.astype(np.int32)
            codes[s - first] = (None, codes[s - first][1])
            size = len(known)
            self.bits[s] = max(1, (size - 1).bit_length())
        self.ids = ids

    def begin(self) -> None:
        """The apex's children: each value of the first dimension is a node, also if it is the only one."""
        self._fix(np.arange(len(self.value[self.first]), dtype=np.int64), self.first, np.zeros(1, np.int8), True)

    def resume(self, sizes: np.ndarray, implied: np.ndarray) -> None:
        rows = np.repeat(np.arange(len(sizes)), sizes) << self.bits[self.first] | self.ids
        rows.sort()
        self._go(rows, self.first, implied, False)

    def _add_cells(self, implied: np.ndarray, more: int, times: np.ndarray | None = None) -> None:
        for k, many in enumerate(np.bincount(implied, weights=times).tolist()):
            self.cells += int(many) << (k + more)

    def _steps(self, rows: np.ndarray, s: int) -> int:
        return len(rows) << (self.n - s)

    def _go(self, rows: np.ndarray, s: int, implied: np.ndarray, split: bool) -> None:
        """Nodes of several rows each, whose next dimension is s. `implied`: how many dimensions before s are, by node."""
        while len(rows):
            if s == self.n - 1:  # the rows are the values, and no node has one only
                sizes = np.bincount(rows >> self.bits[s], minlength=len(implied))
                self.intervals += len(rows)
                self._add_cells(implied, 0, sizes + 1)
                return
            steps = self._steps(rows, s)
            if split and self.most // 16 < steps <= self.most and len(rows) <= UNIT_ROWS:
                self._hand_on(rows, s, implied)
                return
            split = split or steps > self.most
            several = self._fix(rows, s, implied, False, split)
            rows, implied = self._skip(rows, s, implied, several)
            s += 1

    def _hand_on(self, rows: np.ndarray, s: int, implied: np.ndarray) -> None:
        sizes = np.bincount(rows >> self.bits[s], minlength=len(implied))
        at = rows & (1 << self.bits[s]) - 1
        codes = []
        for d in range(s, self.n):
            codes.append(self.value[d][at])
            at = self.after[d][at]
        self.units.append(pickle.dumps((s, sizes.astype(np.min_scalar_type(sizes.max())), implied, codes), 5))

    def _fix(self, rows: np.ndarray, s: int, implied: np.ndarray, top: bool, split: bool = False) -> np.ndarray:
        """Count and follow the nodes that fix s; which of the given ones have several values there."""
        left = self.n - s - 1
        node = rows >> self.bits[s]
        at = rows & (1 << self.bits[s]) - 1
        value, after = self.value[s][at], self.after[s][at].astype(np.int64)
        del at
        new = np.empty(len(rows), bool)
        new[0] = True
        np.not_equal(node[1:], node[:-1], out=new[1:])
        new[1:] |= value[1:] != value[:-1]
        del value
        begin = np.flatnonzero(new)
        sizes = np.diff(begin, append=len(rows))
        parent = node[begin]
        several = np.bincount(parent, minlength=len(implied)) > 1
        if top:
            several[:] = True
        child = several[parent]
        self.intervals += int(np.count_nonzero(child))
        single = child & (sizes == 1)
        self._add_cells(implied[parent[single]], left)
        open_ = child & (sizes > 1)
        if left:
            keep, held = after[np.repeat(open_, sizes)], sizes[open_]
            rows, below = (np.repeat(np.arange(len(held)), held) << self.bits[s + 1]) | keep, implied[parent[open_]]
            split = split or (top and len(node) << left > self.most)
            del node, after, new, begin, sizes, parent, child, single, open_, keep, held  # not held while nodes below are followed
            self._go(rows, s + 1, below, split)
        return several

    def _skip(self, rows: np.ndarray, s: int, implied: np.ndarray, several: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The nodes when s goes and equal rows become one; those of one row end."""
        left = self.n - s - 1
        rows = (rows >> self.bits[s]) << self.bits[s + 1] | self.after[s][rows & (1 << self.bits[s]) - 1]
        rows.sort()
        rows = rows[np.concatenate([[True], rows[1:] != rows[:-1]])]
        implied = implied + (~several).astype(np.int8)
        node = rows >> self.bits[s + 1]
        sizes = np.bincount(node, minlength=len(implied))
        several = sizes > 1
        self._add_cells(implied[~several], left)
        if not several.all():
            rows = rows[several[node]]
            implied, sizes = implied[several], sizes[several]
            rows = (np.repeat(np.arange(len(sizes)), sizes) << self.bits[s + 1]) | (rows & (1 << self.bits[s + 1]) - 1)
        return rows, implied
