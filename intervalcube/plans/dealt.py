"""An interval cube whose leaves are dealt to tasks once, by the value of the first FIXED dimension, without rounds over the whole table.

A task decides dimension by dimension for all its nodes at once whether to fix or to skip it. All nodes of a batch have the same FIXED
dimensions; a row is a leaf that stands for the rows equal to it in what is bound or still to come, with their merged states. An interval
comes out where a node has one row left: that row's leaf has its values, and all dimensions to come are IMPLIED.

A first job only cuts the work: nodes go on as they are in units of about `most` row steps, larger ones are followed until they are
small enough. The second job finishes the units and streams their intervals; it runs when the result is read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from ..functions.masks import FIXED, IMPLIED
from ..sources.storage import cut
from ..spec import N, CubeSpec
from .rounds_local import _Merge

#: Leaves up to which one value's may be held by a task; leaves of a bucket, on average; rows that are dealt at once; row steps of a unit; rows of a batch
#: of intervals; rows that are kept in one value (readers hold many values at a time).
MOST_LEAVES, BUCKET_ROWS, DEAL_ROWS, MOST_STEPS, BATCH_ROWS, PIECE_ROWS = 8_000_000, 400_000, 500_000, 1 << 23, 100_000, 20_000
UNITS = "unit long, pieces int, rows binary"
#: Row groups of few pieces, as a reader holds a whole one.
SMALL_GROUPS = {"parquet.block.row.count.limit": "8", "parquet.enable.dictionary": "false"}


def supports(spec: CubeSpec) -> bool:
    """No limit of support, dimensions or cuboids; `rounds_local.supports` says which states merge."""
    return spec.min_support == 1 and spec.having is None and spec.cuboids is None and spec.max_dims is None and not spec.absorb_root


def intervals(leaves: DataFrame, spec: CubeSpec, m: int, most: int = MOST_STEPS, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """All intervals but the apex of the cube of these m leaves, with their states."""
    n, cores = spec.n, leaves.sparkSession.sparkContext.defaultParallelism
    buckets = max(1, math.ceil(m / bucket_rows))
    names = [N, *(s.name for s in spec.states())]
    hows = ["sum", *(s.merge for s in spec.states())]
    schema = T.StructType([*(leaves.schema[x] for x in spec.dims), T.StructField(FIXED, T.LongType()), T.StructField(IMPLIED, T.LongType()), *(leaves.schema[x] for x in names)])
    rows = leaves.select(*(F.col(x).alias(f"c{i}") for i, x in enumerate(spec.dims)), *(F.col(x).alias(f"v{i}") for i, x in enumerate(names)), *(F.pmod(F.xxhash64(x), F.lit(buckets)).cast("int").alias(f"b{i}") for i, x in enumerate(spec.dims)))
    rows = rows.repartition(min(max(2 * cores, math.ceil(m / DEAL_ROWS)), math.ceil(m / 20_000)))
    dealt = rows.mapInArrow(lambda batches: _deal(batches, n, buckets, hows), "bucket int, rows binary").repartition(min(n * buckets, 8 * cores), "bucket")

    def cut_bucket(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from _cut_bucket(batches, n, buckets, hows, most)

    units = cut(dealt.groupBy("bucket").applyInArrow(cut_bucket, UNITS), "units", **SMALL_GROUPS)
    many = units.agg(F.count_distinct("unit")).first()[0]
    kinds = to_arrow_schema(schema)
    return units.repartition(min(many, 32 * cores), "unit").mapInArrow(lambda batches: _finish(batches, n, hows, kinds), schema)


# ---------------------------------------------------------------- dealing


def _packed(table: pa.Table) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, table.schema, options=pa.ipc.IpcWriteOptions(compression="lz4")) as out:
        out.write_table(table)
    return sink.getvalue().to_pybytes()


def _pieces(table: pa.Table) -> list[bytes]:
    return [_packed(table.slice(i, PIECE_ROWS)) for i in range(0, len(table), PIECE_ROWS)]


def _unpacked(value: pa.Scalar) -> pa.Table:
    return pa.ipc.open_stream(value.as_buffer()).read_all()


def _coded(column: pa.ChunkedArray) -> tuple[np.ndarray, pa.Array]:
    """A number for each value (null is one), and the values by number with a null behind them."""
    found = pa.chunked_array([c.cast(c.type.value_type) if pa.types.is_dictionary(c.type) else c for c in column.chunks]).combine_chunks()
    found = (found.combine_chunks() if isinstance(found, pa.ChunkedArray) else found).dictionary_encode(null_encoding="encode")
    words = pa.concat_arrays([found.dictionary, pa.nulls(1, found.dictionary.type)])
    return found.indices.to_numpy(zero_copy_only=False).astype(np.int32), words


def _suffixes(codes: list[np.ndarray], sizes: list[int]) -> list[np.ndarray]:
    """For each dimension, each row's number among the distinct values from it on, in their order."""
    out, size = [np.zeros(len(codes[0]), np.int32)], 1
    for code, many in zip(reversed(codes), reversed(sizes), strict=True):
        known, ids = np.unique(code.astype(np.int64) * size + out[-1], return_inverse=True)
        size = len(known)
        out.append(ids.astype(np.int32))
    return out[::-1]


def _deal(batches: Iterator[pa.RecordBatch], n: int, buckets: int, hows: list[str]) -> Iterator[pa.RecordBatch]:
    held, size = [], 0
    for batch in batches:
        held.append(batch)
        size += len(batch)
        if size >= DEAL_ROWS:
            yield from _deal_rows(pa.Table.from_batches(held), n, buckets, hows)
            held, size = [], 0
    if size:
        yield from _deal_rows(pa.Table.from_batches(held), n, buckets, hows)


def _deal_rows(rows: pa.Table, n: int, buckets: int, hows: list[str]) -> Iterator[pa.RecordBatch]:
    """For each dimension that can be the first FIXED one, the rows that differ from it on, by bucket of its value."""
    coded = [_coded(rows.column(f"c{i}")) for i in range(n)]
    ids = _suffixes([c for c, _ in coded], [len(w) for _, w in coded])
    merges = [_Merge(how, rows.column(f"v{i}").combine_chunks()) for i, how in enumerate(hows)]
    for i in range(n):
        where = rows.column(f"b{i}").to_numpy()
        order = np.lexsort((ids[i], where))
        begin = np.flatnonzero(np.concatenate([[True], ids[i][order][1:] != ids[i][order][:-1]]))
        first = order[begin]
        columns = {f"c{j}": pa.DictionaryArray.from_arrays(pa.array(coded[j][0][first]), coded[j][1]) for j in range(i, n)}
        columns |= {f"v{k}": pa.array(m.op.reduceat(m.values[order], begin), mask=~np.logical_or.reduceat(m.known[order], begin)).cast(m.type) for k, m in enumerate(merges)}
        mine, where = pa.table(columns), where[first]
        ends = np.flatnonzero(np.concatenate([where[1:] != where[:-1], [True]])) + 1
        begin = 0
        for end in ends:
            part = mine.slice(begin, end - begin)
            part = pa.table({x: _compact(c) if pa.types.is_dictionary(c.type) else c for x, c in zip(part.column_names, part.columns, strict=True)})
            yield pa.RecordBatch.from_pydict({"bucket": pa.array([i * buckets + int(where[begin])], pa.int32()), "rows": pa.array([_packed(part)], pa.binary())})
            begin = end


def _compact(column: pa.ChunkedArray) -> pa.Array:
    """The same values with a dictionary of no others."""
    column = column.combine_chunks()
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    used, ids = np.unique(column.indices.to_numpy(), return_inverse=True)
    return pa.DictionaryArray.from_arrays(pa.array(ids.astype(np.int32)), column.dictionary.take(pa.array(used)))


# ---------------------------------------------------------------- cubing


def _plain(table: pa.Table) -> pa.Table:
    return pa.table({x: c.cast(c.type.value_type) if pa.types.is_dictionary(c.type) else c for x, c in zip(table.column_names, table.columns, strict=True)})


def _cut_bucket(batches: Iterator[pa.RecordBatch], n: int, buckets: int, hows: list[str], most: int) -> Iterator[pa.RecordBatch]:
    """Rows of UNITS: a unit's number, how many pieces it has (0: these are intervals already), and a piece."""
    tables = []
    for batch in batches:
        if len(batch):
            bucket = batch.column("bucket")[0].as_py()
            tables += [_plain(_unpacked(x)) for x in batch.column("rows")]
    rows, number = pa.concat_tables(tables), bucket << 32
    del tables
    units: list[pa.Table] = []
    for done in _Nodes(n, hows, rows, bucket // buckets, 0, True, units, most).run(True):
        found = [(len(p), p) for p in map(_pieces, units)] + ([(0, [x]) for x in _pieces(done)] if done is not None else [])
        units.clear()
        for many, pieces in found:
            yield pa.RecordBatch.from_pydict({"unit": pa.array([number] * len(pieces), pa.int64()), "pieces": pa.array([many] * len(pieces), pa.int32()), "rows": pa.array(pieces, pa.binary())})
            number += 1


def _finish(batches: Iterator[pa.RecordBatch], n: int, hows: list[str], kinds: pa.Schema) -> Iterator[pa.RecordBatch]:
    waiting: dict[int, list[pa.Table]] = {}
    for batch in batches:
        for unit, pieces, rows in zip(*batch.columns, strict=True):
            unit, pieces, table = unit.as_py(), pieces.as_py(), _unpacked(rows)
            if pieces:
                got = waiting.setdefault(unit, [])
                got.append(table)
                if len(got) < pieces:
                    continue
                table = pa.concat_tables(waiting.pop(unit))
                s, fixed, top = (int(x) for x in table.schema.metadata[b"at"].split())
                done = _Nodes(n, hows, table, s, fixed, bool(top)).run()
            else:
                done = [table]
            for part in done:
                columns = [c.cast(k) if pa.types.is_null(c.type) else c for c, k in zip(part.columns, kinds.types, strict=True)]
                yield from pa.table(columns, names=kinds.names).to_batches(BATCH_ROWS)


class _Nodes:
    """Nodes of one task that all have the FIXED dimensions `fixed`; the next one to decide on is `s`.

    `rows`: c0.. (those that are bound or to come), v0.. (states), and for nodes below the top `node` and `implied`.
    """

    def __init__(self, n: int, hows: list[str], rows: pa.Table, s: int, fixed: int, top: bool, units: list[pa.Table] | None = None, most: int = 0):
        self.n, self.units, self.most, self.top, self.s, self.fixed = n, units, most, top, s, fixed
        self.codes, self.words, self.types = [], [], {}
        for d in range(n):
            code, words = _coded(rows.column(f"c{d}")) if f"c{d}" in rows.column_names else (None, None)
            self.codes.append(code)
            self.words.append(words)
        self.merges = [_Merge(how, rows.column(f"v{i}").combine_chunks()) for i, how in enumerate(hows)]
        node = np.zeros(len(rows), np.int64) if top else rows.column("node").to_numpy().astype(np.int64)
        implied = np.zeros(len(rows), np.int32) if top else rows.column("implied").to_numpy()
        del rows
        self.suffix = [None] * s + _suffixes(self.codes[s:], [len(w) for w in self.words[s:]])
        self.bits = [max(1, int(x.max()).bit_length()) if x is not None else 0 for x in self.suffix]
        self.plain = all(m.known.all() for m in self.merges)  # else each state has a second column: is it known?
        states = [m.values for m in self.merges] + ([] if self.plain else [m.known for m in self.merges])
        self.ops = [m.op for m in self.merges] + ([] if self.plain else [np.logical_or] * len(self.merges))
        leaf, node, states = self._merged(np.arange(len(node), dtype=np.int32), node, states, s)
        first = np.flatnonzero(np.concatenate([[True], node[1:] != node[:-1]]))
        self.start = (leaf, node, s, fixed, implied[leaf[first]], states)
        self.held, self.size = [], 0

    def _merged(self, leaf, node, states, s):
        """Rows by node and what they have from s on; equal ones become one."""
        key = node << self.bits[s] | self.suffix[s][leaf]
        bits = len(leaf).bit_length()
        if int(node[-1]).bit_length() + self.bits[s] + bits <= 63:
            key = key << bits | np.arange(len(leaf))
            key.sort()
            order = key & (1 << bits) - 1
            key >>= bits
        else:
            order = np.argsort(key)
            key = key[order]
        leaf, states = leaf[order], [v[order] for v in states]
        new = np.empty(len(key), bool)
        new[0] = True
        np.not_equal(key[1:], key[:-1], out=new[1:])
        if not new.all():
            begin = np.flatnonzero(new)
            key, leaf, states = key[begin], leaf[begin], [op.reduceat(v, begin) for op, v in zip(self.ops, states, strict=True)]
        return leaf, key >> self.bits[s], states

    def run(self, split: bool = False) -> Iterator[pa.Table | None]:
        """The intervals, part by part; with `split`, work that another task should do goes to `units` instead (None: look there)."""
        if split and len(self.start[0]) << (self.n - self.s - 1) <= self.most:
            self._hand_on(*self.start)
            yield None
            return
        todo, top = [(*self.start, split)], self.top
        while todo:
            *nodes, split = todo.pop()
            if split and not top:
                todo += [(*x, False) for x in self._light(*nodes)]
                nodes = self._heavy(*nodes)
            if len(nodes[0]):
                todo += [(*x, split) for x in self._step(*nodes, top)]
            top = False
            if self.units:
                yield None
            if self.size >= BATCH_ROWS:
                yield self._flush()
        if self.size:
            yield self._flush()

    def _some(self, mine, leaf, node, s, fixed, implied, states):
        """These nodes only."""
        rows = mine[node]
        return leaf[rows], (np.cumsum(mine) - 1)[node[rows]], s, fixed, implied[mine], [v[rows] for v in states]

    def _light(self, leaf, node, s, fixed, implied, states):
        """Nodes of up to `most` steps become units; those that make no unit of some size are returned."""
        steps = np.bincount(node, minlength=len(implied)) << (self.n - s)
        light = steps <= self.most
        group = np.where(light, np.cumsum(np.where(light, steps, 0)) // self.most, -1)
        here = []
        for g in np.unique(group[light]):
            part = self._some(group == g, leaf, node, s, fixed, implied, states)
            if len(part[0]) << (self.n - s) > self.most // 16:
                self._hand_on(*part)
            else:
                here.append(part)
        return here

    def _heavy(self, leaf, node, s, fixed, implied, states):
        return self._some(np.bincount(node, minlength=len(implied)) << (self.n - s) > self.most, leaf, node, s, fixed, implied, states)

    def _hand_on(self, leaf, node, s, fixed, implied, states):
        columns = {} if self.top and not fixed else {"node": pa.array(node.astype(np.int32)), "implied": pa.array(implied[node])}
        for d in range(self.n):
            if self.codes[d] is not None:
                columns[f"c{d}"] = self.words[d].take(pa.array(self.codes[d][leaf]))
        columns |= self._states(states)
        table = pa.table(columns)
        table = table.replace_schema_metadata({"at": f"{s} {fixed} {int('node' not in columns)}"})
        self.units.append(table)

    def _states(self, states) -> dict[str, pa.Array]:
        many = len(self.merges)
        return {f"v{i}": pa.array(states[i], mask=None if self.plain else ~states[many + i]).cast(m.type) for i, m in enumerate(self.merges)}

    def _step(self, leaf, node, s, fixed, implied, states, top):
        """Fix s, and skip it, for nodes of several rows each; what is to do after that."""
        behind, bit = (1 << self.n) - (2 << s), 1 << s
        if s == self.n - 1 and not top:  # the rows are the values, and no node has one only
            begin = np.flatnonzero(np.concatenate([[True], node[1:] != node[:-1]]))
            self._emit(fixed | bit, implied[node], leaf, states)
            self._emit(fixed, implied, leaf[begin], [op.reduceat(v, begin) for op, v in zip(self.ops, states, strict=True)])
            return []
        value = self.codes[s][leaf]
        new = np.empty(len(leaf), bool)
        new[0] = True
        np.not_equal(node[1:], node[:-1], out=new[1:])
        new[1:] |= value[1:] != value[:-1]
        begin = np.flatnonzero(new)
        sizes = np.diff(begin, append=len(leaf))
        parent = node[begin]
        several = np.ones(1, bool) if top else np.bincount(parent, minlength=len(implied)) > 1
        child = several[parent]
        single = begin[child & (sizes == 1)]
        self._emit(fixed | bit, implied[node[single]] | behind, leaf[single], [v[single] for v in states])
        todo = []
        if not top:
            below = implied | np.where(several, 0, bit).astype(np.int32)
            less, at, merged = self._merged(leaf, node, states, s + 1)
            alone = np.bincount(at, minlength=len(implied)) == 1
            if alone.any():
                done = alone[at]
                self._emit(fixed, below[alone] | behind, less[done], [v[done] for v in merged])
                go = ~done
                less, merged = less[go], [v[go] for v in merged]
                at, below = (np.cumsum(~alone) - 1)[at[go]], below[~alone]
            if len(less):
                todo.append((less, at, s + 1, fixed, below, merged))
        open_ = child & (sizes > 1)
        if open_.any():
            keep, held = np.repeat(open_, sizes), sizes[open_]
            todo.append((leaf[keep], np.repeat(np.arange(len(held)), held), s + 1, fixed | bit, implied[parent[open_]], [v[keep] for v in states]))
        return todo

    def _emit(self, fixed, implied, leaf, states):
        if len(leaf):
            self.held.append((np.full(len(leaf), fixed, np.int32), implied.astype(np.int32), leaf, states))
            self.size += len(leaf)

    def _flush(self) -> pa.Table:
        fixed, implied, leaf = (np.concatenate([h[i] for h in self.held]) for i in range(3))
        states = [np.concatenate([h[3][i] for h in self.held]) for i in range(len(self.ops))]
        self.held, self.size = [], 0
        bound, columns = fixed | implied, {}
        for d in range(self.n):
            if self.codes[d] is None:  # skipped before this task's first dimension
                columns[f"c{d}"] = None
                continue
            code = self.codes[d][leaf]
            code[bound & 1 << d == 0] = len(self.words[d]) - 1
            columns[f"c{d}"] = self.words[d].take(pa.array(code))
        columns |= {FIXED: pa.array(fixed.astype(np.int64)), IMPLIED: pa.array(implied.astype(np.int64))} | self._states(states)
        return pa.table({x: pa.nulls(len(leaf)) if c is None else c for x, c in columns.items()})
