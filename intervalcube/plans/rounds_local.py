"""The rounds of `cubing` on arrays, for many small nodes within one task.

Dimensions become codes of the bucket's own dictionaries, so every type works alike and null is a code. Rows are
kept as words of mixed radix; one sort for each round brings equal rows and the rows of a node together.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from ..functions.masks import FIXED, IMPLIED
from ..spec import N, CubeSpec

#: Rows that one expansion may make; a larger frontier is worked off in parts, whole nodes at a time.
PART_ROWS = 600_000
NUMBERS = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType)


def supports(leaves: DataFrame, spec: CubeSpec) -> bool:
    """Numeric states that merge by sum, min or max, and a support threshold as the only pruning condition."""
    simple = all(s.merge in ("sum", "min", "max") and isinstance(leaves.schema[s.name].dataType, NUMBERS) for s in spec.states())
    return simple and not (spec.having and spec.having_prunes)


class _Merge:
    """A state column: values with what null counts as, and how groups of sorted rows merge."""

    def __init__(self, how: str, column: pa.Array):
        self.type, self.how = column.type, how
        self.known = np.asarray(column.is_valid())
        kind = np.float64 if pa.types.is_floating(column.type) else np.int64
        info = np.finfo(kind) if kind is np.float64 else np.iinfo(kind)
        blank = {"sum": 0, "min": info.max, "max": info.min}[how]
        self.values = np.where(self.known, column.fill_null(0).to_numpy(zero_copy_only=False).astype(kind), blank)
        self.op = {"sum": np.add, "min": np.minimum, "max": np.maximum}[how]


def finish(part: pa.Table, spec: CubeSpec, expanded: bool = False) -> Iterator[pa.Table]:
    """All intervals below the nodes of a bucket, part by part as they are found: memory holds the frontier, not the result.

    expanded: the rows are expanded and collapsed already.
    """
    n = spec.n
    columns = [part.column(x).combine_chunks().dictionary_encode() for x in spec.dims]
    words = [c.dictionary for c in columns]
    codes = np.stack([np.where(np.asarray(c.indices.is_valid()), c.indices.fill_null(0).to_numpy(zero_copy_only=False), len(c.dictionary)) for c in columns], 1).astype(np.int64)
    radix = [len(w) + 2 for w in words]  # each value, null, and one more for not bound
    names = [N, *(s.name for s in spec.states())]
    merges = [_Merge("sum" if x == N else s.merge, part.column(x).combine_chunks()) for x, s in zip(names, [None, *spec.states()], strict=True)]
    fixed, implied, last = (part.column(x).combine_chunks().to_numpy().astype(np.int64) for x in (FIXED, IMPLIED, "last"))
    values, known = [m.values for m in merges], [m.known for m in merges]

    todo = [(fixed, implied, last, codes, values, known, expanded)]
    while todo:
        fixed, implied, last, codes, values, known, done = todo.pop()
        if not done:
            if spec.max_dims is not None:
                keep = np.bitwise_count(fixed) < spec.max_dims
                fixed, implied, last, codes, values, known = _take(keep, fixed, implied, last, codes, values, known)
            if len(fixed) > 1 and len(fixed) * n > PART_ROWS:
                half = _split(fixed, codes, n)
                if half is not None:
                    todo += [(*_take(half, fixed, implied, last, codes, values, known), False), (*_take(~half, fixed, implied, last, codes, values, known), False)]
                    continue
            fixed, implied, last, codes, values, known = _expand(fixed, implied, last, codes, values, known, radix, spec)
        if not len(fixed):
            continue
        nodes, rest = _round(fixed, implied, last, codes, values, known, radix, merges, spec)
        if len(nodes[0]):
            yield _table(nodes, spec, words, merges, names)
        if len(rest[0]):
            todo.append((*rest, False))


def _take(rows, fixed, implied, last, codes, values, known):
    return fixed[rows], implied[rows], last[rows], codes[rows], [v[rows] for v in values], [k[rows] for k in known]


def _bits(masks: np.ndarray, n: int) -> np.ndarray:
    return (masks[:, None] >> np.arange(n)) & 1 == 1


def _split(fixed: np.ndarray, codes: np.ndarray, n: int) -> np.ndarray | None:
    """Rows of about half of the nodes, or None if there is one node only."""
    key = np.where(_bits(fixed, n), codes, -1)
    mark = fixed * 1_000_003
    for i in range(n):
        mark = mark * 1_000_003 + key[:, i]
    half = mark <= np.median(mark)
    return None if half.all() else half


def _expand(fixed, implied, last, codes, values, known, radix, spec):
    n = spec.n
    bound = _bits(fixed | implied, n)
    parts = []
    wanted = spec.cuboid_masks()
    for d in range(n):
        rows = np.flatnonzero((last < d) & ~bound[:, d])
        grown = fixed[rows] | (1 << d)
        if wanted is not None:
            keep = np.zeros(len(rows), bool)
            for w in wanted:
                keep |= grown & ~w == 0
            rows, grown = rows[keep], grown[keep]
        if len(rows):
            mine = codes[rows]
            for j in range(d):
                mine[~bound[rows, j], j] = radix[j] - 1
            parts.append((grown, implied[rows], np.full(len(rows), d), mine, [v[rows] for v in values], [k[rows] for k in known]))
    if not parts:
        return fixed[:0], implied[:0], last[:0], codes[:0], [v[:0] for v in values], [k[:0] for k in known]
    return (*(np.concatenate([p[i] for p in parts]) for i in range(4)), *([np.concatenate([p[i][s] for p in parts]) for s in range(len(values))] for i in (4, 5)))


def _packed(codes: np.ndarray, radix: list[int]) -> list[np.ndarray]:
    """Columns of codes as as few 62-bit words as hold them without loss."""
    out, size = [], 1
    for i in range(codes.shape[1]):
        if not out or size * radix[i] >= 1 << 62:
            out.append(codes[:, i].copy())
            size = radix[i]
        else:
            out[-1] = out[-1] * radix[i] + codes[:, i]
            size *= radix[i]
    return out


def _round(fixed, implied, last, codes, values, known, radix, merges, spec):
    n = spec.n
    held = _bits(fixed, n)
    heads = _packed(np.where(held, codes, np.array(radix) - 1), radix)
    whole = _packed(codes, radix)
    order = np.lexsort((*whole, *heads, fixed))
    fixed, implied, last, codes, values, known = _take(order, fixed, implied, last, codes, values, known)
    changed = lambda arrays: np.concatenate([[True], np.logical_or.reduce([a[order][1:] != a[order][:-1] for a in arrays])])
    new_node = changed(heads) | np.concatenate([[True], fixed[1:] != fixed[:-1]])
    leaf = np.flatnonzero(new_node | changed(whole))
    values = [m.op.reduceat(v, leaf) for m, v in zip(merges, values, strict=True)]
    known = [np.logical_or.reduceat(k, leaf) for k in known]
    fixed, implied, last, codes = fixed[leaf], implied[leaf], last[leaf], codes[leaf]
    node = np.flatnonzero(new_node[leaf])
    leaves = np.diff(np.concatenate([node, [len(leaf)]]))
    low, high = np.minimum.reduceat(codes, node), np.maximum.reduceat(codes, node)
    behind = np.arange(n)[None, :] > last[node][:, None]
    more = (((low == high) & behind) << np.arange(n)).sum(1)
    got = implied[node] | more
    totals = [m.op.reduceat(v, node) for m, v in zip(merges, values, strict=True)]
    valid = [np.logical_or.reduceat(k, node) for k in known]
    enough = totals[0] >= spec.min_support
    bound = _bits(fixed[node] | got, n)
    blank = np.where(bound, low, np.array(radix) - 1)
    emitted = enough
    wanted = spec.cuboid_masks()
    if wanted is not None:
        meets = np.zeros(len(node), bool)
        for w in wanted:
            meets |= (fixed[node] & ~w == 0) & (w & ~(fixed[node] | got) == 0)
        emitted = enough & meets
    nodes = (fixed[node][emitted], got[emitted], blank[emitted], [t[emitted] for t in totals], [k[emitted] for k in valid])
    go = np.repeat((leaves > 1) & enough, leaves)
    rest = _take(go, fixed, np.repeat(got, leaves), last, codes, values, known)
    return nodes, rest


def _table(nodes, spec, words, merges, names) -> pa.Table:
    fixed, implied, codes, totals, valid = nodes
    columns = {}
    for i, x in enumerate(spec.dims):
        c = codes[:, i]
        columns[x] = words[i].take(pa.array(np.where(c < len(words[i]), c, 0), mask=c >= len(words[i]))) if len(words[i]) else pa.nulls(len(c), words[i].type)
    columns[FIXED], columns[IMPLIED] = pa.array(fixed, pa.int64()), pa.array(implied, pa.int64())
    for name, m, t, k in zip(names, merges, totals, valid, strict=True):
        columns[name] = pa.array(t, mask=~k).cast(m.type)
    return pa.table(columns)
