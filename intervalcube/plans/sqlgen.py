"""DuckDB SQL for cubes and interval cubes of a workload: the full cube with the constancy of each dimension, and one
null-safe join of every cell with its prefix for each dimension."""

from __future__ import annotations

from ..sources.workloads import Workload
from ..spec import CubeSpec

_OPS = {"sum": "sum({0})::BIGINT", "min": "min({0})", "max": "max({0})", "count": "count(*)"}


def aggregates(spec: CubeSpec) -> str:
    parts = ["count(*)::BIGINT AS n_tuples"]
    for m in spec.measures:
        parts.append(f"{_OPS[m.kind].format(m.column)} AS {m.name}")
    return ", ".join(parts)


def _names(spec: CubeSpec) -> str:
    return "".join(f", {x}" for x in ["n_tuples", *(m.name for m in spec.measures)])


def base(w: Workload, where: str = "") -> str:
    return f"SELECT * FROM ({w.sql}) b" + (f" WHERE {where}" if where else "")


def full_cube(w: Workload, spec: CubeSpec, where: str = "", having: str = "") -> str:
    mask = " + ".join(f"((1 - GROUPING({x})) << {i})" for i, x in enumerate(spec.dims))
    return f"SELECT {', '.join(spec.dims)}, ({mask})::BIGINT AS bound_mask, {aggregates(spec)} FROM ({base(w, where)}) t GROUP BY CUBE ({', '.join(spec.dims)})" + (f" HAVING {having}" if having else "")


def leaves(w: Workload, spec: CubeSpec) -> str:
    d = ", ".join(spec.dims)
    return f"SELECT {d}, {aggregates(spec)} FROM ({base(w)}) t GROUP BY {d}"


def interval_ctes(w: Workload, spec: CubeSpec, where: str = "") -> str:
    """WITH clause whose last table `iv` has the intervals."""
    n, d = spec.n, spec.dims
    mask = " + ".join(f"((1 - GROUPING({x})) << {i})" for i, x in enumerate(d))
    const = ", ".join(f"((count(c{i}) = count(*) AND min(c{i}) = max(c{i})) OR count(c{i}) = 0) AS k{i}, min(c{i}) AS m{i}" for i in range(n))
    copies = ", ".join(f"{x} AS c{i}" for i, x in enumerate(d))
    ctes = [f"cells AS (SELECT {', '.join(d)}, ({mask})::BIGINT AS mask, {const}, {aggregates(spec)} FROM (SELECT *, {copies} FROM ({base(w, where)}) s) t GROUP BY CUBE ({', '.join(d)}))"]
    first = 0 if spec.absorb_root else 1
    joins, hits = [], []
    for i in range(first, n):
        least = "" if spec.absorb_root else " AND mask > 0"
        cols = "".join(f", {x} AS p{j}" for j, x in enumerate(d[:i]))
        ctes.append(f"p{i} AS (SELECT mask AS pm{cols}, m{i} AS v FROM cells WHERE mask < {1 << i}{least} AND k{i})")
        on = "".join(f" AND (CASE WHEN (c.mask >> {j}) & 1 = 1 THEN c.{x} END) IS NOT DISTINCT FROM p{i}.p{j}" for j, x in enumerate(d[:i]))
        joins.append(f"LEFT JOIN p{i} ON (c.mask & {(1 << i) - 1}) = p{i}.pm{on}")
        hits.append(i)
    generator = " AND ".join(f"NOT ((c.mask >> {i}) & 1 = 1 AND p{i}.pm IS NOT NULL)" for i in hits) or "TRUE"
    implied = " + ".join(f"(CASE WHEN (c.mask >> {i}) & 1 = 0 AND p{i}.pm IS NOT NULL THEN {1 << i} ELSE 0 END)" for i in hits) or "0"
    dims = ", ".join(f"CASE WHEN (c.mask >> {i}) & 1 = 0 AND p{i}.pm IS NOT NULL THEN p{i}.v ELSE c.{x} END AS {x}" if i in hits else f"c.{x} AS {x}" for i, x in enumerate(d))
    limits = [generator, f"c.n_tuples >= {spec.min_support}"]
    if not spec.emit_apex:
        limits.append("c.mask <> 0")
    if spec.max_dims is not None:
        limits.append(f"bit_count(c.mask) <= {spec.max_dims}")
    if spec.having:
        limits.append(f"({spec.having})")
    values = "".join(f", c.{x}" for x in ["n_tuples", *(m.name for m in spec.measures)])
    ctes.append(f"every AS (SELECT {dims}, c.mask AS fixed_mask, ({implied})::BIGINT AS implied_mask{values} FROM cells c {' '.join(joins)} WHERE {' AND '.join(limits)})")
    wanted = spec.cuboid_masks()
    meets = "TRUE" if wanted is None else " OR ".join(f"((fixed_mask & {w_}) = fixed_mask AND ({w_} & (fixed_mask | implied_mask)) = {w_})" for w_ in wanted)
    ctes.append(f"iv AS (SELECT * FROM every WHERE {meets})")
    return "WITH " + ",\n".join(ctes)


def interval_cube(w: Workload, spec: CubeSpec, where: str = "") -> str:
    return f"{interval_ctes(w, spec, where)}\nSELECT {', '.join(spec.dims)}, fixed_mask, implied_mask{_names(spec)} FROM iv"


def trie_nodes(w: Workload, spec: CubeSpec) -> str:
    """Nodes of the initial trie: prefixes of which the parent has several children, with their common values."""
    d, n = spec.dims, spec.n
    depth = " + ".join(f"(1 - GROUPING({x}))" for x in d)
    copies = ", ".join(f"{x} AS c{i}" for i, x in enumerate(d))
    const = ", ".join(f"(GROUPING({x}) = 0 OR (count(c{i}) = count(*) AND min(c{i}) = max(c{i})) OR count(c{i}) = 0) AS k{i}, min(c{i}) AS m{i}" for i, x in enumerate(d))
    parent = "depth, " + ", ".join(f"CASE WHEN depth > {i + 1} THEN {x} END" for i, x in enumerate(d))
    dims = ", ".join(f"CASE WHEN k{i} THEN m{i} END AS {x}" for i, x in enumerate(d))
    key = " + ".join(f"(CASE WHEN k{i} THEN {1 << i} ELSE 0 END)" for i in range(n))
    values = "".join(f", {x}" for x in ["n_tuples", *(m.name for m in spec.measures)])
    return f"""WITH pre AS (SELECT {', '.join(d)}, ({depth}) AS depth, {const}, {aggregates(spec)}
 FROM (SELECT *, {copies} FROM ({base(w)}) s) t GROUP BY ROLLUP ({', '.join(d)})),
fan AS (SELECT *, count(*) OVER (PARTITION BY {parent}) AS siblings FROM pre WHERE depth > 0)
SELECT {dims}, ({key})::BIGINT AS key_mask, (depth - 1)::INTEGER AS lead{values} FROM fan WHERE depth = 1 OR siblings > 1"""


def prefix_nodes(w: Workload, spec: CubeSpec) -> str:
    d = spec.dims
    depth = " + ".join(f"(1 - GROUPING({x}))" for x in d)
    return f"SELECT * FROM (SELECT {', '.join(d)}, ({depth})::INTEGER AS depth, {aggregates(spec)} FROM ({base(w)}) t GROUP BY ROLLUP ({', '.join(d)})) r WHERE depth > 0"


def closed_cells(w: Workload, spec: CubeSpec) -> str:
    """All cells with what tells whether a dimension is constant among their tuples (k0.., m0..) and the mask of those that are."""
    d = spec.dims
    mask = " + ".join(f"((1 - GROUPING({x})) << {i})" for i, x in enumerate(d))
    copies = ", ".join(f"{x} AS c{i}" for i, x in enumerate(d))
    const = ", ".join(f"((count(c{i}) = count(*) AND min(c{i}) = max(c{i})) OR count(c{i}) = 0) AS k{i}, min(c{i}) AS m{i}" for i in range(spec.n))
    upper = " + ".join(f"(CASE WHEN k{i} THEN {1 << i} ELSE 0 END)" for i in range(spec.n))
    return f"SELECT *, ({upper})::BIGINT AS upper_mask FROM (SELECT {', '.join(d)}, ({mask})::BIGINT AS mask, {const}, {aggregates(spec)} FROM (SELECT *, {copies} FROM ({base(w)}) s) t GROUP BY CUBE ({', '.join(d)})) z"


def closures(w: Workload, spec: CubeSpec) -> str:
    """Quotient classes: cells by the values that all their tuples share."""
    d = spec.dims
    dims = ", ".join(f"CASE WHEN k{i} THEN m{i} END AS {x}" for i, x in enumerate(d))
    values = "".join(f", max({x}) AS {x}" for x in ["n_tuples", *(m.name for m in spec.measures)])
    inner = "".join(f", {x}" for x in ["n_tuples", *(m.name for m in spec.measures)])
    return f"""WITH cells AS ({closed_cells(w, spec)}),
closed AS (SELECT {dims}, upper_mask, mask{inner} FROM cells)
SELECT {', '.join(d)}, upper_mask, count(*)::BIGINT AS cells{values} FROM closed GROUP BY {', '.join(d)}, upper_mask"""
