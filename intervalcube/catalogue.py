"""The library's queries by name, each with SQL for DuckDB where SQL can express it.

Dimensions come out as text (null: not bound, or null itself; the masks tell which), so that both engines' results compare.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import metrics
from .baselines import cubes as B
from .functions import lattice
from .functions.masks import BOUND, FIXED, IMPLIED
from .operators import agg, join, sets, window
from .plans import counting, cubing, estimate, query, sqlgen, trie
from .plans.leaves import build_leaves, reduction_chain
from .sources import workloads as W
from .sources.served import register as register_source
from .sources.storage import cut, load_table, shared_dir
from .sources.workloads import Workload
from .spec import N, CubeSpec, Measure
from .streaming import live

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
_SQL: dict[str, Callable[[], str]] = {}


def _add(name: str, run: Query, sql: Callable[[], str] | None = None) -> None:
    QUERIES[name] = run
    if sql is not None:
        _SQL[name] = sql


def oracle_sql() -> dict[str, str]:
    return {name: make() for name, make in _SQL.items()}


def as_text(df: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    return df.select(*(F.col(c).cast("string").alias(c) if c in dims else F.col(c) for c in df.columns))


def sql_text(sql: str, dims: tuple[str, ...]) -> str:
    return f"SELECT * REPLACE ({', '.join(f'CAST({x} AS VARCHAR) AS {x}' for x in dims)}) FROM ({sql}) q"


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.GEO
    return query.IntervalCube.build(w.base(spark, sf_dir), w.spec()).render()


# ---------------------------------------------------------------- interval cubes


def _interval(name: str, w: Workload, spec: CubeSpec, strategy: str = "hybrid", where: str = "", **options) -> None:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        base = w.base(spark, sf)
        base = base.where(where) if where else base
        return as_text(cubing.interval_cube(base, spec, strategy, **options), spec.dims)

    _add(name, run, lambda: sql_text(sqlgen.interval_cube(w, spec, where), spec.dims))


_interval("interval_cube_geo_desc", W.GEO, W.GEO.spec())
_interval("interval_cube_geo_asc", W.GEO, W.GEO.spec("asc"))
_interval("interval_cube_geo_given", W.GEO, W.GEO.spec(("s_nationkey", "l_returnflag", "l_suppkey", "n_regionkey", "l_linestatus")))
_interval("interval_cube_geo_relational", W.GEO, W.GEO.spec(), "relational")
_interval("interval_cube_geo_local", W.GEO, W.GEO.spec(), "local")
_interval("interval_cube_geo_hybrid", W.GEO, W.GEO.spec(), "hybrid", local_rows=50)
_interval("interval_cube_geo_waves", W.GEO, W.GEO.spec(), "hybrid", local_rows=50, waves=True)
_interval("interval_cube_geo_declarative", W.GEO, W.GEO.spec(), "declarative")
_interval("interval_cube_parts", W.PARTS, W.PARTS.spec())
_interval("interval_cube_orders", W.ORDERS, W.ORDERS.spec())
_interval("interval_cube_events", W.EVENTS, W.EVENTS.spec())
_interval("interval_cube_docs", W.DOCS, W.DOCS.spec())
_interval("interval_cube_dense", W.DENSE, W.DENSE.spec())
_interval("interval_cube_absorbed_root", W.GEO, W.GEO.spec(absorb_root=True), where="s_nationkey = 7 OR l_suppkey IN (1, 2)")
_interval("interval_cube_one_nation", W.GEO, W.GEO.spec(absorb_root=True), where="n_regionkey = 1")
_interval("interval_cube_max_dims", W.PARTS, W.PARTS.spec(max_dims=2))
_interval("interval_cube_selected_cuboids", W.ORDERS, W.ORDERS.spec(cuboids=(("o_custkey", "o_orderstatus"), ("c_nationkey", "order_month"), ("c_mktsegment",))))
_interval("iceberg_intervals_k8", W.ORDERS, W.ORDERS.spec(min_support=8))
_interval("iceberg_sum", W.PARTS, W.PARTS.spec(having="sum_quantity >= 500", having_prunes=True))
_interval("example_intervals", W.SALES, W.SALES.spec())
for _k in (1, 2, 4, 8, 16):
    _interval(f"iceberg_sweep_geo_k{_k}", W.GEO, W.GEO.spec(min_support=_k))
    _interval(f"iceberg_sweep_parts_k{_k}", W.PARTS, W.PARTS.spec(min_support=_k))
    _interval(f"iceberg_sweep_orders_k{_k}", W.ORDERS, W.ORDERS.spec(min_support=_k))
_interval("first_example_intervals", W.FIRST_SALES, W.FIRST_SALES.spec())
for _name, _args in {"d2": (2, 100, 1.5), "d4": (4, 100, 1.5), "d6": (6, 100, 1.5), "skew0": (6, 100, 0.0), "skew3": (6, 100, 3.0), "card10": (6, 10, 1.5), "card1000": (6, 1000, 1.5)}.items():
    _interval(f"interval_cube_zipf_{_name}", W.zipf(*_args), W.zipf(*_args).spec())
for _t in ("conversations", "pages", "benchmark", "embeddings"):
    _interval(f"interval_cube_{_t}", W.misc(_t), W.misc(_t).spec())


# ---------------------------------------------------------------- full cubes and baselines


def _full(name: str, w: Workload, make: Callable[[DataFrame, CubeSpec], DataFrame], spec: CubeSpec | None = None, having: str = "") -> None:
    s = spec or w.spec()
    _add(name, lambda spark, sf: as_text(make(w.base(spark, sf), s), s.dims), lambda: sql_text(sqlgen.full_cube(w, s, having=having), s.dims))


for _w in (W.GEO, W.PARTS, W.ORDERS, W.EVENTS, W.DOCS):
    _full(f"full_cube_{_w.name}", _w, B.full_cube)
_full("example_cells", W.SALES, B.full_cube)
_full("first_example_cells", W.FIRST_SALES, B.full_cube)
_full("full_cube_lattice_geo", W.GEO, lambda df, s: B.full_cube(df, s, "lattice"))
_full("bottom_up_geo", W.GEO, lambda df, s: B.bottom_up_cube(df, s, collapse_duplicates=True))
_full("bottom_up_iceberg", W.ORDERS, B.bottom_up_cube, W.ORDERS.spec(min_support=8), "count(*) >= 8")
_full("level_wise_iceberg", W.ORDERS, B.level_wise_cube, W.ORDERS.spec(min_support=8), "count(*) >= 8")
_full("prefix_tree_cube", W.GEO, B.prefix_tree_cube, W.GEO.spec("asc"))
_full("prefix_tree_cube_local", W.GEO, lambda df, s: B.prefix_tree_cube(df, s, local=True), W.GEO.spec("asc"))
_full("prefix_tree_iceberg", W.ORDERS, B.prefix_tree_cube, W.ORDERS.spec("asc", min_support=8), "count(*) >= 8")
_full("star_tree_iceberg", W.ORDERS, B.star_tree_cube, W.ORDERS.spec(min_support=8), "count(*) >= 8")
_full("star_tree_full", W.GEO, B.star_tree_cube)
_full("iceberg_cube_k8", W.EVENTS, lambda df, s: B.iceberg_cube(df, s, 8), None, "count(*) >= 8")
_full("expand_geo", W.GEO, lambda df, s: query.IntervalCube.build(df, s).expand())
_full("expand_docs", W.DOCS, lambda df, s: query.IntervalCube.build(df, s).expand())
_full("expand_orders", W.ORDERS, lambda df, s: query.IntervalCube.build(df, s).expand())
_full("expand_condensed_geo", W.GEO, lambda df, s: lattice.interval_cells(B.condensed_cube(df, s), s))

_add("quotient_classes_geo", lambda spark, sf: as_text(B.quotient_cube(W.GEO.base(spark, sf), W.GEO.spec()), W.GEO.dims), lambda: sql_text(sqlgen.closures(W.GEO, W.GEO.spec()), W.GEO.dims))
_add("quotient_classes_docs", lambda spark, sf: as_text(B.quotient_cube(W.DOCS.base(spark, sf), W.DOCS.spec()), W.DOCS.dims), lambda: sql_text(sqlgen.closures(W.DOCS, W.DOCS.spec()), W.DOCS.dims))


def _star_sql() -> str:
    s, k = W.ORDERS.spec(), 200
    often = ", ".join(f"count(*) OVER (PARTITION BY {x}) AS n{i}" for i, x in enumerate(s.dims))
    dims = ", ".join(f"CASE WHEN n{i} >= {k} THEN {x} END AS {x}" for i, x in enumerate(s.dims))
    mask = " + ".join(f"(CASE WHEN n{i} < {k} THEN {1 << i} ELSE 0 END)" for i in range(s.n))
    return sql_text(f"SELECT {', '.join(s.dims)}, star_mask, count(*)::BIGINT AS n_tuples, sum(cents)::BIGINT AS sum_cents FROM (SELECT {dims}, ({mask})::BIGINT AS star_mask, cents FROM (SELECT *, {often} FROM ({W.ORDERS.sql}) a) b) c GROUP BY {', '.join(s.dims)}, star_mask", s.dims)


_add("star_reduced_base", lambda spark, sf: as_text(B.star_reduce(W.ORDERS.base(spark, sf), W.ORDERS.spec(), 200), W.ORDERS.dims), _star_sql)


def _condensed_sql(w: Workload) -> str:
    """Cells of several tuples, and of single-tuple cells those whose prefix without the last dimension has several."""
    s = w.spec()
    d, n = s.dims, s.n
    mask = " + ".join(f"((1 - GROUPING({x})) << {i})" for i, x in enumerate(d))
    copies = ", ".join(f"{x} AS c{i}" for i, x in enumerate(d))
    mins = ", ".join(f"min(c{i}) AS m{i}" for i in range(n))
    values = "".join(f", c.{m.name}" for m in s.measures)
    top = "(CASE " + " ".join(f"WHEN mask >= {1 << i} THEN {1 << i}" for i in range(n - 1, -1, -1)) + " ELSE 0 END)"
    key = lambda t, m: " AND ".join(f"(CASE WHEN ({m} >> {i}) & 1 = 1 THEN {t}.{x} END) IS NOT DISTINCT FROM p.{x}" for i, x in enumerate(d))
    dims = ", ".join(f"CASE WHEN c.n_tuples = 1 AND ({1 << i} > c.top) AND c.mask > 0 THEN c.m{i} ELSE c.{x} END AS {x}" for i, x in enumerate(d))
    cells = f"SELECT *, {top} AS top FROM (SELECT {', '.join(d)}, ({mask})::BIGINT AS mask, {mins}, {sqlgen.aggregates(s)} FROM (SELECT *, {copies} FROM ({w.sql}) a) b GROUP BY CUBE ({', '.join(d)})) x"
    implied = f"CASE WHEN c.n_tuples = 1 AND c.mask > 0 THEN {(1 << n) - 1} & ~(2 * c.top - 1) ELSE 0 END"
    sql = f"WITH cells AS ({cells}) SELECT {dims}, c.mask AS fixed_mask, ({implied})::BIGINT AS implied_mask, c.n_tuples{values} FROM cells c LEFT JOIN cells p ON p.mask = xor(c.mask, c.top) AND {key('c', 'xor(c.mask, c.top)')} WHERE c.mask = 0 OR p.n_tuples > 1"
    return sql_text(sql, d)


# the first is dense, so nothing is condensed there; most cells of the others have a single tuple
for _w in (W.GEO, W.EVENTS, W.DOCS):
    _add(f"condensed_cube_{_w.name}", lambda spark, sf, w=_w: as_text(B.condensed_cube(w.base(spark, sf), w.spec()), w.dims), lambda w=_w: _condensed_sql(w))


def _lower_sql() -> str:
    """Cells all of whose parents have more tuples: a parent with as many has the same ones."""
    w, s = W.GEO, W.GEO.spec()
    d = s.dims
    joins = " ".join(f"LEFT JOIN cells p{i} ON (c.mask >> {i}) & 1 = 1 AND p{i}.mask = c.mask - {1 << i}" + "".join(f" AND p{i}.{x} IS NOT DISTINCT FROM c.{x}" for j, x in enumerate(d) if j != i) for i in range(s.n))
    more = " AND ".join(f"(p{i}.n_tuples IS NULL OR p{i}.n_tuples > c.n_tuples)" for i in range(s.n))
    return sql_text(f"WITH cells AS ({sqlgen.closed_cells(w, s)}) SELECT {', '.join(f'c.{x}' for x in d)}, c.mask AS bound_mask, c.upper_mask FROM cells c {joins} WHERE {more}", d)


_add("quotient_lower_bounds_geo", lambda spark, sf: as_text(B.lower_bounds(W.GEO.base(spark, sf), W.GEO.spec()), W.GEO.dims), _lower_sql)


def _class_steps(values: str = "{}") -> str:
    """The steps of a class's path in SQL: a list of (dimension, value)."""
    return "list_filter([" + ", ".join(f"CASE WHEN (upper_mask >> {i}) & 1 = 1 THEN {{'d': {i}, 'v': coalesce(CAST({values.format(x, i=i)} AS VARCHAR), '\\N')}} END" for i, x in enumerate(W.GEO.dims)) + "], lambda x: x IS NOT NULL)"


def _class_index_sql() -> str:
    path = "array_to_string(list_transform(steps[1:{0}], lambda x: x.d || '=' || x.v), '|')"
    rows = f"SELECT *, unnest(range(1, len(steps) + 1))::INTEGER AS depth FROM (SELECT {_class_steps()} AS steps FROM ({sqlgen.closures(W.GEO, W.GEO.spec())}) c) s"
    return f"SELECT DISTINCT {path.format('depth - 1')} AS parent, depth, steps[depth].d::INTEGER AS dimension, steps[depth].v AS value, {path.format('depth')} AS path FROM ({rows}) r"


_add("class_index_geo", lambda spark, sf: B.class_index(B.quotient_cube(W.GEO.base(spark, sf), W.GEO.spec()), W.GEO.spec()), _class_index_sql)


def _class_lookup(spark: SparkSession, sf: str) -> DataFrame:
    base, s = W.GEO.base(spark, sf), W.GEO.spec()
    cells = B.full_cube(base, s).select(*s.dims, BOUND)
    return as_text(B.class_lookup(B.quotient_cube(base, s), B.class_links(base, s), cells, s).drop("upper_mask"), s.dims)


_add("class_lookup", _class_lookup, lambda: sql_text(sqlgen.full_cube(W.GEO, W.GEO.spec()), W.GEO.dims))
_add("coalesced_tree_stats", lambda spark, sf: B.coalesced_tree(W.GEO.base(spark, sf), W.GEO.spec()))
_add("approx_cube_geo", lambda spark, sf: as_text(B.approx_cube(W.GEO.base(spark, sf), W.GEO.spec(), 0.1, 1), W.GEO.dims))


# ---------------------------------------------------------------- leaves and tries


def _leaves(w: Workload) -> Query:
    return lambda spark, sf: as_text(build_leaves(w.base(spark, sf), w.spec()), w.dims)


for _w in (W.PARTS, W.DOCS):
    _add(f"leaves_{_w.name}", _leaves(_w), lambda w=_w: sql_text(sqlgen.leaves(w, w.spec()), w.dims))
for _w in (W.GEO, W.ORDERS, W.EVENTS):
    _add(f"trie_nodes_{_w.name}", lambda spark, sf, w=_w: as_text(trie.nodes_of(w.base(spark, sf), w.spec()).drop("leaves"), w.dims), lambda w=_w: sql_text(sqlgen.trie_nodes(w, w.spec()), w.dims))
_add("prefix_nodes_geo", lambda spark, sf: as_text(trie.prefix_nodes(build_leaves(W.GEO.base(spark, sf), W.GEO.spec()), W.GEO.spec()), W.GEO.dims), lambda: sql_text(sqlgen.prefix_nodes(W.GEO, W.GEO.spec()), W.GEO.dims))


def _node_ratio_sql(w: Workload) -> str:
    s = w.spec()
    return f"SELECT t AS trie_nodes, p AS prefix_nodes, round(t / p, 6) AS node_ratio FROM (SELECT count(*) AS t FROM ({sqlgen.trie_nodes(w, s)}) a) x, (SELECT count(*) AS p FROM ({sqlgen.prefix_nodes(w, s)}) b) y"


for _w in (W.GEO, W.PARTS, W.EVENTS):
    _add(f"node_ratio_{_w.name}", lambda spark, sf, w=_w: metrics.node_ratio(w.base(spark, sf), w.spec()), lambda w=_w: _node_ratio_sql(w))
_add("trie_stats_orders", lambda spark, sf: trie.trie_stats(trie.nodes_of(W.ORDERS.base(spark, sf), W.ORDERS.spec()), W.ORDERS.spec()).select("nodes", "leaves", "interior", "interior_bound"), lambda: f"SELECT count(*) AS nodes, count(*) FILTER (key_mask = 63) AS leaves, count(*) FILTER (key_mask <> 63) AS interior, count(*) FILTER (key_mask = 63) - 1 AS interior_bound FROM ({sqlgen.trie_nodes(W.ORDERS, W.ORDERS.spec())}) t")
_add("trie_validation_geo", lambda spark, sf: trie.validate_trie(trie.nodes_of(W.GEO.base(spark, sf), W.GEO.spec()), build_leaves(W.GEO.base(spark, sf), W.GEO.spec()), W.GEO.spec()), lambda: "SELECT unnest(['leaves are the distinct tuples', 'siblings differ on the lead', 'leads belong to the key', 'depth', 'interior nodes have several children']) AS property, 0::BIGINT AS violations")
_add("node_intervals_geo", lambda spark, sf: as_text(trie.node_intervals(trie.nodes_of(W.GEO.base(spark, sf), W.GEO.spec()), W.GEO.spec()), W.GEO.dims), lambda: sql_text(f"{sqlgen.interval_ctes(W.GEO, W.GEO.spec())} SELECT {', '.join(W.GEO.dims)}, fixed_mask, implied_mask, n_tuples, sum_quantity, min_cents, max_cents FROM iv WHERE (fixed_mask & 1) = 1 AND NOT EXISTS (SELECT 1 FROM range(5) r(i) WHERE fixed_mask > (1 << i) AND ((fixed_mask | implied_mask) >> i) & 1 = 0)", W.GEO.dims))


def _node_intervals_sql() -> str:
    return f"{sqlgen.interval_ctes(W.GEO, W.GEO.spec())} SELECT * FROM iv WHERE (fixed_mask & 1) = 1 AND NOT EXISTS (SELECT 1 FROM range(5) r(i) WHERE fixed_mask > (1 << i) AND ((fixed_mask | implied_mask) >> i) & 1 = 0)"


def _implications_sql() -> str:
    maps = lambda mask: "'{' || array_to_string(list_filter([" + ", ".join(f"CASE WHEN ({mask} >> {i}) & 1 = 1 THEN '\"{x}\":\"' || CAST({x} AS VARCHAR) || '\"' END" for i, x in enumerate(W.GEO.dims)) + "], lambda t: t IS NOT NULL), ',') || '}'"
    return f"SELECT {maps('fixed_mask')} AS given, {maps('implied_mask')} AS implied, fixed_mask, implied_mask, n_tuples FROM ({_node_intervals_sql()}) n WHERE implied_mask <> 0"


_add("implications_geo", lambda spark, sf: trie.implications(trie.nodes_of(W.GEO.base(spark, sf), W.GEO.spec()), W.GEO.spec()).select(F.to_json("given").alias("given"), F.to_json("implied").alias("implied"), FIXED, IMPLIED, N), _implications_sql)


def _dependencies_sql() -> str:
    w = W.PARTS
    parts = [f"SELECT '{a}' AS determinant, '{b}' AS dependent WHERE (SELECT max(k) FROM (SELECT count(DISTINCT {b}) AS k FROM ({w.sql}) t GROUP BY {a}) u) = 1" for a in w.dims for b in w.dims if a != b]
    return " UNION ALL ".join(parts)


_add("dependencies_parts", lambda spark, sf: trie.dependencies(W.PARTS.base(spark, sf), W.PARTS.dims), _dependencies_sql)
_add("implies_supplier", lambda spark, sf: trie.implies(W.GEO.base(spark, sf), {"l_suppkey": 7}, "s_nationkey"), lambda: f"SELECT min(s_nationkey) = max(s_nationkey) AS implied, min(s_nationkey)::VARCHAR AS value, count(*) AS tuples FROM ({W.GEO.sql}) t WHERE l_suppkey = 7")


def _reduced(spark: SparkSession, sf: str) -> DataFrame:
    s = W.PARTS.spec()
    chain = reduction_chain(build_leaves(W.PARTS.base(spark, sf), s), s)
    return as_text(chain[2], s.dims)


_add("reduced_leaves_parts", _reduced, lambda: sql_text(f"SELECT p_size, p_brand, p_type, l_returnflag, count(*)::BIGINT AS n_tuples, sum(quantity)::BIGINT AS sum_quantity FROM ({W.PARTS.sql}) t GROUP BY ALL", W.PARTS.dims[2:]))


# ---------------------------------------------------------------- measures

#: Every kind of measure, and what it is in SQL over the base rows.
_KINDS = {
    Measure("count"): "count(*)", Measure("count_if", "quantity > 25", "many"): "count_if(quantity > 25)", Measure("sum", "quantity"): "sum(quantity)::BIGINT", Measure("min", "cents"): "min(cents)", Measure("max", "cents"): "max(cents)",
    Measure("any_value", "l_suppkey", "some_supplier"): "min(l_suppkey)", Measure("bool_and", "quantity > 1", "all_several"): "bool_and(quantity > 1)", Measure("bool_or", "quantity > 49", "one_full"): "bool_or(quantity > 49)", Measure("bit_or", "quantity"): "bit_or(quantity)",
    Measure("min_by", "quantity", "of_cheapest", by="cents"): "min({'b': cents, 'v': quantity}).v", Measure("max_by", "quantity", "of_dearest", by="cents"): "max({'b': cents, 'v': quantity}).v",
    Measure("avg", "quantity"): "avg(quantity)", Measure("var_pop", "quantity"): "var_pop(quantity)", Measure("stddev_pop", "quantity"): "stddev_pop(quantity)", Measure("covar_pop", "quantity", "covariance", by="l_suppkey"): "covar_pop(quantity, l_suppkey)",
    Measure("distinct", "quantity"): "count(DISTINCT quantity)", Measure("percentile", "quantity", "median"): "quantile_cont(quantity, 0.5)",
}
_FLOATING = {"avg", "var_pop", "stddev_pop", "covar_pop", "percentile"}


def _kinds_spec() -> CubeSpec:
    return replace(W.GEO.spec(("s_nationkey", "n_regionkey", "l_linestatus")), measures=tuple(_KINDS))


def _measure_kinds(spark: SparkSession, sf: str) -> DataFrame:
    s = _kinds_spec()
    cells = query.IntervalCube.build(W.GEO.base(spark, sf), s).expand()
    shown = [F.round(m.name, 3).alias(m.name) if m.kind in _FLOATING else F.col(m.name) for m in s.measures]
    return as_text(cells.select(*s.dims, BOUND, N, *shown), s.dims)


def _measure_kinds_sql() -> str:
    s = _kinds_spec()
    mask = " + ".join(f"((1 - GROUPING({x})) << {i})" for i, x in enumerate(s.dims))
    shown = ", ".join(f"round({sql}, 3) AS {m.name}" if m.kind in _FLOATING else f"{sql} AS {m.name}" for m, sql in _KINDS.items())
    return sql_text(f"SELECT {', '.join(s.dims)}, ({mask})::BIGINT AS bound_mask, count(*) AS n_tuples, {shown} FROM ({W.GEO.sql}) t GROUP BY CUBE ({', '.join(s.dims)})", s.dims)


_add("measure_kinds", _measure_kinds, _measure_kinds_sql)


def _ratio_sql(w: Workload, s: CubeSpec) -> str:
    return f"{sqlgen.interval_ctes(w, s)} SELECT count(*) AS intervals, sum(1 << bit_count(implied_mask))::BIGINT AS cells, round(count(*) / sum(1 << bit_count(implied_mask)), 6) AS tuple_ratio FROM iv"


_RATIOS = {w.name: w for w in (W.GEO, W.PARTS, W.ORDERS, W.EVENTS, W.DOCS, W.DENSE)}


def _both_orders(spark: SparkSession, sf: str, name: str, w: Workload) -> DataFrame:
    desc, asc = (row.select(F.lit(name).alias("workload"), F.lit(order).alias("dim_order"), "intervals", "cells", "tuple_ratio") for row, order in zip(metrics.tuple_ratios(w.base(spark, sf), [w.spec(), w.spec("asc")]), ("desc", "asc"), strict=True))
    return desc.unionByName(asc)


def _ratio_table(spark: SparkSession, sf: str) -> DataFrame:
    out = None
    for name, w in _RATIOS.items():
        rows = _both_orders(spark, sf, name, w)
        out = rows if out is None else out.unionByName(rows)
    return out


_add("tuple_ratio_table", _ratio_table, lambda: " UNION ALL ".join(f"SELECT '{n}' AS workload, '{o}' AS dim_order, * FROM ({_ratio_sql(w, w.spec(None if o == 'desc' else 'asc'))}) r" for n, w in _RATIOS.items() for o in ("desc", "asc")))
_add("estimate_orders", lambda spark, sf: estimate.intervals(W.ORDERS.base(spark, sf), W.ORDERS.spec(), fractions=(0.2, 0.4)))
_add("cells_per_interval", lambda spark, sf: metrics.cells_per_interval(cubing.interval_cube(W.PARTS.base(spark, sf), W.PARTS.spec())), lambda: f"{sqlgen.interval_ctes(W.PARTS, W.PARTS.spec())} SELECT round(avg(1 << bit_count(implied_mask)), 6) AS mean_cells, max(1 << bit_count(implied_mask))::BIGINT AS most_cells FROM iv")
_add("optimality_gap", lambda spark, sf: metrics.optimality_gap(W.GEO.base(spark, sf), W.GEO.spec()), lambda: f"SELECT i AS intervals, c AS classes, round(i / c, 6) AS gap FROM (SELECT count(*) AS i FROM ({sqlgen.interval_cube(W.GEO, W.GEO.spec())}) a) x, (SELECT count(*) AS c FROM ({sqlgen.closures(W.GEO, W.GEO.spec())}) b) y")
_add("cube_stats_calls_merges", lambda spark, sf: spark.createDataFrame([metrics.local_stats(W.FIRST_SALES.base(spark, sf), W.FIRST_SALES.spec())]))


#: Points of a sweep that are counted at a time.
SIDE_BY_SIDE = 3


def _sweep(points: dict[str, Workload]) -> Query:
    """Random numbers are drawn once for all points; a table with the columns of a wider one comes from that one's leaves. Points are
    counted side by side, as the last tasks of a count leave cores idle."""

    def run(spark: SparkSession, sf: str) -> DataFrame:
        numbers = cut(W.uniforms(spark, sf, max(len(w.dims) for w in points.values())), "numbers")
        leaves, rows, out = {}, {}, None
        with ThreadPoolExecutor(SIDE_BY_SIDE) as pool:
            for name, w in sorted(points.items(), key=lambda x: -len(x[1].dims)):
                leaves[w.family] = counting.distinct_leaves(leaves[w.family] if w.family in leaves else w.drawn(numbers), w.dims)
                rows[name] = pool.submit(counting.tuple_ratio, leaves[w.family], w.spec())
        for name in points:
            row = rows[name].result().select(F.lit(name).alias("point"), "intervals", "cells", "tuple_ratio")
            out = row if out is None else out.unionByName(row)
        return out

    return run


def _sweep_sql(points: dict[str, Workload]) -> str:
    return " UNION ALL ".join(f"SELECT '{n}' AS point, * FROM ({_ratio_sql(w, w.spec())}) r" for n, w in points.items())


#: The experiments' own parameters over all rows; SQL only where DuckDB needs seconds.
_SWEEPS = {
    "effectiveness_sweep": {f"dims{d}": W.zipf(d, 100, 1.5) for d in W.EFFECTIVENESS},
    "skew_sweep": {f"zipf{t}": W.zipf(6, 100, t) for t in W.SKEW},
    "sparsity_sweep": {f"card{c}": W.zipf(6, c, 1.5) for c in W.SPARSITY},
    "scale_sweep": {f"share{k}of{W.SHARES}": W.zipf(10, c, 1.5, share=k) for k, c in W.SCALE},
}
for _name, _points in _SWEEPS.items():
    _add(_name, _sweep(_points), (lambda p=_points: _sweep_sql(p)) if _name.startswith("skew") else None)


_NODE_POINTS = {f"dims{d}": W.zipf(d, 100, 1.5) for d in (2, 4, 6)} | {f"zipf{t}": W.zipf(4, 100, t) for t in (0.0, 3.0)} | {f"card{c}": W.zipf(4, c, 1.5) for c in (10, 1000)}


def _node_sweep(spark: SparkSession, sf: str) -> DataFrame:
    out = None
    for name, w in _NODE_POINTS.items():
        row = metrics.node_ratio(w.base(spark, sf), w.spec()).select(F.lit(name).alias("point"), "trie_nodes", "prefix_nodes", "node_ratio")
        out = row if out is None else out.unionByName(row)
    return out


_add("node_ratio_sweep", _node_sweep, lambda: " UNION ALL ".join(f"SELECT '{n}' AS point, * FROM ({_node_ratio_sql(w)}) r" for n, w in _NODE_POINTS.items()))


def _weather_counts(spark: SparkSession, sf: str) -> DataFrame:
    """Rows of each cuboid over seven of the nine dimensions, in one order, for SQL; `interval_cube_weather_*` have all nine."""
    s = replace(W.WEATHER.spec(), dims=W.WEATHER.dims[:5] + W.WEATHER.dims[7:])
    cube = cubing.interval_cube(W.WEATHER.base(spark, sf), s)
    return lattice.interval_cells(cube.select(*s.dims, FIXED, IMPLIED, N), s).groupBy(BOUND).agg(F.count(F.lit(1)).cast("long").alias("cells"), F.sum(N).cast("long").alias("tuples"))


def _weather_sql() -> str:
    s = replace(W.WEATHER.spec(), dims=W.WEATHER.dims[:5] + W.WEATHER.dims[7:])
    return f"SELECT bound_mask, count(*) AS cells, sum(n_tuples)::BIGINT AS tuples FROM ({sqlgen.full_cube(W.WEATHER, s)}) t GROUP BY bound_mask"


_add("weather_like_counts", _weather_counts, _weather_sql)

# all nine dimensions, as text before they are cubed: there are fewer leaves than intervals; no SQL, as DuckDB would join millions of cells nine times
for _order in ("desc", "asc"):
    _add(f"interval_cube_weather_{_order}", lambda spark, sf, o=_order: cubing.interval_cube(as_text(W.WEATHER.base(spark, sf), W.WEATHER.dims), W.WEATHER.spec(None if o == "desc" else o)))


def _weather_ratio(spark: SparkSession, sf: str) -> DataFrame:
    return _both_orders(spark, sf, "weather_like", W.WEATHER)


_add("tuple_ratio_weather", _weather_ratio)


# ---------------------------------------------------------------- using a cube


def _geo(spark: SparkSession, sf: str) -> query.IntervalCube:
    return query.IntervalCube.build(W.GEO.base(spark, sf), W.GEO.spec())


def _grouped(by: str, where: str = "", values: str = "count(*)::BIGINT AS n_tuples, sum(quantity)::BIGINT AS sum_quantity, min(cents) AS min_cents, max(cents) AS max_cents") -> str:
    return f"SELECT {by}, {values} FROM ({W.GEO.sql}) t" + (f" WHERE {where}" if where else "") + f" GROUP BY {by}"


_add("cell_lookup", lambda spark, sf: _geo(spark, sf).cell(s_nationkey=7, l_returnflag="R"), lambda: _grouped("s_nationkey, l_returnflag", "s_nationkey = 7 AND l_returnflag = 'R'"))
_add("cuboid_from_intervals", lambda spark, sf: _geo(spark, sf).cuboid("s_nationkey", "l_linestatus"), lambda: _grouped("s_nationkey, l_linestatus"))
_add("rollup_path", lambda spark, sf: _geo(spark, sf).rollup({"l_suppkey": 7, "l_returnflag": "A"}, "l_returnflag"), lambda: _grouped("l_suppkey", "l_suppkey = 7"))
_add("drilldown", lambda spark, sf: _geo(spark, sf).drilldown({"n_regionkey": 1}, "s_nationkey"), lambda: _grouped("n_regionkey, s_nationkey", "n_regionkey = 1"))
_add("dice", lambda spark, sf: _geo(spark, sf).query(("l_linestatus",), "s_nationkey BETWEEN 3 AND 9 AND l_returnflag IN ('A', 'R')", ("s_nationkey", "l_returnflag")), lambda: _grouped("l_linestatus", "s_nationkey BETWEEN 3 AND 9 AND l_returnflag IN ('A', 'R')"))
_add("topk_cells", lambda spark, sf: _geo(spark, sf).topk(("l_suppkey", "l_returnflag"), "sum_quantity", 10), lambda: _grouped("l_suppkey, l_returnflag") + " ORDER BY sum_quantity DESC, l_suppkey, l_returnflag LIMIT 10")
_add("planned_group_by", lambda spark, sf: query.aggregate(_geo(spark, sf), ("n_regionkey", "l_returnflag")), lambda: _grouped("n_regionkey, l_returnflag"))
_add("group_by_from_base", lambda spark, sf: query.aggregate(W.GEO.base(spark, sf), ("n_regionkey", "l_returnflag"), W.GEO.spec()), lambda: _grouped("n_regionkey, l_returnflag"))
_add("iceberg_view", lambda spark, sf: as_text(_geo(spark, sf).iceberg(100), W.GEO.dims), lambda: sql_text(sqlgen.interval_cube(W.GEO, W.GEO.spec(min_support=100)), W.GEO.dims))


def _located(spark: SparkSession, sf: str) -> DataFrame:
    cube = _geo(spark, sf)
    cells = B.full_cube(W.GEO.base(spark, sf), cube.spec).select(*cube.spec.dims, BOUND)
    return as_text(cube.locate(cells).drop(FIXED, IMPLIED), cube.spec.dims)


_add("located_cells", _located, lambda: sql_text(sqlgen.full_cube(W.GEO, W.GEO.spec()), W.GEO.dims))


def _edges_sql() -> str:
    """Each interval's general end without one dimension, and the interval that this cell lies in."""
    d = W.GEO.dims
    name = lambda t: " || '|' || ".join(f"(CASE WHEN ({t}.fixed_mask >> {i}) & 1 = 1 THEN coalesce(CAST({t}.{x} AS VARCHAR), '\\N') ELSE '*' END)" for i, x in enumerate(d))
    same = " AND ".join(f"((u.up >> {i}) & 1 = 0 OR u.{x} IS NOT DISTINCT FROM v.{x})" for i, x in enumerate(d))
    up = " UNION ALL ".join(f"SELECT *, fixed_mask - {1 << i} AS up, '{x}' AS rolled_up FROM iv WHERE (fixed_mask >> {i}) & 1 = 1" for i, x in enumerate(d))
    return f"{sqlgen.interval_ctes(W.GEO, W.GEO.spec())}, ups AS ({up}) SELECT {name('u')} AS from_interval, {name('v')} AS to_interval, u.rolled_up FROM ups u JOIN iv v ON (v.fixed_mask & u.up) = v.fixed_mask AND (u.up & (v.fixed_mask | v.implied_mask)) = u.up AND {same}"


def _rendered_sql() -> str:
    text = lambda x: f"coalesce(CAST({x} AS VARCHAR), '\\N')"
    dims = ", ".join(f"CASE WHEN (fixed_mask >> {i}) & 1 = 1 THEN {text(x)} WHEN (implied_mask >> {i}) & 1 = 1 THEN {text(x)} || '~' ELSE '*' END AS {x}" for i, x in enumerate(W.GEO.dims))
    return f"{sqlgen.interval_ctes(W.GEO, W.GEO.spec())} SELECT {dims}, n_tuples, sum_quantity, min_cents, max_cents FROM iv"


_add("interval_edges", lambda spark, sf: _geo(spark, sf).lattice_edges(), _edges_sql)
_add("rendered_geo", flagship, _rendered_sql)


def _updated(spark: SparkSession, sf: str) -> DataFrame:
    w, s = W.ORDERS, W.ORDERS.spec()
    base = w.base(spark, sf)
    early = base.where("order_month < '1998-01'")
    cube = query.IntervalCube.build(early, s).update(base.where("order_month >= '1998-01'"))
    return as_text(cube.table(), s.dims)


_add("incremental_update_orders", _updated, lambda: sql_text(sqlgen.interval_cube(W.ORDERS, W.ORDERS.spec()), W.ORDERS.dims))



def _served(spark: SparkSession, sf: str) -> DataFrame:
    """A cuboid read through the data source of saved cubes."""
    cube = _geo(spark, sf)
    path = f"{shared_dir(spark)}/served-{uuid.uuid4().hex}"
    cube.save(path)
    register_source(spark)
    return spark.read.format("interval_cube").options(path=path, dims=",".join(cube.spec.dims), cuboid="s_nationkey,l_linestatus").load().select("s_nationkey", "l_linestatus", N)


_add("served_cuboid", _served, lambda: _grouped("s_nationkey, l_linestatus", values="count(*)::BIGINT AS n_tuples"))

# ---------------------------------------------------------------- streams and windows


def _windowed(spark: SparkSession, sf: str) -> DataFrame:
    s = CubeSpec(("user_id", "event_type"), (), order="given", resolved=True)
    cube = live.windowed_cube(load_table(spark, sf, "events").select("user_id", "event_type", "ts"), s, "ts", "1 day")
    return cube.select(F.date_format("window_start", "yyyy-MM-dd").alias("window_start"), F.col("user_id").cast("string").alias("user_id"), "event_type", FIXED, IMPLIED, N)


_WINDOWED = Workload("windowed", ("window_start", "user_id", "event_type"), (), lambda spark, sf: None, "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS window_start, user_id, event_type FROM events")
_add("windowed_event_cube", _windowed, lambda: sql_text(sqlgen.interval_cube(_WINDOWED, _WINDOWED.spec()), _WINDOWED.dims))


def _sliding(spark: SparkSession, sf: str) -> DataFrame:
    rows = live.windowed(load_table(spark, sf, "events").select("event_type", "ts"), "ts", "2 days", "1 day")
    return rows.groupBy(F.date_format("window_start", "yyyy-MM-dd").alias("window_start"), "event_type").agg(F.count(F.lit(1)).alias("n"))


_add("sliding_window_counts", _sliding, lambda: "SELECT strftime(s, '%Y-%m-%d') AS window_start, event_type, count(*) AS n FROM (SELECT event_type, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS s FROM events) t GROUP BY 1, 2")


def _streamed(spark: SparkSession, sf: str) -> DataFrame:
    """The leaf table of `events` as a stream of files, once through, equal to the batch one."""
    s = CubeSpec(("user_id", "event_type"), (), order="given", resolved=True)
    schema = load_table(spark, sf, "events").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf)
    path = f"{shared_dir(spark)}/leaves-{uuid.uuid4().hex}"
    live.stream_leaves(stream, s, f"{path}/rows", f"{path}/state").awaitTermination()
    return as_text(live.streamed_leaves(spark, f"{path}/rows", s), s.dims)


_add("streamed_leaves_events", _streamed, lambda: "SELECT user_id::VARCHAR AS user_id, event_type, count(*) AS n_tuples FROM events GROUP BY user_id, event_type")


def _sessions(spark: SparkSession, sf: str) -> DataFrame:
    rows = live.sessions(load_table(spark, sf, "events").select("user_id", "ts"), "user_id", "ts", "1 hour")
    return rows.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("n").alias("longest"))


_add("session_window_dims", _sessions, lambda: "SELECT user_id, count(*) AS sessions, max(n) AS longest FROM (SELECT user_id, s, count(*) AS n FROM (SELECT user_id, sum(b) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 1 HOUR THEN 0 ELSE 1 END AS b FROM events) a) c GROUP BY 1, 2) d GROUP BY user_id")

# ---------------------------------------------------------------- surrounding operators

_add("semi_anti_demo", lambda spark, sf: join.keep(load_table(spark, sf, "customer"), load_table(spark, sf, "orders").select(F.col("o_custkey").alias("c_custkey")), "c_custkey").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("with_orders")), lambda: "SELECT c_mktsegment, count(*) AS with_orders FROM customer SEMI JOIN orders ON c_custkey = o_custkey GROUP BY 1")
_add("asof_thresholds", lambda spark, sf: join.range_lookup(load_table(spark, sf, "orders").select("o_orderkey", (F.col("o_orderkey") % 100).alias("u")), "u", [10, 30, 60], "class").groupBy("class").agg(F.count(F.lit(1)).alias("n")), lambda: "SELECT len(list_filter([10, 30, 60], lambda t: t <= o_orderkey % 100))::INTEGER AS class, count(*) AS n FROM orders GROUP BY 1")


def _asof(spark: SparkSession, sf: str) -> DataFrame:
    events = load_table(spark, sf, "events")
    signups = events.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("last_purchase"))
    return join.asof(events.select("user_id", "ts", "event_id"), signups, "user_id", "ts", "last_purchase").groupBy("user_id").agg(F.count("last_purchase").alias("after_purchase"))


_add("asof_events", _asof, lambda: "SELECT user_id, count(p) AS after_purchase FROM (SELECT e.user_id, (SELECT max(ts) FROM events q WHERE q.user_id = e.user_id AND q.event_type = 'purchase' AND q.ts <= e.ts) AS p FROM events e) t GROUP BY user_id")
_add("events_within_minute", lambda spark, sf: join.within(load_table(spark, sf, "events").select("user_id", "ts", "event_id"), load_table(spark, sf, "events").select("user_id", "ts", "event_id"), "user_id", "ts", 60).where("event_id < other_event_id").groupBy("user_id").agg(F.count(F.lit(1)).alias("pairs")), lambda: "SELECT a.user_id, count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 60000000 GROUP BY 1")


def _setops(spark: SparkSession, sf: str) -> DataFrame:
    s = W.GEO.spec()
    a, b = B.full_cube(W.GEO.base(spark, sf).where("l_returnflag <> 'A'"), s), B.full_cube(W.GEO.base(spark, sf), s)
    parts = {"common": sets.common(a, b), "only_first": sets.minus(a, b), "differs": sets.differs(a, b)}
    out = None
    for name, df in parts.items():
        row = df.agg(F.lit(name).alias("part"), F.count(F.lit(1)).alias("n"))
        out = row if out is None else out.unionByName(row)
    return out


def _setops_sql() -> str:
    s = W.GEO.spec()
    a, b = sqlgen.full_cube(W.GEO, s, "l_returnflag <> 'A'"), sqlgen.full_cube(W.GEO, s)
    return f"WITH a AS ({a}), b AS ({b}) SELECT 'common' AS part, (SELECT count(*) FROM (SELECT * FROM a INTERSECT ALL SELECT * FROM b) x) AS n UNION ALL SELECT 'only_first', (SELECT count(*) FROM (SELECT * FROM a EXCEPT ALL SELECT * FROM b) x) UNION ALL SELECT 'differs', (SELECT count(*) FROM (SELECT * FROM a EXCEPT ALL SELECT * FROM b) x) + (SELECT count(*) FROM (SELECT * FROM b EXCEPT ALL SELECT * FROM a) x)"


_add("setops_cubes", _setops, _setops_sql)
_add("ranked_cells", lambda spark, sf: window.ranked(query.aggregate(W.GEO.base(spark, sf), ("n_regionkey", "s_nationkey"), W.GEO.spec()), ("n_regionkey",), (F.desc("sum_quantity"), "s_nationkey")).where("row_number <= 2"), lambda: f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY n_regionkey ORDER BY sum_quantity DESC, s_nationkey)::INTEGER AS row_number FROM ({_grouped('n_regionkey, s_nationkey')}) g) h WHERE row_number <= 2")
_add("share_of_parent", lambda spark, sf: window.share(query.aggregate(W.GEO.base(spark, sf), ("n_regionkey", "s_nationkey"), W.GEO.spec()), ("n_regionkey",), "sum_quantity").select("n_regionkey", "s_nationkey", F.round("share", 9).alias("share")), lambda: f"SELECT n_regionkey, s_nationkey, round(sum_quantity / sum(sum_quantity) OVER (PARTITION BY n_regionkey), 9) AS share FROM ({_grouped('n_regionkey, s_nationkey')}) g")
_add("salted_groups", lambda spark, sf: agg.group_salted(W.GEO.base(spark, sf), ("l_linestatus",), W.GEO.spec(), 16, ("l_suppkey", "l_returnflag")), lambda: _grouped("l_linestatus"))
_add("grouping_sets_geo", lambda spark, sf: as_text(agg.grouping(W.GEO.base(spark, sf), [("n_regionkey",), ("l_returnflag", "l_linestatus"), ()], W.GEO.spec()), W.GEO.dims), lambda: sql_text(f"SELECT * FROM ({sqlgen.full_cube(W.GEO, W.GEO.spec())}) t WHERE bound_mask IN (0, 4, 24)", W.GEO.dims))
_add("json_dims", lambda spark, sf: W.EVENTS.base(spark, sf).groupBy("k").agg(F.count(F.lit(1)).alias("n")), lambda: f"SELECT k, count(*) AS n FROM ({W.EVENTS.sql}) t GROUP BY k")
_add("percentiles_geo", lambda spark, sf: agg.percentiles(W.GEO.base(spark, sf), ("n_regionkey",), "quantity", [0.5]).select("n_regionkey", F.col("quantity_percentiles")[0].alias("median_quantity")), lambda: f"SELECT n_regionkey, quantile_cont(quantity, 0.5)::DOUBLE AS median_quantity FROM ({W.GEO.sql}) t GROUP BY 1")


def _cuboid_lattice(spark: SparkSession, sf: str) -> DataFrame:
    """Edges by dimension, between cuboids that have cells, and the cells at both ends."""
    cuboids = B.full_cube(W.GEO.base(spark, sf), W.GEO.spec()).groupBy(BOUND).agg(F.count(F.lit(1)).alias("cells"))
    ends = lambda end: cuboids.select(F.col(BOUND).alias(end), F.col("cells").alias(f"{end}_cells"))
    edges = lattice.cuboid_lattice(spark, W.GEO.spec()).join(ends("specific"), "specific").join(ends("general"), "general")
    return edges.groupBy("dimension").agg(F.count(F.lit(1)).alias("edges"), F.sum("specific_cells").alias("specific_cells"), F.sum("general_cells").alias("general_cells"))


def _cuboid_lattice_sql() -> str:
    dims = " UNION ALL ".join(f"SELECT {1 << i} AS b, '{x}' AS dimension" for i, x in enumerate(W.GEO.dims))
    cuboids = f"SELECT bound_mask AS m, count(*) AS cells FROM ({sqlgen.full_cube(W.GEO, W.GEO.spec())}) t GROUP BY 1"
    return f"WITH c AS ({cuboids}), d AS ({dims}) SELECT dimension, count(*) AS edges, sum(s.cells)::BIGINT AS specific_cells, sum(g.cells)::BIGINT AS general_cells FROM d, c s, c g WHERE s.m & b <> 0 AND g.m = s.m - b GROUP BY dimension"


_add("cuboid_lattice_geo", _cuboid_lattice, _cuboid_lattice_sql)

# ---------------------------------------------------------------- order

#: Queries of many jobs or of large tables come last, so that whoever runs them in turn has the short ones first.
_LONG = ("weather", "_zipf_", "_sweep", "tuple_ratio_table", "lattice_geo", "level_wise", "incremental", "waves", "relational", "served", "bottom_up")
QUERIES = {name: QUERIES[name] for name in sorted(QUERIES, key=lambda x: (any(k in x for k in _LONG), x not in _SQL))}
