"""Every query runs; those with SQL give what DuckDB gives."""

import pytest
from pyspark.sql import functions as F

from intervalcube import catalogue

SQL = catalogue.oracle_sql()
#: Those left out take minutes (many cubes in turn); one point of each kind is compared under another name.
SAMPLED = [n for n in catalogue.QUERIES if not n.startswith(("tuple_ratio_table", "effectiveness", "skew", "sparsity", "scale", "node_ratio_sweep"))]


@pytest.mark.parametrize("name", [n for n in SAMPLED if n in SQL])
def test_matches_sql(agrees, name):
    agrees(catalogue.QUERIES[name], SQL[name])


@pytest.mark.parametrize("name", [n for n in SAMPLED if n not in SQL])
def test_runs(spark, sf, name):
    df = catalogue.QUERIES[name](spark, sf)
    assert df.agg(F.count(F.lit(1))).first()[0] > 0 and df.columns


def test_trends(spark, sf):
    from intervalcube import metrics
    from intervalcube.plans import cubing
    from intervalcube.sources import workloads as W

    ratio = lambda w, order=None: metrics.tuple_ratio(cubing.interval_cube(w.base(spark, sf), w.spec(order))).first()["tuple_ratio"]
    by_dims = [ratio(W.zipf(d, 100, 1.5)) for d in (2, 3, 4, 5)]
    assert by_dims == sorted(by_dims, reverse=True)
    by_cards = [ratio(W.zipf(4, c, 1.5)) for c in (10, 100, 1000)]
    assert by_cards == sorted(by_cards, reverse=True)
    assert ratio(W.GEO) < ratio(W.GEO, "asc") and ratio(W.PARTS) < ratio(W.PARTS, "asc")


def test_entry_point():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name,table", [("example_cells", "orders"), ("first_example_cells", "lineitem"), ("example_intervals", "orders"), ("first_example_intervals", "lineitem")])
def test_examples_read_given_tables(spark, sf, name, table):
    top = catalogue.QUERIES[name](spark, sf).where("bound_mask = 0" if name.endswith("cells") else "fixed_mask = 0").collect()
    assert [r["n_tuples"] for r in top] == [spark.read.parquet(f"{sf}/{table}.parquet").count()]


def test_stats_and_lattice_read_given_tables(spark, sf):
    stats = catalogue.QUERIES["cube_stats_calls_merges"](spark, sf).first().asDict()
    assert max(stats.values()) > 100  # the worked example's six rows give less
    edges = {r["dimension"]: r for r in catalogue.QUERIES["cuboid_lattice_geo"](spark, sf).collect()}
    suppliers = spark.read.parquet(f"{sf}/supplier.parquet").count()
    assert edges["l_suppkey"]["edges"] == 16 and edges["l_suppkey"]["specific_cells"] >= suppliers
