"""Counts without rows are the counts of the rows."""

import random
import threading

import duckdb
import pytest
from pyspark.sql import functions as F

from intervalcube import catalogue, metrics
from intervalcube.plans import counting, cubing
from intervalcube.spec import CubeSpec, Measure


@pytest.fixture(scope="module")
def table(spark):
    """Nulls, an implied dimension, one of one value, and one with a value in most rows."""
    draw = random.Random(7)
    rows = [(k % 40, k % 40 // 4, "x", draw.choice([None, "a", "b"]), 0 if draw.random() < 0.7 else draw.randrange(300), draw.choice([None, 0.0, -0.0, 1.5])) for k in range(1500)]
    return spark.createDataFrame(rows, "a int, b long, c string, d string, e int, f double").repartition(5)


@pytest.mark.parametrize("dims", ["abcdef", "fedcba", "cdbfae", "c", "ca", "fb"])
@pytest.mark.parametrize("limits", [{}, {"most": 3000, "bucket_rows": 100}])
def test_counts_of_any_split(table, dims, limits):
    spec = CubeSpec(tuple(dims), order="given", resolved=True)
    want = metrics.tuple_ratio(cubing.interval_cube(table, spec)).first()
    assert counting.counts(counting.distinct_leaves(table, spec.dims), spec, **limits) == (want.intervals, want.cells)


def test_work_is_handed_on(table, monkeypatch):
    """With small units a second job counts what the first one cut."""
    spec, jobs, made = CubeSpec(tuple("edabf"), order="given", resolved=True), [], counting.cut
    monkeypatch.setattr(counting, "cut", lambda df, name: jobs.append(name) or made(df, name))
    leaves = counting.distinct_leaves(table, spec.dims)
    assert counting.counts(leaves, spec, most=3000) == counting.counts(leaves, spec) and jobs.count("counts") >= 3


def test_of_an_empty_table_and_with_limits(table):
    spec = CubeSpec(tuple("abd"), (Measure("sum", "e"),), order="given", resolved=True)
    (row,) = metrics.tuple_ratios(table.where(F.lit(False)), [spec])
    assert tuple(row.first()) == (0, None, None) == tuple(metrics.tuple_ratio(cubing.interval_cube(table.limit(0), spec)).first())
    few = CubeSpec(tuple("abd"), order="given", resolved=True, min_support=20)
    (row,) = metrics.tuple_ratios(table, [few])
    assert row.first() == metrics.tuple_ratio(cubing.interval_cube(table, few)).first()


def _no_rows(monkeypatch):
    def refuse(*args, **options):
        raise AssertionError("a cube was built to be counted")

    monkeypatch.setattr(cubing, "interval_cube", refuse)


def test_weather_ratio_builds_no_rows(spark, sf, monkeypatch):
    _no_rows(monkeypatch)
    got = {r.dim_order: r.intervals for r in catalogue.QUERIES["tuple_ratio_weather"](spark, sf).collect()}
    assert got == {"desc": 161_224, "asc": 641_674}


def test_ratio_table_builds_no_rows(spark, sf, duck, monkeypatch):
    """Intervals of the dense workload, whose SQL is short, and cells of all against full cubes in DuckDB."""
    _no_rows(monkeypatch)
    got = catalogue.QUERIES["tuple_ratio_table"](spark, sf).collect()
    assert [(r.workload, r.dim_order) for r in got] == [(n, o) for n in catalogue._RATIOS for o in ("desc", "asc")]
    for r in got:
        w = catalogue._RATIOS[r.workload]
        assert duck.sql(f"SELECT count(*) FROM (SELECT 1 FROM ({w.sql}) t GROUP BY CUBE ({', '.join(w.dims)})) c").fetchall() == [(r.cells,)]
        if r.workload in ("dense", "docs"):
            (want,) = duck.sql(catalogue._ratio_sql(w, w.spec(None if r.dim_order == "desc" else "asc"))).fetchall()
            assert (r.intervals, r.cells, r.tuple_ratio) == want


@pytest.fixture(scope="module")
def few_orders(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("few"))
    spark.range(4950, 5050).withColumnRenamed("id", "o_orderkey").coalesce(1).write.parquet(f"{path}/orders.parquet")
    con = duckdb.connect()
    con.sql(f"CREATE VIEW orders AS SELECT * FROM '{path}/orders.parquet/*.parquet'")
    return path, con


@pytest.mark.parametrize("name", ["effectiveness_sweep", "scale_sweep"])
def test_sweeps_build_no_rows(spark, few_orders, monkeypatch, name):
    """Points in their order, cells as in DuckDB's full cube, and intervals by the SQL where it is short."""
    _no_rows(monkeypatch)
    path, con = few_orders
    points = catalogue._SWEEPS[name]
    got = catalogue.QUERIES[name](spark, path).collect()
    assert [r.point for r in got] == list(points)
    for r in got:
        w = points[r.point]
        assert con.sql(f"SELECT count(*) FROM (SELECT 1 FROM ({w.sql}) t GROUP BY CUBE ({', '.join(w.dims)})) c").fetchall() == [(r.cells,)]
        if len(w.dims) <= 5:
            assert con.sql(catalogue._ratio_sql(w, w.spec())).fetchall() == [(r.intervals, r.cells, r.tuple_ratio)]


def test_points_are_counted_side_by_side(spark, few_orders, monkeypatch):
    """Two counts meet, which one after the other never do, and rows keep the points' order."""
    meet, ratio = threading.Barrier(2), counting.tuple_ratio

    def met(leaves, spec):
        meet.wait(60)
        return ratio(leaves, spec)

    monkeypatch.setattr(counting, "tuple_ratio", met)
    points = {name: catalogue._SWEEPS["effectiveness_sweep"][name] for name in ("dims2", "dims3")}
    assert [r.point for r in catalogue._sweep(points)(spark, few_orders[0]).collect()] == list(points)
