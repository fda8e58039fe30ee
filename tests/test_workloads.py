"""Workloads read whole tables: fixtures have row ids below and beyond 5,000."""

import duckdb
import pytest
from conftest import rows_of

from intervalcube import catalogue
from intervalcube.sources import workloads as W


@pytest.fixture(scope="module")
def far(spark, tmp_path_factory):
    """A folder with `orders` of 100 rows, with ids far from 0."""
    path = str(tmp_path_factory.mktemp("far"))
    spark.range(4950, 5050).withColumnRenamed("id", "o_orderkey").coalesce(1).write.parquet(f"{path}/orders.parquet")
    con = duckdb.connect()
    con.sql(f"CREATE VIEW orders AS SELECT * FROM '{path}/orders.parquet/*.parquet'")
    return path, con


@pytest.mark.parametrize("name", ["d2", "d4", "skew3", "card1000"])
def test_synthetic_cubes_read_all_rows(spark, far, name):
    path, con = far
    got, want = catalogue.QUERIES[f"interval_cube_zipf_{name}"](spark, path), con.sql(catalogue.oracle_sql()[f"interval_cube_zipf_{name}"])
    assert rows_of(got.columns, got.collect(), got.columns) == rows_of(want.columns, want.fetchall(), got.columns)
    assert got.where("fixed_mask = 0").first()["n_tuples"] == 100


def test_sweeps_have_all_points(spark, far):
    path, con = far
    assert len(W.EFFECTIVENESS) == 9 and len(catalogue._SWEEPS["effectiveness_sweep"]) == 9
    assert len(catalogue._SWEEPS["sparsity_sweep"]) == len(W.SPARSITY) == 4
    assert all(len(w.dims) == 10 for w in catalogue._SWEEPS["scale_sweep"].values())
    assert [w.base(spark, path).count() for w in catalogue._SWEEPS["scale_sweep"].values()] == [20, 40, 60, 80, 100]
    assert all(con.sql(f"SELECT count(*) FROM ({w.sql}) t").fetchall() == [(20 * k,)] for k, w in enumerate(catalogue._SWEEPS["scale_sweep"].values(), 1))


def test_weather_has_nine_dimensions_in_both_orders(spark, sf, duck):
    """Intervals against those that DuckDB gives for `sqlgen.interval_ctes` (25 s an order at sf0.001), cells against its full cube."""
    got = {r.dim_order: r for r in catalogue.QUERIES["tuple_ratio_weather"](spark, sf).collect()}
    (cells,) = duck.sql(f"SELECT count(*) FROM (SELECT 1 FROM ({W.WEATHER.sql}) t GROUP BY CUBE ({', '.join(W.WEATHER.dims)})) c").fetchall()[0]
    assert got["desc"].cells == got["asc"].cells == cells
    assert got["desc"].intervals == 161_224 and got["asc"].intervals == 641_674
    for order in ("desc", "asc"):
        cube = catalogue.QUERIES[f"interval_cube_weather_{order}"](spark, sf)
        assert set(W.WEATHER.dims) <= set(cube.columns) and cube.count() == got[order].intervals
