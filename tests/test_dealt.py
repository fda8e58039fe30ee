"""A cube from leaves that are dealt once has the rows of the rounds."""

import random

import pytest

from intervalcube import catalogue
from intervalcube.plans import cubing, dealt
from intervalcube.plans.leaves import build_leaves
from intervalcube.spec import CubeSpec, Measure


@pytest.fixture(scope="module")
def table(spark):
    """Nulls in dimensions and measures, an implied dimension, one of one value, and one with a value in most rows."""
    draw = random.Random(11)
    rows = [(k % 40, k % 40 // 4, "x", draw.choice([None, "a", "b"]), 0 if draw.random() < 0.7 else draw.randrange(300), draw.choice([None, 0.5, 1.5]), draw.choice([None, k]), draw.choice([None, 0.25 * k])) for k in range(1500)]
    return spark.createDataFrame(rows, "a int, b long, c string, d string, e int, f double, v long, w double").repartition(5).cache()


def _rows(df, columns):
    return sorted(map(repr, df.select(*columns).collect()))


MEASURES = (Measure("sum", "v"), Measure("min", "w"), Measure("max", "v"))


@pytest.mark.parametrize("dims", ["abcdef", "fedcba", "c", "fb"])
@pytest.mark.parametrize("limits", [{}, {"most": 3000, "bucket_rows": 700}])
def test_rows_of_any_split(table, dims, limits, monkeypatch):
    monkeypatch.setattr(dealt, "PIECE_ROWS", 50)
    spec = CubeSpec(tuple(dims), MEASURES, order="given", resolved=True, emit_apex=False)
    leaves = build_leaves(table, spec).cache()
    want = cubing.from_leaves(leaves, spec)
    got = dealt.intervals(leaves, spec, leaves.count(), **limits)
    assert got.dtypes == want.dtypes and _rows(got, want.columns) == _rows(want, want.columns)


def test_a_large_table_has_no_rounds(spark, sf, table, monkeypatch):
    """Weather, ascending: more leaves than a node's limit are dealt, not expanded over the whole table."""
    monkeypatch.setattr(cubing, "LOCAL_ROWS", 1000)
    from intervalcube.sources import workloads as W

    base, spec = W.WEATHER.base(spark, sf).limit(1500).cache(), W.WEATHER.spec("asc")
    want = catalogue.as_text(cubing.interval_cube(base, spec, local_rows=50_000), spec.dims)

    def refuse(*args, **options):
        raise AssertionError("rounds over the whole table")

    monkeypatch.setattr(cubing, "rounds", refuse)
    got = cubing.interval_cube(catalogue.as_text(base, spec.dims), spec, local_rows=1000)
    assert got.dtypes == want.dtypes and _rows(got, want.columns) == _rows(want, want.columns)
