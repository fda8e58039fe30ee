"""What the driver must not be asked for, the index walk, measures of all kinds, and small operators."""

import pytest
from pyspark.sql import functions as F

from intervalcube import metrics
from intervalcube.baselines import cubes as B
from intervalcube.functions import lattice
from intervalcube.functions.masks import BOUND, FIXED, IMPLIED
from intervalcube.operators import join, order, udfs, window
from intervalcube.plans import cubing, query, trie
from intervalcube.plans.leaves import build_leaves
from intervalcube.sources.workloads import EXAMPLE, EXAMPLE_ROWS
from intervalcube.spec import CubeSpec, Measure


def test_cuboid_of_thirty_dimensions(spark):
    dims = tuple(f"d{i}" for i in range(30))
    df = spark.createDataFrame([tuple([k] * 30) for k in range(3)], ", ".join(f"{d} int" for d in dims))
    cube = query.IntervalCube.build(df, CubeSpec(dims, order="given"))
    assert cube.candidate_masks(dims) is None and len(cube.candidate_masks(dims[:5])) == 16
    assert cube.cuboid(*dims).count() == 3 and cube.cuboid("d7").count() == 3
    with pytest.raises(ValueError):
        B.full_cube(df, CubeSpec(dims, order="given"), "lattice")


def test_folders_of_grouped_masks(spark, tmp_path):
    dims = tuple(f"d{i}" for i in range(14))
    df = spark.createDataFrame([tuple((k * (i + 1)) % 3 for i in range(14)) for k in range(4)], ", ".join(f"{d} int" for d in dims))
    spec = CubeSpec(dims, order="given", max_dims=3)
    query.IntervalCube.build(df, spec).save(f"file://{tmp_path}/cube")
    stored = query.IntervalCube.load(spark, f"file://{tmp_path}/cube", spec)
    want = {tuple(r) for r in df.groupBy("d2", "d5").count().collect()}
    assert {tuple(r) for r in stored.cuboid("d2", "d5").collect()} == want and stored.cuboid().count() == 1


def test_shared_folder_is_asked_for(spark, monkeypatch):
    from intervalcube.sources import storage

    class Away:
        class conf:  # noqa: N801
            get = staticmethod(lambda *a: None)

        class sparkContext:  # noqa: N801
            master = "spark://host:7077"
            getCheckpointDir = staticmethod(lambda: None)

    with pytest.raises(ValueError):
        storage.shared_dir(Away)


def test_class_lookup_walks_the_index(spark):
    base, spec = EXAMPLE.base(spark, ""), EXAMPLE.spec()
    classes, links = B.quotient_cube(base, spec), B.class_links(base, spec)
    full = B.full_cube(base, spec)
    got = B.class_lookup(classes, links, full.select(*spec.dims, BOUND), spec).drop("upper_mask")
    assert sorted(map(repr, got.select(*full.columns).collect())) == sorted(map(repr, full.collect()))
    missing = spark.createDataFrame([("S1", "C2", None, None, 3), ("S9", None, None, None, 1), ("S1", "C1", None, None, 3)], "store string, city string, product string, date string, bound_mask long")
    assert [(r["store"], r["n_tuples"]) for r in B.class_lookup(classes, links, missing, spec).collect()] == [("S1", 2)]
    # each class is reached from the class of all tuples by its edges only
    assert links.select("to_path").distinct().count() == classes.count() - 1


def test_measures_of_all_kinds_merge(spark):
    rows = [("a", 1, 2.0, None), ("a", None, 5.0, 3), ("b", 4, None, 1), ("b", 6, 1.0, 1), ("b", 6, 1.0, 7)]
    df = spark.createDataFrame(rows, "g string, x int, y double, z int")
    kinds = [Measure("count_if", "x > 1", "many"), Measure("bool_and", "y > 1", "all_y"), Measure("bool_or", "y > 4", "any_y"), Measure("bit_or", "x"), Measure("any_value", "x"), Measure("min_by", "x", by="z"), Measure("max_by", "y", "y_of", by="x"), Measure("covar_pop", "x", by="y"), Measure("percentile", "x", "median")]
    spec = CubeSpec(("g", "z"), tuple(kinds), order="given")
    for strategy in ("hybrid", "relational", "declarative"):
        got = {r["g"]: r for r in cubing.interval_cube(df, spec, strategy).where(f"{FIXED} = 1").collect()}
        assert (got["a"].many, got["a"].all_y, got["a"].any_y, got["a"].bit_or_x, got["a"].any_value_x, got["a"].min_by_x, got["a"].y_of, got["a"].median) == (0, True, True, 1, 1, None, 2.0, 1.0)
        assert (got["b"].many, got["b"].all_y, got["b"].any_y, got["b"].bit_or_x, got["b"].min_by_x, got["b"].y_of, got["b"].median) == (3, False, False, 6, 4, 1.0, 6.0)
        assert got["b"].covar_pop_x == 0.0
    with pytest.raises(ValueError):
        Measure("min_by", "x")


def test_cells_and_intervals(spark):
    base, spec = EXAMPLE.base(spark, ""), EXAMPLE.spec()
    cube, full = cubing.interval_cube(base, spec), B.full_cube(base, spec)
    general = cube.select(*(F.when(F.col(FIXED).bitwiseAND(F.lit(1 << i)) != 0, F.col(x)).alias(x) for i, x in enumerate(spec.dims)), F.col(FIXED).alias(BOUND))
    specific = cube.select(*spec.dims, F.col(FIXED).bitwiseOR(F.col(IMPLIED)).alias(BOUND))
    assert general.exceptAll(full.select(*spec.dims, BOUND)).isEmpty()
    held = cube.alias("i").join(full.alias("c"), lattice.interval_contains("i", "c", spec))
    assert held.count() == full.count() == 69
    ends = specific.alias("s").join(general.alias("g"), lattice.specialises("s", "g", spec)).select(F.struct("s.*").alias("s"), F.struct("g.*").alias("g"))
    made = lattice.make_interval(ends, "s", "g", spec).select(*spec.dims, FIXED, IMPLIED)
    assert cube.select(*spec.dims, FIXED, IMPLIED).exceptAll(made).isEmpty()
    labelled = lattice.interval_cells(cube.withColumn("label", F.monotonically_increasing_id()).select(*spec.dims, FIXED, IMPLIED, "label"), spec)
    assert lattice.check_convex(labelled, spec).isEmpty()
    broken = labelled.withColumn("label", F.when(F.col(BOUND).isin(0, 15), -1).otherwise(F.col("label")))
    assert not lattice.check_convex(broken, spec).isEmpty()
    below = lattice.children(full.where(f"{BOUND} = 0"), full, spec)
    assert below.count() == full.where(F.bit_count(BOUND) == 1).count()


def test_validation_finds_a_broken_trie(spark):
    base, spec = EXAMPLE.base(spark, ""), EXAMPLE.spec()
    nodes, leaves = trie.nodes_of(base, spec), build_leaves(base, spec)
    faults = lambda n: {r["property"] for r in trie.validate_trie(n, leaves, spec).where("violations > 0").collect()}
    assert not faults(nodes)
    assert "leaves are the distinct tuples" in faults(nodes.where("NOT (key_mask = 15 AND store = 'S3')"))
    assert "siblings differ on the lead" in faults(nodes.unionByName(nodes.where("store = 'S3'")))


def test_cost_measures(spark, tmp_path):
    base, spec = EXAMPLE.base(spark, ""), EXAMPLE.spec()
    cube = cubing.interval_cube(base, spec)
    full = B.full_cube(base, spec)
    assert metrics.timed_write(lambda: cube, f"file://{tmp_path}/out") > 0 and spark.read.parquet(f"file://{tmp_path}/out").count() == 33
    assert metrics.speedup(2.0, 5.0) == 2.5
    assert metrics.stored_size(spark, cube, f"file://{tmp_path}/size")["rows"] == 33
    assert metrics.lossless_faults(cube, full, spec, ["n_tuples", "sum_price"]) == 0
    assert metrics.lossless_faults(cube.where(f"{FIXED} > 0"), full, spec, ["n_tuples"]) == 1
    found = metrics.order_sensitivity(base, spec, ["given", ("city", "product", "store", "date"), ("date", "product", "city", "store")])
    assert [f["intervals"] for f in found] == [33, 38, 47]


def test_small_operators(spark):
    a = spark.createDataFrame([(1, "x", 5), (2, "y", 3), (2, "z", 4)], "k int, v string, n int")
    b = spark.createDataFrame([(1, "one"), (3, "three")], "k int, name string")
    for strategy in (None, "merge", "shuffle_hash", "broadcast"):
        assert [tuple(r) for r in join.inner(a, b, "k", strategy).collect()] == [(1, "x", 5, "one")]
    assert {(r["v"], r["name"]) for r in join.attach(a, b, "k").collect()} == {("x", "one"), ("y", None), ("z", None)}
    assert {(r["v"], r["fan_out"]) for r in window.fan_out(a, ("k",)).collect()} == {("x", 1), ("y", 2), ("z", 2)}
    assert {(r["v"], r["before_n"], r["after_n"]) for r in window.adjacent(a, ("k",), ("v",), "n").collect()} == {("x", None, None), ("y", None, 4), ("z", 3, None)}
    odd = a.unionByName(spark.createDataFrame([(None, "w", 1)], a.schema))
    assert [r["v"] for r in order.sort(odd, "k", "v").collect()] == ["w", "x", "y", "z"]
    assert [r["n"] for r in order.sort_local(a.coalesce(1), "n").collect()] == [3, 4, 5]
    assert [r["n"] for r in order.by_range(a, "n").collect()] == [3, 4, 5]
    text = spark.createDataFrame([("a", True, False), ("a", False, True), (None, True, False), ("a", False, False)], "v string, f boolean, i boolean")
    assert [r[0] for r in text.select(udfs.render_dim("v", "f", "i")).collect()] == ["a", "a~", "\\N", "*"]
    assert len(EXAMPLE_ROWS) == 6
