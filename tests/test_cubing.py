import random
from dataclasses import replace

import pytest
from brute import intervals
from pyspark.sql import functions as F

from intervalcube.baselines import cubes as B
from intervalcube.functions import lattice as L
from intervalcube.plans import cubing, query, trie
from intervalcube.plans.leaves import build_leaves
from intervalcube.plans.query import IntervalCube, check_semantics
from intervalcube.sources.workloads import EXAMPLE
from intervalcube.spec import CubeSpec, Measure

SPEC = EXAMPLE.spec()


def as_set(df):
    return sorted(map(repr, df.collect()))


@pytest.mark.parametrize("more", [{}, {"absorb_root": True}, {"min_support": 2}, {"max_dims": 2}, {"cuboids": (("city", "date"), ("store",))}, {"emit_apex": False}])
def test_strategies_agree(spark, more):
    base, spec = EXAMPLE.base(spark, ""), EXAMPLE.spec(**more)
    want = as_set(cubing.interval_cube(base, spec, "declarative"))
    for strategy, options in (("relational", {}), ("local", {}), ("hybrid", {}), ("hybrid", {"local_rows": 2})):
        assert as_set(cubing.interval_cube(base, spec, strategy, **options)) == want


def test_example_is_lossless(spark):
    base = EXAMPLE.base(spark, "")
    cube, full = cubing.interval_cube(base, SPEC), B.full_cube(base, SPEC)
    assert cube.count() == 33 and full.count() == 69
    faults = {r["fault"]: r["n"] for r in L.check_partition(cube, full, SPEC, ["n_tuples", "sum_price"]).collect()}
    assert faults == {"twice": 0, "missing": 0, "extra": 0}
    labelled = L.interval_cells(cube.withColumn("label", cube["fixed_mask"] * 1000 + cube["implied_mask"]), SPEC)
    assert L.check_partial_order(full, SPEC).where("violations > 0").isEmpty()
    assert labelled.count() == 69


def test_random_tables_with_nulls(spark):
    rng = random.Random(4)
    for n, m in ((1, 6), (3, 15), (4, 30)):
        rows = [tuple(rng.choice([None, "a", "b", "c"][: rng.randint(1, 4)]) for _ in range(n)) for _ in range(m)]
        df = spark.createDataFrame([(*r, i) for i, r in enumerate(rows)], ", ".join(f"d{i} string" for i in range(n)) + ", x long")
        spec = CubeSpec(tuple(f"d{i}" for i in range(n)), (Measure("sum", "x"), Measure("avg", "x", "mean")), order="given")
        for absorb in (False, True):
            want = {(f, i, v, len(g), sum(g)) for (f, i, v), (_, g) in intervals(rows, n, absorb).items()}
            for strategy in ("hybrid", "relational"):
                got = cubing.interval_cube(df, replace(spec, absorb_root=absorb), strategy).collect()
                assert {(r.fixed_mask, r.implied_mask, tuple(r[f"d{i}"] for i in range(n)), r.n_tuples, r.sum_x) for r in got} == want
                assert all(abs(r["mean"] - r.sum_x / r.n_tuples) < 1e-9 for r in got)


def test_degenerate(spark):
    spec = CubeSpec(("a", "b"), (), order="given")
    empty = spark.createDataFrame([], "a string, b string")
    for strategy in cubing.STRATEGIES:
        assert cubing.interval_cube(empty, spec, strategy).count() == 0
    one = spark.createDataFrame([("x", "*")] * 3, "a string, b string")
    got = cubing.interval_cube(one, spec).collect()
    assert {(r.fixed_mask, r.implied_mask, r.n_tuples) for r in got} == {(0, 0, 3), (1, 2, 3), (2, 0, 3)}
    with pytest.raises(TypeError):
        cubing.interval_cube(spark.createDataFrame([([1],)], "a array<int>"), CubeSpec(("a",)))
    dense = spark.createDataFrame([(a, b) for a in "abc" for b in "abc"], "a string, b string")
    assert cubing.interval_cube(dense, spec).count() == 16 and cubing.interval_cube(dense, spec).where("implied_mask > 0").isEmpty()


def test_order_by_cardinality(spark, sf):
    from intervalcube.sources import workloads as W

    for w in (W.GEO, W.PARTS, W.WEATHER):
        asked = CubeSpec(w.dims[::-1], w.measures, order="card_desc").resolve(w.base(spark, sf))
        assert sorted(asked.dims) == sorted(w.dims)
    assert CubeSpec(W.GEO.dims[::-1], order="card_desc").resolve(W.GEO.base(spark, sf)).dims[-1] == "l_linestatus"


def test_baselines_agree(spark):
    base = EXAMPLE.base(spark, "")
    want = as_set(B.full_cube(base, SPEC))
    for other in (B.full_cube(base, SPEC, "lattice"), B.bottom_up_cube(base, SPEC), B.bottom_up_cube(base, SPEC, True), B.level_wise_cube(base, SPEC), B.prefix_tree_cube(base, SPEC), B.prefix_tree_cube(base, SPEC, local=True), B.star_tree_cube(base, SPEC)):
        assert as_set(other) == want
    assert as_set(L.interval_cells(B.condensed_cube(base, SPEC), SPEC).select(*B.full_cube(base, SPEC).columns)) == want
    assert B.quotient_cube(base, SPEC).count() == 18
    two = EXAMPLE.spec(min_support=2)
    want = as_set(B.full_cube(base, two))
    for other in (B.bottom_up_cube(base, two), B.level_wise_cube(base, two), B.prefix_tree_cube(base, two), B.star_tree_cube(base, two)):
        assert as_set(other) == want
    row = B.coalesced_tree(base, SPEC).first()
    assert row["nodes"] > 0 and row["shared"] > 0


def test_trie_table(spark):
    base = EXAMPLE.base(spark, "")
    leaves = build_leaves(base, SPEC)
    nodes = trie.trie_nodes(leaves, SPEC)
    assert nodes.count() == 8 and trie.prefix_nodes(leaves, SPEC).count() == 20
    assert trie.validate_trie(nodes, leaves, SPEC).where("violations > 0").isEmpty()
    stats = trie.trie_stats(nodes, SPEC).first()
    assert (stats["leaves"], stats["interior"], stats["interior_bound"]) == (6, 2, 5)
    given = {(r["given"].get("store"), frozenset(r["implied"].items())) for r in trie.implications(nodes, SPEC).collect() if set(r["given"]) == {"store"}}
    assert ("S1", frozenset({("city", "C1")})) in given
    assert trie.same_trie(nodes, trie.nodes_of(base.orderBy("price").repartition(3), SPEC))
    assert trie.implies(base, {"store": "S1"}, "city").first()["implied"]


def test_cube_use(spark, tmp_path):
    base = EXAMPLE.base(spark, "")
    cube = IntervalCube.build(base, SPEC)
    assert cube.cell(store="S1").first()["sum_price"] == 150 and cube.cell(store="S9").isEmpty() and cube.cell().first()["sum_price"] == 760
    assert as_set(cube.cuboid("city", "date")) == as_set(base.groupBy("city", "date").agg(F.count(F.lit(1)).alias("n_tuples"), F.sum("price").alias("sum_price")))
    assert cube.rollup({"store": "S1", "product": "P1"}, "product").first()["n_tuples"] == 2
    assert cube.drilldown({"store": "S2"}, "city").count() == 3
    assert cube.query(("city",), "date = 'D2'", ("date",)).count() == 3
    assert cube.topk(("store",), "sum_price", 1).first()["store"] == "S2"
    assert "S1" in {r["store"] for r in cube.render().collect()} and "C1~" in {r["city"] for r in cube.render().collect()}
    assert cube.lattice_edges().count() > 33 and check_semantics(cube).isEmpty()
    full = B.full_cube(base, SPEC)
    assert as_set(cube.locate(full.select(*SPEC.dims, "bound_mask")).select(*full.columns)) == as_set(full)
    assert as_set(cube.expand().select(*full.columns)) == as_set(full)
    cube.save(f"file://{tmp_path}/cube")
    again = IntervalCube.load(spark, f"file://{tmp_path}/cube", cube.spec)
    assert as_set(again.table()) == as_set(cube.table())
    assert as_set(again.cuboid("date")) == as_set(cube.cuboid("date"))
    grown = IntervalCube.build(base.where("price < 110"), SPEC).update(base.where("price >= 110"))
    assert as_set(grown.table()) == as_set(cube.table())
    cube.create_view("iv")
    assert spark.sql("SELECT sum(1) AS n FROM iv").first()["n"] == 33
    assert query.aggregate(base, ("store",), SPEC).count() == 3


def test_further_measures(spark):
    base = EXAMPLE.base(spark, "")
    spec = CubeSpec(("store", "date"), (Measure("count"), Measure("distinct", "city", "cities"), Measure("stddev_pop", "price", "sd"), Measure("approx_distinct", "product", "about")), order="given")
    got = {(r.store, r.date): (r["count"], r.cities) for r in cubing.interval_cube(base, spec, "relational").where("fixed_mask = 1").collect()}
    assert got[("S2", "D2")] == (3, 3)


def test_large_full_cube_expands_where_leaves_are(spark, sf, monkeypatch):
    """Above SMALL_LEAVES no expanded row is shuffled, unless a value has too many leaves; both give Spark's own cube."""
    from intervalcube.sources.workloads import PARTS

    base, spec = PARTS.base(spark, sf), PARTS.spec()
    want = as_set(B.full_cube(base, spec))
    monkeypatch.setattr(B, "SMALL_LEAVES", 10)
    monkeypatch.setattr(B, "TASK_ROWS", 20)
    dealt = B.full_cube(base, spec)
    plan = dealt._jdf.queryExecution().executedPlan().toString()
    assert plan.count("hashpartitioning") <= spec.n == plan.count("REPARTITION_BY_NUM") and plan.count("ENSURE_REQUIREMENTS") == 1  # the last: all rows
    assert as_set(dealt) == want
    monkeypatch.setattr(B, "VALUE_ROWS", 0)
    assert as_set(B.full_cube(base, spec)) == want


def test_level_wise_merges_projected_rows(spark, monkeypatch):
    df = spark.createDataFrame([(i, i % 2, i % 3) for i in range(300)], "a int, b int, c int")
    written, cut = {}, B.cut
    monkeypatch.setattr(B, "cut", lambda rows, name: written.setdefault(name, cut(rows, name)))
    spec = CubeSpec(("a", "b", "c"), order="given", min_support=2)
    got = B.level_wise_cube(df, spec)
    assert as_set(got) == as_set(B.full_cube(df, spec).select(*got.columns))
    assert written["projected1"].count() == 300 + 6 + 3  # not one for each leaf and dimension


def test_level_wise_cells_in_one_long(spark, monkeypatch):
    """Integers and texts with nulls, and values behind a null, are packed; what needs more than a long goes as rows."""
    rows = [(None if i % 7 == 0 else i % 5 - 2, None if i % 3 == 0 else f"t{i % 4}", i % 2 == 0, i % 6) for i in range(90)]
    df = spark.createDataFrame(rows, "a int, b string, c boolean, x long")
    spec = CubeSpec(("a", "b", "c"), (Measure("sum", "x"),), order="given", min_support=6)
    want = sorted(map(str, B.bottom_up_cube(df, spec).collect()))
    leaves = B.build_leaves(df, spec.resolve(df))
    fields = B._fields(leaves, spec.resolve(df))
    assert [bits for _, bits, _, _ in fields] == [3, 3, 2] and want
    assert sorted(map(str, B.level_wise_cube(df, spec).collect())) == want
    assert B._fields(spark.createDataFrame([(0, 1 << 39, 1 << 39), (1 << 39, 0, 0)], "a long, b long, c long"), spec) is None
    monkeypatch.setattr(B, "_fields", lambda *_: None)
    assert sorted(map(str, B.level_wise_cube(df, spec).collect())) == want
    assert B.level_wise_cube(df.limit(0), spec).count() == 0
    monkeypatch.undo()
    assert B.level_wise_cube(df.limit(0), spec).count() == 0
