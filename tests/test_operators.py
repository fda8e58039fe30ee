from pyspark.sql import functions as F

from intervalcube.functions import masks
from intervalcube.operators import agg, join, order, scalar, sets, udfs, window
from intervalcube.plans.leaves import build_leaves
from intervalcube.sources import storage
from intervalcube.sources.workloads import EXAMPLE


def test_scalar_and_order(spark):
    df = spark.createDataFrame([(1, -0.0, '{"k": 3}'), (2, float("nan"), None), (2, 0.0, "{}")], "a int, x double, j string")
    assert scalar.derive(df, z=scalar.normal_double("x")).select("z").distinct().count() == 2
    assert [r["k"] for r in df.select(scalar.json_field("j", "$.k", "int").alias("k")).collect()] == [3, None, None]
    assert scalar.dedup(df, "a").count() == 2 and scalar.where(df, scalar.same("j", None)).count() == 1
    assert scalar.project(df, {"b": "a", "c": scalar.pick(F.col("a") > 1, F.lit(1), F.lit(0))}).columns == ["b", "c"]
    assert order.page(df, 1, 1, "a").first()["a"] == 2 and order.topk(df, 1, F.desc("a")).first()["a"] == 2
    assert df.select(scalar.bucket("a", 2).alias("b")).collect()[0]["b"] == 0


def test_masks(spark):
    masks.register_sql(spark)
    assert spark.sql("SELECT mask_subset(5, 7) AND NOT mask_subset(8, 7) AND in_interval(5, 1, 4) AND cell_rank(7) = 3 AS ok").first()["ok"]
    row = spark.range(1).select(masks.lead_of(F.lit(12).cast("long")).alias("l"), masks.spread_bits(F.lit(3).cast("long"), F.lit(0b1010).cast("long"), 4).alias("s")).first()
    assert (row["l"], row["s"]) == (2, 0b1010)
    udfs.register(spark)
    assert sorted(r[0] for r in spark.sql("SELECT bound_mask FROM interval_masks(1L, 6L)").collect()) == [1, 3, 5, 7]


def test_joins_sets_windows(spark):
    a = spark.createDataFrame([(1, "x"), (2, None), (2, None)], "k int, v string")
    b = spark.createDataFrame([(1, "x"), (3, "z")], "k int, v string")
    assert join.compare(a.distinct(), b, ["k"], ["v"]).count() == 3 and join.drop(a, b, "k").count() == 2
    assert sets.differs(a, b).count() == 3 and sets.common(a, a).count() == 3 and sets.subtract_distinct(a, b).count() == 1
    assert join.size_estimate(b) > 0 and join.star(a, (b.withColumnRenamed("k", "kk"), F.col("k") == F.col("kk"))).count() == 1
    w = window.moving(a, ("v",), "k", "k", rows=(-1, 0))
    assert w.agg(F.sum("moving_k")).first()[0] == 1 + 2 + 4
    assert window.edge_value(a, ("v",), "k", "k").count() == 3


def test_sources_and_aggregates(spark, tmp_path):
    base, spec = EXAMPLE.base(spark, ""), EXAMPLE.spec()
    for fmt in ("csv", "json", "orc", "parquet"):
        storage.write(base, f"file://{tmp_path}/{fmt}", fmt)
        assert storage.load_file(spark, f"file://{tmp_path}/{fmt}", fmt, base.schema).count() == 6
    assert storage.output_bytes(spark, f"file://{tmp_path}/orc") > 0
    storage.write(base, fmt="noop")
    kept = storage.cut(base, "kept")
    assert kept.count() == 6 and storage.discard(spark) > 0 and storage.discard(spark) == 0
    assert agg.grouping(base, [("store",), ("city", "date")], spec).count() == 3 + 5
    assert agg.header(base, "store", "city").count() == 3 and agg.pivot(agg.group(base, ("store", "date"), spec), "store", "date", "n_tuples").count() == 3
    assert agg.group_salted(base, ("city",), spec, 4, ("store",)).count() == 3
    assert udfs.partial_tries(build_leaves(base, spec).coalesce(1), spec).count() == 8
    assert base.groupBy("store").agg(udfs.geometric_mean("price")).count() == 3
