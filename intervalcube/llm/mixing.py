"""Mixing sources to target weights by hash thresholds.

Every document gets a uniform hash. Sizes are summed by source and hash bucket; running sums over the
buckets of a source show in which bucket its budget ends, only the documents of that bucket are summed
again by finer buckets, and after three levels the threshold is known to 30 bits. Documents are then
filtered by comparison with their source's threshold; no documents are sorted.

Thresholds nest: a larger budget takes every document that a smaller one takes.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import WORD, stored

#: Bits of the hash that each level resolves, and how many levels.
LEVEL_BITS, LEVELS = 10, 3
#: No document is taken more often than this, so no source's target exceeds this many times its size.
MOST_COPIES = 3
#: Up to so many sources their thresholds are sent to all tasks (under 16 MB); more are joined by a shuffle.
BROADCAST_SOURCES = 100_000


def _ranged(df: DataFrame, name: str, *order: str) -> DataFrame:
    """`df` in ranges of `order`, each range one task's rows and numbered in `range_id`; written, so that the numbers stay."""
    return stored(df.repartitionByRange(*order).withColumn("range_id", F.spark_partition_id()), name)


def _offsets(ranged: DataFrame, **sums: F.Column) -> DataFrame:
    """Of each range: `all_x` over all ranges and `pre_x` over those before it, for each sum x. As many rows as there are ranges."""
    per = ranged.groupBy("range_id").agg(*(x.alias(name) for name, x in sums.items()))
    one = W.partitionBy(F.lit(1))
    before = one.orderBy("range_id").rowsBetween(W.unboundedPreceding, -1)
    return per.select("range_id", *(F.sum(n).over(one).alias(f"all_{n}") for n in sums), *(F.coalesce(F.sum(n).over(before), F.lit(0)).alias(f"pre_{n}") for n in sums))


def targets(sizes: DataFrame) -> DataFrame:
    """(source_key, source_size) -> the same with target, full and rest.

    The n-th source by code point (null last) weighs 1, 2, 3, 1, ... and shares the total of all sizes; a
    share over three times the source's size stops there and the excess goes to the others by weight.
    That fixpoint is found at once: with sources by 3 * size / weight, those are at their cap whose ratio
    is below the level that the sources from there on would share.

    Sources are ranked and summed in ranges, which only sums by range put in relation, so no task holds them all.
    """
    by_key = _ranged(sizes, "mixing-by-key", "source_key")
    place = F.row_number().over(W.partitionBy("range_id").orderBy("source_key")) - 1
    ranked = by_key.join(F.broadcast(_offsets(by_key, n=F.count(F.lit(1)))), "range_id")
    ranked = ranked.select("source_key", "source_size", ((F.col("pre_n") + place) % 3 + 1).alias("weight"), (F.lit(MOST_COPIES) * F.col("source_size")).alias("cap"))
    by_ratio = _ranged(ranked.withColumn("ratio", F.col("cap") / F.col("weight")), "mixing-by-ratio", "ratio", "source_key")
    sums = _offsets(by_ratio, size=F.sum("source_size"), cap=F.sum("cap"), weight=F.sum("weight"))
    before = W.partitionBy("range_id").orderBy("ratio", "source_key").rowsBetween(W.unboundedPreceding, -1)
    upto = lambda x: F.col(f"pre_{x}") + F.coalesce(F.sum(x).over(before), F.lit(0))
    level = (F.col("all_size") - upto("cap")) / (F.col("all_weight") - upto("weight"))
    ranked = by_ratio.join(F.broadcast(sums), "range_id").withColumn("level", level)
    ranked = stored(ranked.withColumn("capped", F.col("level") * F.col("weight") > F.col("cap")), "mixing-ranked")
    shared = ranked.agg(F.min_by(F.when(~F.col("capped"), F.col("level")), F.when(~F.col("capped"), F.struct("ratio", "source_key"))).alias("shared")).first()["shared"]
    shared = F.lit(shared).cast("double")  # one number; null if there are no sources
    ranked = ranked.withColumn("target", F.when(F.col("capped"), F.col("cap").cast("double")).otherwise(F.least(shared * F.col("weight"), F.col("cap").cast("double"))))
    full = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0)
    return ranked.select("source_key", "source_size", "target", full.alias("full"), (F.col("target") - full * F.col("source_size")).alias("rest"))


def hash_of(column: str) -> F.Column:
    """The first 30 bits of md5 of the id's text, as a long: the same in any engine."""
    return F.shiftright(F.conv(F.substring(F.md5(F.coalesce(F.col(column).cast("string"), F.lit(""))), 1, 8), 16, 10).cast("long"), 2)


def _key(source_col: str) -> F.Column:
    return F.when(F.col(source_col).isNull(), "1").otherwise(F.concat(F.lit("0"), F.col(source_col).cast("string")))


def _copies() -> F.Column:
    """Full rounds of the source, and one more below its threshold."""
    return F.least(F.lit(MOST_COPIES), F.col("full") + ((F.col("hash") < F.col("threshold")) & (F.col("rest") > 0)).cast("long"))


def thresholds(docs: DataFrame, id_col: str, text_col: str, source_col: str) -> tuple[DataFrame, DataFrame]:
    """The sized documents (id, source, source_key, size, hash), and of each source source_size, target, full, rest, threshold."""
    words = F.regexp_count(F.coalesce(F.col(text_col).cast("string"), F.lit("")), F.lit(WORD)).cast("long")
    sized = stored(docs.select(F.col(id_col), F.col(source_col), _key(source_col).alias("source_key"), words.alias("size"), hash_of(id_col).alias("hash")), "mixing-sizes")
    per_source = stored(targets(sized.groupBy("source_key").agg(F.sum("size").alias("source_size"))), "mixing-targets")
    n_sources = per_source.count()
    sent = F.broadcast if n_sources <= BROADCAST_SOURCES else lambda df: df

    # state: of each source, the part of the hash range in which its budget ends, and what lies before it
    state = per_source.select("source_key", "rest", F.lit(0).cast("long").alias("prefix"), F.lit(0.0).alias("spent"))
    bits = LEVEL_BITS * LEVELS
    for depth in range(LEVELS):
        bits -= LEVEL_BITS
        at = F.shiftright("hash", bits)
        inside = sized.join(sent(state), "source_key").where(F.shiftright(at, LEVEL_BITS) == F.col("prefix"))
        buckets = inside.groupBy("source_key", at.alias("bucket")).agg(F.sum("size").alias("in_bucket"), F.first("spent").alias("spent"), F.first("rest").alias("rest"))
        upto = F.col("spent") + F.sum("in_bucket").over(W.partitionBy("source_key").orderBy("bucket").rowsBetween(W.unboundedPreceding, 0))
        over = buckets.withColumn("upto", upto).where(F.col("upto") > F.col("rest")).groupBy("source_key").agg(F.min(F.struct("bucket", (F.col("upto") - F.col("in_bucket")).alias("spent"), "in_bucket")).alias("end"))
        last = depth == LEVELS - 1
        # a budget that no bucket exceeds ends behind the last one
        found = state.join(over, "source_key", "left")
        prefix = F.coalesce(F.col("end.bucket") + (F.when(F.col("end.spent") + F.col("end.in_bucket") / 2 <= F.col("rest"), 1).otherwise(0) if last else 0), F.shiftleft(F.col("prefix") + 1, LEVEL_BITS) - (0 if last else 1))
        state = found.select("source_key", "rest", prefix.alias("prefix"), F.coalesce("end.spent", "spent").alias("spent"))
        state = stored(state, f"mixing-level{depth}")
    cut = per_source.join(state.select("source_key", F.col("prefix").alias("threshold")), "source_key")
    return sized, sent(stored(cut, "mixing-cut"))


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """One row per input row: id, source, size, source_size, target, copies, taken.

    Null texts have size 0; a null source is a source of its own, the last. Rows with equal ids share
    their hash and so their fate. An empty table gives an empty result. A source whose documents are all
    empty has target 0.
    """
    sized, cut = thresholds(docs, id_col, text_col, source_col)
    return sized.join(cut, "source_key").select(id_col, source_col, "size", "source_size", "target", _copies().alias("copies"), (_copies() * F.col("size")).alias("taken"))


def take(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The mix itself: the rows and columns of `docs`, each as often as it is taken. Texts are not shuffled unless there are very many sources."""
    _, cut = thresholds(docs, id_col, text_col, source_col)
    own = docs.select("*", _key(source_col).alias("__key"), hash_of(id_col).alias("__hash"))
    cut = cut.select(F.col("source_key").alias("__key"), F.struct("full", "threshold", "rest").alias("__cut"))
    copies = F.least(F.lit(MOST_COPIES), F.col("__cut.full") + ((F.col("__hash") < F.col("__cut.threshold")) & (F.col("__cut.rest") > 0)).cast("long"))
    taken = own.join(cut, "__key").withColumn("__copies", copies).where("__copies > 0")
    return taken.withColumn("__copy", F.explode(F.sequence(F.lit(1).cast("long"), "__copies"))).select(*docs.columns)


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(spark.read.parquet(f"{sf_dir}/documents.parquet")).select("doc_id", "size", "source_size", "target", "taken")


ORACLE_SQL = r"""
WITH sized AS (
  SELECT doc_id, coalesce('0' || source, '1') AS k,
         CASE WHEN text IS NULL THEN 0 ELSE len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')) END::BIGINT AS size,
         ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 8))::BIGINT >> 2 AS h
  FROM documents),
src AS (SELECT k, sum(size)::BIGINT AS s, (row_number() OVER (ORDER BY k) - 1) % 3 + 1 AS w FROM sized GROUP BY k),
lev AS (SELECT *, (sum(s) OVER () - coalesce(sum(3 * s) OVER (ORDER BY 3 * s / w, k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
               / sum(w) OVER (ORDER BY 3 * s / w, k ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM src),
tgt AS (SELECT k, s, CASE WHEN level * w > 3 * s THEN (3 * s)::DOUBLE
               ELSE least((SELECT min_by(level, 3 * s / w) FROM lev WHERE NOT level * w > 3 * s) * w, 3 * s)::DOUBLE END AS target FROM lev),
cut AS (SELECT *, CASE WHEN s > 0 THEN floor(target / s) ELSE 0 END AS f, target - CASE WHEN s > 0 THEN floor(target / s) ELSE 0 END * s AS rest FROM tgt),
bkt AS (SELECT k, h, sum(size) AS b, sum(sum(size)) OVER (PARTITION BY k ORDER BY h) AS upto FROM sized GROUP BY k, h)
SELECT doc_id, size, s AS source_size, target,
       (size * least(3, f + CASE WHEN rest > 0 AND (upto <= rest OR (upto - b <= rest AND upto - b + b / 2 <= rest)) THEN 1 ELSE 0 END))::BIGINT AS taken
FROM sized JOIN cut USING (k) JOIN bkt USING (k, h)
"""
