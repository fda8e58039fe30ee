"""Cubes of streams: leaves kept up to date, cubes refreshed batch by batch, a cube for each window."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..plans import cubing
from ..plans.leaves import build_leaves
from ..plans.query import IntervalCube
from ..plans.trie_local import ImplicationTrie
from ..spec import N, CubeSpec


def stream_leaves(stream: DataFrame, spec: CubeSpec, path: str, checkpoint: str, once: bool = True):
    """Leaves of all rows so far, written in update mode: a batch adds the leaves that it changed, in a folder of its own number.

    A batch that is repeated after a failure replaces its folder. The state holds one row for each distinct tuple; read by `streamed_leaves`.
    """

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").option("compression", "zstd").parquet(f"{path}/batch={number}")

    writer = build_leaves(stream, spec).writeStream.outputMode("update").foreachBatch(put).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if once else writer).start()


def streamed_leaves(spark: SparkSession, path: str, spec: CubeSpec) -> DataFrame:
    """The leaf table as of the last batch: of each leaf its latest row."""
    rows = spark.read.parquet(path)
    kept = [c for c in rows.columns if c not in (*spec.dims, "batch")]
    latest = rows.groupBy(*spec.dims).agg(F.max_by(F.struct(*kept), "batch").alias("s"))
    return latest.select(*spec.dims, "s.*")


def stream_cube(stream: DataFrame, spec: CubeSpec, path: str, checkpoint: str, once: bool = True):
    """A stored cube refreshed after each batch: only the units that new rows touch are cubed again.

    A batch goes to a folder of its own number, so a batch that is repeated after a failure replaces its own output
    and starts from the same predecessor.
    """

    def refresh(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        if batch.isEmpty():
            return
        before = _latest(spark, path, number)
        if before is None:
            cube = IntervalCube.build(batch, spec)
        else:
            cube = IntervalCube.load(spark, f"{path}/batch={before}", spec).update(batch)
        cube.save(f"{path}/batch={number}")

    writer = stream.writeStream.foreachBatch(refresh).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if once else writer).start()


def _latest(spark: SparkSession, path: str, below: int) -> int | None:
    jvm, conf = spark._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    where = jvm.org.apache.hadoop.fs.Path(path)
    fs = where.getFileSystem(conf)
    if not fs.exists(where):
        return None
    found = [int(s.getPath().getName().split("=")[1]) for s in fs.listStatus(where) if s.getPath().getName().startswith("batch=")]
    done = [b for b in found if b < below and fs.exists(jvm.org.apache.hadoop.fs.Path(f"{path}/batch={b}/leaves/_SUCCESS"))]
    return max(done, default=None)


def latest_cube(spark: SparkSession, path: str, spec: CubeSpec) -> IntervalCube:
    return IntervalCube.load(spark, f"{path}/batch={_latest(spark, path, 1 << 62)}", spec)


def windowed(df: DataFrame, at: str, length: str, slide: str | None = None, late: str | None = None) -> DataFrame:
    """Rows with the start of each window that they lie in; with `late`, rows that come later than that are dropped (streams)."""
    df = df.withColumn(at, F.col(at).cast("timestamp"))
    df = df if late is None else df.withWatermark(at, late)
    return df.withColumn("window_start", F.window(at, length, slide) if slide else F.window(at, length)).withColumn("window_start", F.col("window_start.start"))


def windowed_cube(df: DataFrame, spec: CubeSpec, at: str, length: str, slide: str | None = None, **options) -> DataFrame:
    """An interval cube of each window: the window's start is a dimension, and always the first."""
    from dataclasses import replace

    whole = replace(spec, dims=("window_start", *spec.dims), order="given", resolved=True)
    return cubing.interval_cube(windowed(df, at, length, slide), whole, **options)


def windowed_leaves(stream: DataFrame, spec: CubeSpec, at: str, length: str, late: str) -> DataFrame:
    """Streaming leaves of each window, final once the watermark has passed it (append) or as they change (update)."""
    rows = stream.withColumn(at, F.col(at).cast("timestamp")).withWatermark(at, late)
    return rows.groupBy(F.window(at, length).alias("w"), *spec.dims).agg(*spec.leaf_aggregates()).select(F.col("w.start").alias("window_start"), *spec.dims, N, *(s.name for s in spec.states()))


def sessions(df: DataFrame, user: str, at: str, gap: str) -> DataFrame:
    """Sessions of each user, as a dimension: start and number of rows."""
    w = F.session_window(F.col(at).cast("timestamp"), gap)
    return df.groupBy(user, w.alias("s")).agg(F.count(F.lit(1)).alias("n")).select(user, F.col("s.start").alias("session_start"), "n")


def distinct_events(stream: DataFrame, key: str, at: str, late: str) -> DataFrame:
    return stream.withColumn(at, F.col(at).cast("timestamp")).withWatermark(at, late).dropDuplicatesWithinWatermark([key])


def with_table(stream: DataFrame, table: DataFrame, on) -> DataFrame:
    """Stream-static join: each batch meets the table as it is then."""
    return stream.join(table, on, "left")


def pairs_within(a: DataFrame, b: DataFrame, key: str, at: str, seconds: int, late: str) -> DataFrame:
    """Stream-stream join of rows of equal key at most `seconds` apart; the watermark bounds the state."""
    left = a.withColumn(at, F.col(at).cast("timestamp")).withWatermark(at, late)
    right = b.select(*(F.col(c).alias(f"other_{c}") for c in b.columns)).withColumn(f"other_{at}", F.col(f"other_{at}").cast("timestamp")).withWatermark(f"other_{at}", late)
    near = F.expr(f"other_{at} BETWEEN {at} - INTERVAL {seconds} SECONDS AND {at} + INTERVAL {seconds} SECONDS")
    return left.join(right, (F.col(key) == F.col(f"other_{key}")) & near)


def stateful_tries(stream: DataFrame, spec: CubeSpec, key: str, idle: str | None = None) -> DataFrame:
    """A trie for each key kept between batches as its leaves; gives the trie's size after each batch.

    Values are kept as JSON, so null is a value of its own and not its text. `idle` (such as "1 hour"): the state of a key without rows for that
    long is dropped, with a last row of 0 leaves; without it, states stay.
    """
    dims = [d for d in spec.dims if d != key]
    wait = GroupStateTimeout.ProcessingTimeTimeout if idle else GroupStateTimeout.NoTimeout

    def update(k: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        name = None if k[0] is None or k[0] != k[0] else str(k[0])
        if state.hasTimedOut:
            state.remove()
            yield pd.DataFrame({key: [name], "leaves": [0], "nodes": [0], N: [0]})
            return
        held = dict(zip(*map(list, state.get), strict=True)) if state.exists else {}
        for part in parts:
            for values in part[dims].astype(object).where(part[dims].notna(), None).itertuples(index=False, name=None):
                text = json.dumps(values, default=str)
                held[text] = held.get(text, 0) + 1
        state.update((list(held), list(held.values())))
        if idle:
            state.setTimeoutDuration(int(pd.Timedelta(idle).total_seconds() * 1000))
        trie = ImplicationTrie(len(dims))
        for text, n in held.items():
            trie.insert(tuple(json.loads(text)), (n,))
        yield pd.DataFrame({key: [name], "leaves": [len(held)], "nodes": [sum(1 for _ in trie.nodes())], N: [sum(held.values())]})

    return stream.groupBy(key).applyInPandasWithState(update, f"{key} string, leaves long, nodes long, {N} long", "texts array<string>, counts array<bigint>", "update", wait)
