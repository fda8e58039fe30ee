"""What the operators of this subpackage share: shared storage, Arrow helpers and word hashing."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

#: A word is a run of bytes outside this set; all members are single bytes in UTF-8.
WORD = r"[^\x20\x09-\x0D]+"
SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

#: Bytes of text that one vectorised step works on; a longer single text is a step of its own.
STEP_BYTES = 2 << 20


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; one of its own only where all runs in one process (tests)."""
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not path:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        path = f"file://{tempfile.mkdtemp(prefix='intervalcube-')}"
        spark.sparkContext.setCheckpointDir(path)
    return path.rstrip("/")


#: Tables that this driver wrote and has not deleted yet.
_MADE: list[str] = []


def stored(df: DataFrame, name: str, *by: str) -> DataFrame:
    """Cut the lineage: write to the shared folder and read again. `discard` deletes what was written."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    _MADE.append(path)
    writer = df.write.option("compression", "zstd")
    (writer.partitionBy(*by) if by else writer).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def discard(spark: SparkSession) -> int:
    """Delete this driver's intermediate tables; how many. Results that were not written or collected yet can't be read afterwards."""
    jvm, conf = spark._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    n = len(_MADE)
    while _MADE:
        where = jvm.org.apache.hadoop.fs.Path(_MADE.pop())
        where.getFileSystem(conf).delete(where, True)
    return n


def flat(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of a string column and the offsets of its rows; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    if not len(column):
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.empty(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def steps(batches: Iterator[pa.RecordBatch], column: str = "text", most: int = STEP_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut batches so that the texts of one come to about `most` bytes."""
    for batch in batches:
        if not batch.num_rows:
            continue
        _, at = flat(batch.column(batch.schema.names.index(column)))
        begin = 0
        while begin < batch.num_rows:
            end = int(np.searchsorted(at, at[begin] + most, "right")) - 1
            end = min(max(end, begin + 1), batch.num_rows)
            yield batch.slice(begin, end - begin)
            begin = end


def given_back(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The same batches; at the task's end memory that Arrow keeps for reuse goes back to the system, as workers live on."""
    try:
        yield from rows
    finally:
        pa.default_memory_pool().release_unused()


def mixed(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash (public splitmix64 constants)."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


_BYTE = mixed(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
_BASE, _BLOCK = 0x9E3779B97F4A7C55, 1 << 19
_POWERS: list[np.ndarray] = []


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _POWERS or len(_POWERS[0]) < n:
        n = max(n, _BLOCK)
        ups = np.full(n, _BASE, np.uint64)
        downs = np.full(n, pow(_BASE, -1, 1 << 64), np.uint64)
        ups[0] = downs[0] = 1
        _POWERS[:] = [np.cumprod(ups, dtype=np.uint64), np.cumprod(downs, dtype=np.uint64)]
    return _POWERS[0], _POWERS[1]


def word_spans(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words, and for each row the index of its first word (one more at the end)."""
    if not len(data):
        return np.empty(0, np.int64), np.empty(0, np.int64), np.zeros(len(at), np.int64)
    space = SPACE[data]
    edge = np.empty(len(data) + 1, bool)
    edge[0] = True
    edge[1:] = space
    inner = at[at < len(data)]
    edge[inner] = True
    starts = np.flatnonzero(~space & edge[:-1])
    edge[:-1] = space
    edge[at] = True
    ends = np.flatnonzero(~space & edge[1:]) + 1
    return starts, ends, np.searchsorted(starts, at)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each word's bytes, in blocks of bounded memory."""
    out = np.empty(len(starts), np.uint64)
    begin = 0
    with np.errstate(over="ignore"):
        while begin < len(starts):
            first = starts[begin]
            end = max(begin + 1, int(np.searchsorted(ends, first + _BLOCK, "right")))
            part = data[first : ends[end - 1]]
            ups, downs = _powers(len(part) + 1)
            sums = np.zeros(len(part) + 1, np.uint64)
            np.cumsum(_BYTE[part] * ups[: len(part)], out=sums[1:])
            a, b = starts[begin:end] - first, ends[begin:end] - first
            out[begin:end] = mixed((sums[b] - sums[a]) * downs[a] + (b - a).astype(np.uint64))
            begin = end
    return out


_PLACE = mixed(np.arange(1, 65, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93)) | np.uint64(1)


def shingles(hashes: np.ndarray, first: np.ndarray, width: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of each row's word windows, and the offsets of its windows; fewer words make one window."""
    counts = np.diff(first)
    n = np.where(counts >= width, counts - width + 1, (counts > 0).astype(np.int64))
    at = np.concatenate([[0], np.cumsum(n)])
    rows = np.repeat(np.arange(len(n)), n)
    pos = first[rows] + np.arange(at[-1]) - at[rows]
    have = np.minimum(counts, width)[rows]
    total = mixed(have.astype(np.uint64))
    with np.errstate(over="ignore"):
        for k in range(width):
            inside = have > k
            total = total + np.where(inside, hashes[np.minimum(pos + k, len(hashes) - 1)] * _PLACE[k], 0) if len(hashes) else total
    return mixed(total), at


def distinct_rows(values: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct values of each row."""
    parts = [np.unique(values[a:b]) for a, b in zip(at[:-1], at[1:], strict=True)]
    return (np.concatenate(parts) if parts else values[:0]), np.concatenate([[0], np.cumsum([len(p) for p in parts])]).astype(np.int64)

