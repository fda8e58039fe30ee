"""Reading tables, writing results, and the shared folder for intermediate tables."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; columns and filters are pruned into the scan by what is selected later."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_file(spark: SparkSession, path: str, fmt: str, schema: str | T.StructType, **options) -> DataFrame:
    """A user's table as csv, json, orc, parquet or text with an explicit schema: no pass to infer it."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def from_rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def write(df: DataFrame, path: str | None = None, fmt: str = "parquet", by: tuple[str, ...] = (), **options) -> None:
    """To files (parquet, csv, json, orc), to a table (fmt 'table', path its name), or nowhere ('noop': compute only)."""
    writer = df.write.mode("overwrite").options(**options)
    if fmt == "noop":
        writer.format("noop").save()
    elif fmt == "table":
        (writer.partitionBy(*by) if by else writer).saveAsTable(path)
    else:
        (writer.partitionBy(*by) if by else writer).format(fmt).save(path)


def shared_dir(spark: SparkSession) -> str:
    """The folder that the cluster names for intermediate tables; one of its own only where all runs in one process (tests)."""
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not path:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        path = f"file://{tempfile.mkdtemp(prefix='intervalcube-')}"
        spark.sparkContext.setCheckpointDir(path)
    return path.rstrip("/")


#: Intermediate tables of this driver.
_MADE: list[str] = []


def cut(df: DataFrame, name: str, **options) -> DataFrame:
    """Write to the shared folder and read again: later steps neither recompute nor depend on one executor. `options`: the writer's."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    _MADE.append(path)
    df.write.option("compression", "zstd").options(**options).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def discard(spark: SparkSession) -> int:
    """Delete this driver's intermediate tables. Results that were not written or collected yet can't be read afterwards."""
    jvm, conf = spark._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    n = len(_MADE)
    while _MADE:
        where = jvm.org.apache.hadoop.fs.Path(_MADE.pop())
        where.getFileSystem(conf).delete(where, True)
    return n


def sorted_by_mask(df: DataFrame, mask: str, dims: tuple[str, ...]) -> DataFrame:
    """One range of rows for each file and few files for each mask: row groups then have narrow statistics."""
    return df.repartitionByRange(mask, *dims).sortWithinPartitions(mask, *dims)


def output_bytes(spark: SparkSession, path: str) -> int:
    """Bytes of the data files under a path, through the file system that Spark uses for it."""
    jvm, conf = spark._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    where = jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(conf).getContentSummary(where).getLength()


def count_rows(df: DataFrame) -> int:
    return df.agg(F.count(F.lit(1))).first()[0]
