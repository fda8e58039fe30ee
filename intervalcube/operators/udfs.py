"""User-defined forms, where built-in expressions have no equal: table functions and grouped measures."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.trie_local import ImplicationTrie, state_merge
from ..spec import N, CubeSpec


@F.udtf(returnType=T.StructType([T.StructField("bound_mask", T.LongType())]))
class IntervalMasks:
    """Masks of the cells of an interval: SELECT ... FROM cube, LATERAL interval_masks(fixed_mask, implied_mask)."""

    def eval(self, fixed: int, implied: int) -> Iterator[tuple[int]]:
        sub = implied
        while True:
            yield (fixed | sub,)
            if not sub:
                return
            sub = (sub - 1) & implied


def register(spark: SparkSession) -> None:
    spark.udtf.register("interval_masks", IntervalMasks)


@F.pandas_udf(T.DoubleType())
def geometric_mean(v: pd.Series) -> float:
    """An example of a user's grouped measure over base rows."""
    import numpy as np

    return float(np.exp(np.log(v[v > 0]).mean())) if (v > 0).any() else float("nan")


@F.pandas_udf(T.StringType())
def render_dim(value: pd.Series, fixed: pd.Series, implied: pd.Series) -> pd.Series:
    """A dimension's text as `IntervalCube.render` gives it, for columns that are not in a cube."""
    text = value.fillna("\\N").astype(str)
    return text.where(fixed, (text + "~").where(implied, "*"))


def partial_tries(leaves: DataFrame, spec: CubeSpec) -> DataFrame:
    """Nodes of one trie for each partition (leads, key, state); tries of disjoint partitions merge to the whole one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie = ImplicationTrie(spec.n, state_merge(spec))
        for b in batches:
            dims = [b.column(b.schema.names.index(x)).to_pylist() for x in spec.dims]
            states = [b.column(b.schema.names.index(x)).to_pylist() for x in (N, *(s.name for s in spec.states()))]
            for values, state in zip(zip(*dims, strict=True), zip(*states, strict=True), strict=True):
                trie.insert(values, state)
        rows = [(str(path), str(sorted(key.items())), state[0], leaf) for path, key, _, state, leaf in trie.nodes()]
        columns = list(zip(*rows, strict=True)) or [[], [], [], []]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.string(), pa.string(), pa.int64(), pa.bool_()), strict=True)], names=["path", "key", N, "is_leaf"])

    return leaves.mapInArrow(run, f"path string, key string, {N} long, is_leaf boolean")
