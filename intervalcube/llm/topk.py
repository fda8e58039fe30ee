"""Exact top-k inner products by pivot-table elimination.

Vectors are points in Euclidean space, and the inner product of a query and a vector follows from their
norms and their distance. Distances to pivots, computed once for each row, bound the distance from below
by the triangle inequality: the largest difference over all pivots. So each candidate has an upper
bound of its score; a query takes candidates in the order of that bound and stops when the bound of the
next is behind its k-th best so far, ties included. Nothing is left out that could be in the result.

Queries and candidates meet in blocks of bounded size; each block starts with a floor for the k-th best
that the query has already from a fixed number of candidates, and gives k rows for each query at most.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import flat, given_back, stored

#: Pivots are chosen far apart among this many rows; the floors come from the same rows.
SAMPLE_ROWS, PIVOTS = 1024, 24
#: Rows of a block of candidates, and of queries.
CANDIDATES, QUERIES = 2048, 2048
#: Candidates that a query looks at between two looks at its bound.
STRIDE = 128


def _unpack(blobs: pa.Array, kind=np.int64) -> list[np.ndarray]:
    data, at = flat(blobs)
    return [data[a:b].view(kind) if (b - a) else np.empty(0, kind) for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]


def _pivots(vectors: np.ndarray, most: int) -> np.ndarray:
    """Rows far from one another: each next one has the largest distance to those before."""
    chosen = [int(np.argmax((vectors.astype(float) ** 2).sum(1)))]
    near = np.full(len(vectors), np.inf)
    while len(chosen) < min(most, len(vectors)):
        near = np.minimum(near, np.sqrt(((vectors - vectors[chosen[-1]]).astype(float) ** 2).sum(1)))
        if near.max() == 0:
            break
        chosen.append(int(np.argmax(near)))
    return vectors[chosen]


def top_k(rows: DataFrame, k: int = 5, every: int = 50, scale: int = 256, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score): of each query, a row whose id is divisible by `every`, its k best others.

    Components become floor(scale * x). Vectors that are null or hold null or non-finite components take no
    part, as queries or candidates, nor do rows without an id. Only vectors of equal length are compared.
    A query's own row is the one with its id; rows that repeat an id are the same row and count once (the
    least vector). Ties go to the smaller id; queries with fewer than k candidates have fewer rows. Scores
    must fit a long. Further columns are not read. An empty table gives an empty result.
    """
    spark = rows.sparkSession
    x = F.col(vector_col).cast("array<double>")
    usable = F.col(id_col).isNotNull() & x.isNotNull() & F.forall(x, lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) < F.lit(math.inf)))
    whole = F.transform(x, lambda c: F.floor(F.lit(float(scale)) * c))
    points = rows.where(usable).groupBy(F.col(id_col).cast("long").alias("id")).agg(F.min(whole).alias("v")).withColumn("dim", F.size("v"))
    points = stored(points.withColumn("h", F.xxhash64("id")), "topk-points")
    counted = {r["dim"]: r["n"] for r in points.groupBy("dim").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n")).limit(64).collect()}
    sample: dict[int, np.ndarray] = {}
    ids: dict[int, np.ndarray] = {}
    for dim in counted:  # bounded: SAMPLE_ROWS rows of each of the commonest lengths; other lengths do without pivots
        got = points.where(F.col("dim") == dim).orderBy("h", "id").limit(SAMPLE_ROWS).select("id", "v").collect()
        sample[dim] = np.array([r["v"] for r in got], np.int64).reshape(len(got), dim)
        ids[dim] = np.array([r["id"] for r in got], np.int64)
    pivots = {dim: _pivots(v, PIVOTS) for dim, v in sample.items() if len(v) and dim}

    def describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows with packed vectors, their distances to the pivots, and for queries the floor from the sample."""
        for batch in batches:
            key, dims = batch.column(0).to_numpy(), batch.column(2).to_numpy(zero_copy_only=False)
            values = batch.column(1).flatten().to_numpy(zero_copy_only=False).astype(np.int64)
            at = np.concatenate([[0], np.cumsum(dims)])
            floors, vectors, far = np.full(len(key), np.iinfo(np.int64).min), [b""] * len(key), [b""] * len(key)
            for dim in np.unique(dims).tolist():
                who = np.flatnonzero(dims == dim)
                v = values[at[who][:, None] + np.arange(dim)]
                for i, row in zip(who.tolist(), v, strict=True):
                    vectors[i] = row.tobytes()
                if dim in pivots:
                    p = pivots[dim]
                    d = np.sqrt(np.maximum(((v[:, None, :] - p[None, :, :]).astype(float) ** 2).sum(-1), 0)) if len(v) * len(p) * dim < 1 << 22 else np.stack([np.sqrt(((v - q).astype(float) ** 2).sum(1)) for q in p], 1)
                    for i, row in zip(who.tolist(), d, strict=True):
                        far[i] = row.tobytes()
                asks = who[key[who] % every == 0]
                if dim in sample and len(asks):
                    scores = values[at[asks][:, None] + np.arange(dim)] @ sample[dim].T
                    scores[key[asks][:, None] == ids[dim][None, :]] = np.iinfo(np.int64).min
                    if scores.shape[1] >= k:
                        floors[asks] = np.partition(scores, scores.shape[1] - k, axis=1)[:, scores.shape[1] - k]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(vectors, pa.binary()), pa.array(far, pa.binary()), pa.array(floors, pa.int64())], names=["id", "dim", "v", "far", "floor"])

    table = points.select("id", "v", "dim").mapInArrow(lambda b: given_back(describe(b)), "id long, dim int, v binary, far binary, floor long")
    n_blocks = max(1, -(-sum(counted.values()) // CANDIDATES))
    n_asks = max(1, -(-points.where(F.col("id") % every == 0).count() // QUERIES))
    block = lambda n, salt: F.pmod(F.xxhash64("id", F.lit(salt)), F.lit(n)).cast("int")
    cells = lambda df, own, n_own, other, n_other: df.withColumn(own, block(n_own, own)).withColumn(other, F.explode(F.sequence(F.lit(0), F.lit(n_other - 1))))
    held = cells(table.drop("floor"), "c", n_blocks, "q", n_asks)
    asks = cells(table.where(F.col("id") % every == 0), "q", n_asks, "c", n_blocks)

    def meet(asked: pa.Table, has: pa.Table) -> pa.Table:
        out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        if asked.num_rows and has.num_rows:
            col = lambda t, name: t.column(name).combine_chunks()
            have_dim, ask_dim = col(has, "dim").to_numpy(), col(asked, "dim").to_numpy()
            have_v, ask_v, have_far, ask_far = _unpack(col(has, "v")), _unpack(col(asked, "v")), _unpack(col(has, "far"), np.float64), _unpack(col(asked, "far"), np.float64)
            have_id, ask_id, floors = col(has, "id").to_numpy(), col(asked, "id").to_numpy(), col(asked, "floor").to_numpy()
            for dim in np.unique(ask_dim).tolist():
                who, mine = np.flatnonzero(have_dim == dim), np.flatnonzero(ask_dim == dim)
                if not len(who):
                    continue
                v, key = np.stack([have_v[i] for i in who]), have_id[who]
                far, norm = np.stack([have_far[i] for i in who]), (v.astype(float) ** 2).sum(1)
                for i in mine.tolist():
                    best = _search(ask_v[i], ask_far[i], v, far, norm, key, int(ask_id[i]), int(floors[i]), k)
                    out.append((np.full(len(best[0]), ask_id[i]), *best))
        cols = [np.concatenate([o[j] for o in out]) if out else np.empty(0, np.int64) for j in range(3)]
        return pa.table({"query_id": pa.array(cols[0], pa.int64()), "vec_id": pa.array(cols[1], pa.int64()), "score": pa.array(cols[2], pa.int64())})

    met = asks.groupBy("c", "q").cogroup(held.groupBy("c", "q")).applyInArrow(meet, "query_id long, vec_id long, score long")
    ranked = met.withColumn("rank", F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")))
    return ranked.where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _search(q, q_far, v, far, norm, key, own, floor, k) -> tuple[np.ndarray, np.ndarray]:
    """Ids and scores of the k best candidates of one block whose score is `floor` or more."""
    square = float((q.astype(float) ** 2).sum())
    gap = np.abs(far - q_far[None, :]).max(1) if far.shape[1] else np.zeros(len(v))
    most = (square + norm - gap * gap) / 2
    bound = np.floor(most + 1e-9 * (square + norm) + 1e-6)  # scores are integers; what rounding may have cost is added
    alive = np.flatnonzero((bound >= floor) & (key != own))
    alive = alive[np.lexsort((key[alive], -bound[alive]))]
    best_id, best = np.empty(0, np.int64), np.empty(0, np.int64)
    for begin in range(0, len(alive), STRIDE):
        part = alive[begin : begin + STRIDE]
        if len(best) == k and (-bound[part[0]], key[part[0]]) > (-best[-1], best_id[-1]):
            break
        best_id, best = np.concatenate([best_id, key[part]]), np.concatenate([best, v[part] @ q])
        top = np.lexsort((best_id, -best))[:k]
        best_id, best = best_id[top], best[top]
    return best_id, best


def op1_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return top_k(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


ORACLE_SQL = """
WITH u AS (SELECT vec_id AS id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::BIGINT) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.id AS query_id, c.id AS vec_id, list_sum(list_transform(list_zip(q.v, c.v), lambda z: z[1] * z[2]))::BIGINT AS score
  FROM u q JOIN u c ON c.id <> q.id WHERE q.id % 50 = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
