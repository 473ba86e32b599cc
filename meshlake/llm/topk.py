"""Exact top-k search by inner product: tiles of queries against shards of candidates.

Every (tile, shard) pair is one task: matrix products of blocks of queries with the shard, a partial selection of k in each block, and then
per-query lists that are merged along a tree over the shards.  Tile and shard sizes are fixed, so memory does not grow with the table.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

TILE_ROWS, SHARD_ROWS, BLOCK_ROWS, FAN_IN = 4096, 16384, 256, 8


def integer_vectors(rows: DataFrame, id_col: str, vector_col: str, scale: int = 64) -> DataFrame:
    """(vec_id, v): v is floor(scale * x) of each component as a double.  Rows with a null id or vector, and vectors with a null or
    non-finite component, are left out; components beyond 64-bit integers stop at their ends."""
    v = F.col(vector_col)
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x.cast("double")) | (F.abs(x.cast("double")) == float("inf")))
    rows = rows.where(F.col(id_col).isNotNull() & v.isNotNull()).where(~bad)
    return rows.select(F.col(id_col).cast("long").alias("vec_id"), F.transform(v, lambda x: F.floor(x.cast("double") * scale).cast("long")).alias("v"))


def _products(q: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Exact integer inner products; by floating-point matrix product where every partial sum stays below 2^53."""
    top = float(np.abs(q.astype(np.float64)).max(initial=0)) * float(np.abs(c.astype(np.float64)).max(initial=0)) * q.shape[1]
    if top < 2**53:
        return (q.astype(np.float64) @ c.astype(np.float64).T).astype(np.int64)
    if top < 2**62:
        return q @ c.T
    return np.clip(q.astype(object) @ c.astype(object).T, -(2**63), 2**63 - 1).astype(np.int64)


def block_top(q_ids: np.ndarray, q: np.ndarray, c_ids: np.ndarray, c: np.ndarray, k: int) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Per query the k best candidates (c_ids ascending) by score, ties to the smaller id: (query ids, candidate ids, scores)."""
    out = []
    for at in range(0, len(q), BLOCK_ROWS):
        ids, score = q_ids[at : at + BLOCK_ROWS], _products(q[at : at + BLOCK_ROWS], c)
        for i, own in enumerate(ids):
            row, use = score[i], min(k + int((c_ids == own).sum()), len(c_ids))
            if use < len(row):
                least = np.partition(row, len(row) - use)[len(row) - use]
                sure, tied = np.flatnonzero(row > least), np.flatnonzero(row == least)
                pick = np.concatenate([sure, tied[: use - len(sure)]])  # tied is ascending in the id
            else:
                pick = np.arange(len(row))
            pick = pick[c_ids[pick] != own]
            pick = pick[np.lexsort((c_ids[pick], -row[pick].astype(np.float64) if abs(row[pick]).max(initial=0) < 2**53 else ~row[pick]))][:k]
            out.append((np.full(len(pick), own), c_ids[pick], row[pick]))
    return out


def exact_top_k(vectors: DataFrame, is_query: Column, k: int = 20, tile_rows: int = TILE_ROWS, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """(query_id, rank, vec_id, score) for the rows of integer_vectors() where ``is_query`` holds, against all rows but the query's own.

    vec_id is taken as a key: rows that share the query's id are the query's own.  Vectors are compared with vectors of their own length.  Scores beyond 64-bit integers stop at
    their ends, and are ties then.  Fewer candidates than k give all of them; an empty table gives an empty result.  Components travel in the least width that holds them all.
    """
    sized = vectors.withColumn("dim", F.size("v")).withColumn("q", is_query)
    n, m, low, high = sized.agg(F.count("*"), F.sum(F.col("q").cast("long")), F.min(F.array_min("v")), F.max(F.array_max("v"))).first()
    kind = next((t for t, bits in (("smallint", 15), ("int", 31)) if -(1 << bits) <= (low or 0) and (high or 0) < 1 << bits), "bigint")
    sized = sized.withColumn("v", F.col("v").cast(f"array<{kind}>"))
    shards, tiles = max(1, -(-n // shard_rows)), max(1, -(-(m or 0) // tile_rows))
    own = lambda count: F.pmod(F.xxhash64("vec_id"), F.lit(count)).cast("int")
    queries = sized.where("q").select("dim", own(tiles).alias("tile"), F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("shard"), "vec_id", "v")
    candidates = sized.select("dim", F.explode(F.sequence(F.lit(0), F.lit(tiles - 1))).alias("tile"), own(shards).alias("shard"), F.col("vec_id").alias("other_id"), F.col("v").alias("other"))
    schema = "query_id long, shard int, vec_id long, score long"

    def matrix(t: pa.Table, id_col: str, vector_col: str) -> tuple[np.ndarray, np.ndarray]:
        ids = t.column(id_col).to_numpy()
        flat = t.column(vector_col).combine_chunks().flatten().to_numpy(zero_copy_only=False).astype(np.int64)
        order = np.argsort(ids, kind="stable")
        return ids[order], flat.reshape(len(ids), -1)[order]

    def pair(key, left: pa.Table, right: pa.Table) -> pa.Table:
        got = []
        if left.num_rows and right.num_rows:
            got = block_top(*matrix(left, "vec_id", "v"), *matrix(right, "other_id", "other"), k)
        cat = [np.concatenate(x) if got else np.zeros(0, np.int64) for x in (zip(*got, strict=True) if got else [[], [], []])]
        return pa.table({"query_id": pa.array(cat[0], pa.int64()), "shard": pa.array(np.full(len(cat[0]), key[1].as_py()), pa.int32()), "vec_id": pa.array(cat[1], pa.int64()), "score": pa.array(cat[2], pa.int64())})

    keys = ["dim", "tile", "shard"]
    lists = queries.groupBy(*keys).cogroup(candidates.groupBy(*keys)).applyInArrow(pair, schema)
    width = shards
    while width > 1:
        best = W.partitionBy("query_id", "shard").orderBy(F.col("score").desc(), "vec_id")
        lists = lists.withColumn("shard", F.expr(f"shard div {FAN_IN}").cast("int")).withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).drop("rank")
        width = -(-width // FAN_IN)
    best = W.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return lists.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


TOPK_SQL = r"""
with v as (
  select vec_id, list_transform(embedding, lambda x: floor(64 * x::double)::bigint) as v, len(embedding) as dim from embeddings
  where vec_id is not null and embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x::double))) = 0
), s as (
  select q.vec_id as query_id, c.vec_id, list_sum(list_transform(list_zip(q.v, c.v), lambda x: x[1] * x[2]))::bigint as score
  from v q join v c on q.dim = c.dim and q.vec_id <> c.vec_id where q.vec_id % 20 = 0
)
select * from (select query_id, row_number() over (partition by query_id order by score desc, vec_id)::int as rank, vec_id, score from s) where rank <= 20
"""
