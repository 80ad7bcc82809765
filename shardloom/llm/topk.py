"""Exact top-k inner products by blocks of documents with pruning.

Vectors are turned into integers.  Documents, in the order of their id, form blocks; a block
keeps a forward index (the packed matrix of its vectors) and, for each dimension, its largest
and smallest value.  Summed over a query's dimensions these give a bound that no document of
the block can exceed.  Each task orders its blocks by that bound for every query, scores them
in this order through the forward index, and leaves a query's remaining blocks when the bound
falls below its k-th score so far.  Ties are kept alive (a block is left only when its bound
is strictly below), so the smaller id wins among equal scores.

Edge cases: vectors that are null, or hold null or non-finite components, take no part; components
and scores are exact 64-bit numbers, and one beyond them fails the job; null
ids take no part; with fewer than k candidates all are returned; vectors of another length
than the query's are no candidates of it; repeated ids are separate candidates, but no row is
a candidate of a query with its own id, and queries of one id share one ranking; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, table

BLOCK = 256
CHUNK = 1024
SCALE = 256


def quantised(df: DataFrame, id_col: str, vec_col: str, scale: int = SCALE) -> DataFrame:
    """(vec_id, v): floor(scale * x) of each component, for vectors that are whole and finite."""
    wide = F.raise_error(F.lit("a component, times the scale, is beyond 64 bits")).cast("long")
    v = F.transform(F.col(vec_col), lambda x: F.when(F.abs(F.lit(scale) * x.cast("double")) < F.lit(2.0**63), F.floor(F.lit(scale) * x.cast("double"))).otherwise(wide))
    fine = F.col(vec_col).isNotNull() & F.forall(vec_col, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return df.where(F.col(id_col).isNotNull() & fine).select(F.col(id_col).cast("long").alias("vec_id"), v.alias("v"))


def blocks(vectors: DataFrame, block: int = BLOCK) -> DataFrame:
    """One row for each block: ids, packed values, and per-dimension bounds.  Rows of one block have one length."""
    ordered = vectors.repartitionByRange("vec_id").sortWithinPartitions("vec_id")

    def run(batches):
        held: dict[int, list] = {}

        def row(dim, rows):
            ids = np.concatenate([r[0] for r in rows])
            m = np.concatenate([r[1] for r in rows])
            return [dim, ids.tobytes(), m.tobytes(), m.max(0).tobytes() if dim else b"", m.min(0).tobytes() if dim else b""]

        def batch(rows):
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), [pa.int32(), *[pa.binary()] * 4])], ["dim", "ids", "v", "top", "low"])

        for b in batches:
            ids = b.column(0).to_numpy(zero_copy_only=False)
            lists = b.column(1)
            size = lists.value_lengths().to_numpy(zero_copy_only=False)
            flat = lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
            begin = np.cumsum(size) - size
            for dim in np.unique(size).tolist():
                rows = np.flatnonzero(size == dim)
                m = flat[begin[rows][:, None] + np.arange(dim)]
                waiting = held.setdefault(dim, [])
                waiting.append((ids[rows].astype(np.int64), m))
                if sum(len(r[0]) for r in waiting) >= block:
                    i, v = np.concatenate([r[0] for r in waiting]), np.concatenate([r[1] for r in waiting])
                    whole = len(i) // block * block
                    yield batch([row(dim, [(i[a : a + block], v[a : a + block])]) for a in range(0, whole, block)])
                    held[dim] = [(i[whole:], v[whole:])] if whole < len(i) else []
        rest = [row(dim, rows) for dim, rows in held.items() if rows]
        if rest:
            yield batch(rest)

    return ordered.mapInArrow(run, "dim int, ids binary, v binary, top binary, low binary")


def _better(scores, ids, more, more_ids, k):
    """The k best of each row by score, then id."""
    s, i = np.concatenate([scores, more], 1), np.concatenate([ids, more_ids], 1)
    order = np.lexsort((i, ~s), axis=1)[:, :k]  # ~s falls as s grows, without overflow
    return np.take_along_axis(s, order, 1), np.take_along_axis(i, order, 1)


_NONE = -(2**63)


def _whole(scores: np.ndarray, clip: bool = False) -> np.ndarray:
    """Scores as 64-bit numbers; one beyond them fails, a bound beyond them is as good as the largest."""
    if scores.dtype == object:
        if clip:
            return np.minimum(np.maximum(scores, _NONE + 1), 2**63 - 1).astype(np.int64)
        if scores.size and (scores.max() >= 2**63 or scores.min() <= _NONE):
            raise OverflowError("a score is beyond 64 bits")
    return scores.astype(np.int64)



def _kind(queries: np.ndarray, found: list) -> type:
    """The narrowest kind of number in which all scores, and bounds of blocks, are exact."""
    top = lambda m: max(int(m.max(initial=0)), -int(m.min(initial=0)))
    most = queries.shape[1] * top(queries) * max((top(b[1]) for b in found), default=0)
    return np.float64 if most < 2**53 else np.int64 if most < 2**62 else object


def search_blocks(queries: np.ndarray, query_ids: np.ndarray, found: list, k: int):
    """Best (scores, ids) of each query over blocks (ids, matrix, top, low); and how many of the block scorings were needed."""
    n = len(queries)
    best, best_ids = np.full((n, k), _NONE), np.full((n, k), np.iinfo(np.int64).max)
    exact = _kind(queries, found)
    up, down = np.maximum(queries, 0).astype(exact), np.minimum(queries, 0).astype(exact)
    tops, lows = np.stack([b[2] for b in found]).astype(exact), np.stack([b[3] for b in found]).astype(exact)
    bound = _whole(up @ tops.T + down @ lows.T, True)
    order = np.argsort(bound, axis=1, kind="stable")[:, ::-1]
    q = queries.astype(exact)
    used = 0
    for turn in range(len(found)):
        which = order[:, turn]
        alive = np.take_along_axis(bound, which[:, None], 1)[:, 0] >= best[:, -1]
        if not alive.any():
            break
        for b in np.unique(which[alive]):
            rows = np.flatnonzero(alive & (which == b))
            ids, m = found[b][0], found[b][1].astype(exact)
            scores = _whole(q[rows] @ m.T)
            own = query_ids[rows][:, None] == ids[None]
            more_ids = np.where(own, np.iinfo(np.int64).max, ids[None])
            scores[own] = _NONE
            best[rows], best_ids[rows] = _better(best[rows], best_ids[rows], scores, more_ids, k)
            used += len(rows)
    return best, best_ids, used


def search(vectors: DataFrame, queries: DataFrame, k: int = 5, block: int = BLOCK, chunk: int = CHUNK) -> DataFrame:
    """(query_id, rank, vec_id, score) for vectors and queries of (vec_id, v).

    Queries are packed in blocks of at most `chunk` and never seen by the driver.  Each part of the
    documents gets every query block once; a task holds the blocks of its part and takes one
    query block at a time.
    """
    indexed = cut(blocks(vectors, block).withColumn("part", F.spark_partition_id()))
    parts = indexed.select("part").distinct()
    asked = blocks(queries.dropDuplicates(["vec_id", "v"]), chunk)
    none = F.lit(b"")
    sent = asked.select(F.lit(1).alias("turn"), "dim", "ids", "v", none.alias("top"), none.alias("low")).join(F.broadcast(parts), F.lit(True))  # one row for each part: a stated query set, in blocks
    both = indexed.select("part", F.lit(0).alias("turn"), "dim", "ids", "v", "top", "low").unionByName(sent)

    def run(batches):
        now, held = None, {}
        for b in batches:
            for part, turn, dim, ids, v, top, low in zip(*[b.column(c).to_pylist() for c in ("part", "turn", "dim", "ids", "v", "top", "low")]):
                if part != now:
                    now, held = part, {}
                i = np.frombuffer(ids, np.int64)
                m = np.frombuffer(v, np.int64).reshape(len(i), dim)
                if turn == 0:
                    held.setdefault(dim, []).append((i, m, np.frombuffer(top, np.int64), np.frombuffer(low, np.int64)))
                elif dim in held:
                    best, best_ids, _ = search_blocks(m, i, held[dim], k)
                    row, col = np.nonzero(best != _NONE)
                    yield pa.RecordBatch.from_arrays([pa.array(i[row]), pa.array(best_ids[row, col]), pa.array(best[row, col])], ["query_id", "vec_id", "score"])

    found = both.select("part", "turn", "dim", "ids", "v", "top", "low").repartition("part").sortWithinPartitions("part", "turn").mapInArrow(run, "query_id long, vec_id long, score long")
    # queries of one id that differ in their vector share a ranking, best first
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank.cast("int")).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op7_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = quantised(table(spark, sf_dir, "embeddings"), "vec_id", "embedding")
    return search(vectors, vectors.where(F.col("vec_id") % 50 == 0))


OP7_SQL = """
WITH e AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS v
  FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
    AND list_aggregate(list_transform(embedding, lambda x: (x IS NOT NULL AND isfinite(x::DOUBLE))::INT), 'min') = 1
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.v, c.v)::BIGINT AS score
  FROM e q JOIN e c ON q.vec_id <> c.vec_id AND len(q.v) = len(c.v)
  WHERE q.vec_id % 50 = 0
), r AS (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
