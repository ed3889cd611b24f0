"""Nearest neighbours by a block matrix join of int8 tiles.

Queries and candidates are dealt into blocks by their ids; each pair of blocks is one tile. In a
tile the vectors are rounded to int8 with a scale of their own, and one integer matrix product gives all
inner products with a bound on the rounding error. A pair survives if its upper bound reaches
the k-th largest lower bound of its query; survivors are recomputed in double precision from the original vectors and
kept in a heap of k for each query. The tiles' heaps are merged by rank. The result is exact.

Equal vectors in a block are multiplied once; of their ids the k + 1 least can be among
the k nearest (ties go to the smaller id, one may be the query itself).

Defined results: vectors that are null, empty, zero or hold null or non-finite components take no part,
nor do rows without an id; rows repeated with id and vector count once; inner products are between
vectors of one dimension; fewer candidates than k give fewer rows; an empty table none.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gapfill.llm.common import staged, table

K = 20
QUERY_EVERY = 20
QUERY_BLOCK = 4096
CANDIDATE_BLOCK = 16_384
#: Components of a vector for which blocks are sized; longer vectors go in smaller blocks.
BLOCK_DIM = 64
#: Queries by distinct candidates that are multiplied at once.
SUB_QUERIES, SUB_CANDIDATES = 512, 4096


def rounded(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """int8 values (as float32, for the matrix product), scale, norm of the rounding error, norm of the rounded vector."""
    scale = np.abs(x).max(axis=1) / 127
    scale[scale == 0] = 1.0  # only where the largest component underflows; the error norm covers it
    q = np.rint(x / scale[:, None])
    back = q * scale[:, None]
    return q.astype(np.float32), scale, np.linalg.norm(x - back, axis=1), np.linalg.norm(back, axis=1)


def tile(q_ids: np.ndarray, q: np.ndarray, c_ids: np.ndarray, c: np.ndarray, k: int) -> tuple[list[int], list[int], list[float]]:
    """query id, candidate id, score of the k nearest in the tile of each query."""
    order = np.argsort(c_ids, kind="stable")
    c_ids, c = c_ids[order], np.ascontiguousarray(c[order])
    _, first, inverse = np.unique(c.view(np.dtype((np.void, c.dtype.itemsize * c.shape[1]))).reshape(-1), return_index=True, return_inverse=True)
    members = np.argsort(inverse, kind="stable")  # ids of each distinct vector, ascending
    begin = np.searchsorted(inverse[members], np.arange(len(first) + 1))
    distinct = c[first]
    wide = np.float32 if c.shape[1] * 127 * 127 < 2**24 else np.float64  # the product must be exact
    ci, cs, ce, cn = rounded(distinct)
    qi, qs, qe, _ = rounded(q)
    ci, qi, q_norm = ci.astype(wide), qi.astype(wide), np.linalg.norm(q, axis=1)
    heaps: list[list[tuple[float, int]]] = [[] for _ in q_ids]
    for a in range(0, len(q), SUB_QUERIES):
        for b in range(0, len(distinct), SUB_CANDIDATES):
            x, y = slice(a, a + SUB_QUERIES), slice(b, b + SUB_CANDIDATES)
            near = (qi[x] @ ci[y].T).astype(np.float64) * qs[x, None] * cs[None, y]
            slack = q_norm[x, None] * ce[None, y] + qe[x, None] * cn[None, y]
            slack += 1e-12 * (np.abs(near) + slack + q_norm[x, None] * cn[None, y])
            # k + 1, as one of them may be the query itself
            enough = np.partition(near - slack, -(k + 1), axis=1)[:, -(k + 1)] if near.shape[1] > k else np.full(len(near), -np.inf)
            floor = np.array([h[0][0] if len(h) == k else -np.inf for h in heaps[x]])
            rows, cols = np.nonzero(near + slack >= np.maximum(enough, floor)[:, None])
            for at in range(0, len(rows), 65_536):
                r, d = rows[at : at + 65_536] + a, cols[at : at + 65_536] + b
                # summed component by component, so that every way of working it out gives the same bits
                score = np.cumsum(q[r] * distinct[d], axis=1)[:, -1]
                for i, j, s in zip(r.tolist(), d.tolist(), score.tolist(), strict=True):
                    heap = heaps[i]
                    for id_ in c_ids[members[begin[j] : min(begin[j + 1], begin[j] + k + 1)]].tolist():
                        if id_ == q_ids[i]:
                            continue
                        item = (s, -id_)
                        if len(heap) < k:
                            heapq.heappush(heap, item)
                        elif item > heap[0]:
                            heapq.heapreplace(heap, item)
                        else:
                            break
    out = [(int(i), -n, s) for i, heap in zip(q_ids, heaps, strict=True) for s, n in heap]
    return tuple(map(list, zip(*out, strict=True))) if out else ([], [], [])


def usable(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    v = F.col(vector_col).cast("array<double>")
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))) & F.exists(v, lambda x: x != 0)
    return vectors.select(F.col(id_col).cast("long").alias("id"), v.alias("vector")).filter(F.col("id").isNotNull() & v.isNotNull() & fine).dropDuplicates()


def nearest(vectors: DataFrame, k: int = K, every: int = QUERY_EVERY, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score: the `k` nearest of each row whose id is divisible by `every`."""
    rows = staged(usable(vectors, id_col, vector_col).withColumn("dim", F.size("vector")), "ann-vectors")
    is_query = F.pmod("id", F.lit(every)) == 0
    n, n_queries, dim = rows.agg(F.count("*"), F.count(F.when(is_query, 1)), F.coalesce(F.max("dim"), F.lit(1))).first()
    # blocks are bounded in components, so that longer vectors go in smaller blocks
    wide = max(1, -(-dim // BLOCK_DIM))
    blocks, query_blocks = max(1, -(-n * wide // CANDIDATE_BLOCK)), max(1, -(-n_queries * wide // QUERY_BLOCK))

    def dealt(df: DataFrame, own: str, own_n: int, other: str, other_n: int) -> DataFrame:
        df = df.withColumn(own, F.pmod(F.xxhash64("id"), F.lit(own_n)))
        return df.withColumn(other, F.explode(F.expr(f"sequence(0L, {other_n - 1}L)")))

    queries = dealt(rows.filter(is_query), "qb", query_blocks, "cb", blocks)
    candidates = dealt(rows, "cb", blocks, "qb", query_blocks)
    keys = ["dim", "qb", "cb"]

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        names, types = ["query_id", "vec_id", "score"], (pa.int64(), pa.int64(), pa.float64())
        columns: tuple = ([], [], [])
        if left.num_rows and right.num_rows:
            matrix = lambda t: t.column("vector").combine_chunks().flatten().to_numpy().reshape(t.num_rows, -1)
            columns = tile(left.column("id").to_numpy(), matrix(left), right.column("id").to_numpy(), matrix(right), k)
        return pa.table([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=names)

    found = queries.groupBy(*keys).cogroup(candidates.groupBy(*keys)).applyInArrow(run, "query_id long, vec_id long, score double")
    best = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    ranked = found.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k)
    return ranked.select("query_id", "rank", "vec_id", "score")


OP5_SQL = """
WITH e AS (SELECT DISTINCT vec_id, embedding::DOUBLE[] AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
    AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
p AS (SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.v, c.v) AS score FROM e q JOIN e c ON c.vec_id <> q.vec_id AND len(c.v) = len(q.v)
  WHERE q.vec_id % 20 = 0)
SELECT query_id, rank::INT AS rank, vec_id, score
FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM p) WHERE rank <= 20
"""


def op5_block_matrix_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest(table(spark, sf_dir, "embeddings"))
