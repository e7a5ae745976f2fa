"""Exact top-k inner-product search by exhaustive term-at-a-time accumulation.

Vectors are sparse rows of integer weights by term. For a block of queries and a slice of candidates a dense score array is
kept; each term's postings are scattered into it in turn, so every query meets every candidate. A partition of the array
gives the best of the slice, and the slices' bests are merged by a window over k rows a block.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

CANDIDATES, QUERIES, SLICE = 16_384, 4_096, 1_024
EXACT = float(2**52)


def accumulate(queries: np.ndarray, candidates: np.ndarray) -> np.ndarray:
    """Scores of all queries (rows) against all candidates (rows): one term after the other, only where a query has weight."""
    scores = np.zeros((len(queries), len(candidates)), queries.dtype)
    for term in range(queries.shape[1]):
        has = np.flatnonzero(queries[:, term])
        posting = np.flatnonzero(candidates[:, term])
        if len(has) == len(queries) and len(posting) == len(candidates):
            scores += queries[:, term, None] * candidates[None, :, term]
        elif len(has) and len(posting):
            scores[np.ix_(has, posting)] += queries[has, term, None] * candidates[None, posting, term]
    return scores


def best(scores: np.ndarray, ids: np.ndarray, own: np.ndarray, k: int) -> Iterator[tuple[int, np.ndarray]]:
    """For each row the positions of its k best, ties to the smaller id, without its own id. ``ids`` ascend."""
    for row, q in enumerate(own.tolist()):
        s = scores[row]
        may = np.flatnonzero(ids != q)
        if len(may) > k:
            x = s[may]
            bar = np.partition(x, len(x) - k)[len(x) - k]
            above = np.flatnonzero(x > bar)
            may = may[np.concatenate([above, np.flatnonzero(x == bar)[: k - len(above)]])]  # equal scores come by id
        yield row, may


def usable(column: str) -> Column:
    """Vectors that are not null and have no null, NaN or infinite component take part."""
    c = F.col(column)
    fine = F.forall(c, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return c.isNotNull() & F.coalesce(fine, F.lit(False))


def scaled(column: str, scale: int) -> Column:
    return F.transform(F.col(column).cast("array<double>"), lambda x: F.floor(x * F.lit(float(scale))).cast("double"))


def top_k(queries: DataFrame, candidates: DataFrame, k: int = 10, key: str = "id", weights: str = "w") -> DataFrame:
    """(query_id, rank, vec_id, score): the k candidates of highest integer inner product with each query, but itself.

    Both tables have a long key and an array of whole numbers as doubles; a shorter vector has weight 0 in the terms it lacks.
    A score beyond 64 bits is an error. Ties go to the smaller key; rows
    that repeat a key count each; null keys take no part; fewer than k candidates give all of them; empty tables give no
    rows. Blocks of queries meet blocks of candidates in one task each: a task holds 4,096 queries and one slice.
    """
    queries, candidates = (t.select(F.col(key).cast("long").alias("id"), F.col(weights).alias("w")).where("id is not null") for t in (queries, candidates))
    n_queries, n_candidates = queries.count(), candidates.count()
    q_blocks, c_blocks = max(1, -(-n_queries // QUERIES)), max(1, -(-n_candidates // CANDIDATES))
    spread = F.pmod(F.xxhash64("id"), F.lit(c_blocks)).cast("int")
    q_of = F.pmod(F.xxhash64("id"), F.lit(q_blocks)).cast("int")
    asks = queries.select(F.explode(F.sequence(F.lit(0), F.lit(c_blocks - 1))).alias("cb"), q_of.alias("qb"), F.lit(0).alias("kind"), "id", "w")
    gives = candidates.select(spread.alias("cb"), F.explode(F.sequence(F.lit(0), F.lit(q_blocks - 1))).alias("qb"), F.lit(1).alias("kind"), "id", "w")
    rows = asks.unionByName(gives).repartition(max(1, q_blocks * c_blocks), "cb", "qb").sortWithinPartitions("cb", "qb", "kind", "id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, asked, vectors = None, [], []
        ids, pool = [], []

        def score() -> Iterator[pa.RecordBatch]:
            if not asked or not ids:
                return
            width = max(map(len, vectors))  # terms that no query has score nothing
            q, c = (np.array([np.pad(v[:width], (0, width - min(width, len(v)))) for v in t]).reshape(len(t), width) for t in (vectors, pool))
            if (np.abs(q).max(initial=0) * np.abs(c).max(initial=0) * max(1, q.shape[1])) >= EXACT:
                q, c = (np.array([[int(x) for x in r] for r in t], object) for t in (q, c))
            scores, at, out = accumulate(q, c), np.array(ids), []
            for row, cols in best(scores, at, np.array(asked), k):
                out += [(asked[row], int(at[x]), int(scores[row, x])) for x in cols.tolist()]
            yield pa.RecordBatch.from_arrays([pa.array([o[i] for o in out], pa.int64()) for i in range(3)], ["query_id", "vec_id", "score"])

        for batch in batches:
            flat, ends = batch.column(4).flatten().to_numpy(zero_copy_only=False), np.concatenate([[0], np.cumsum(np.diff(batch.column(4).offsets.to_numpy()))])
            for i, (cb, qb, kind, key_) in enumerate(zip(*(batch.column(j).to_pylist() for j in range(4)), strict=True)):
                if (cb, qb) != now:
                    yield from score()
                    now, asked, vectors, ids, pool = (cb, qb), [], [], [], []
                if kind == 0:
                    asked.append(key_)
                    vectors.append(flat[ends[i] : ends[i + 1]])
                elif asked:
                    ids.append(key_)
                    pool.append(flat[ends[i] : ends[i + 1]])
                    if len(ids) >= SLICE:
                        yield from score()
                        ids, pool = [], []
        yield from score()

    found = rows.mapInArrow(run, "query_id long, vec_id long, score long")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def top_k_digest(embeddings: DataFrame, every: int = 100, k: int = 10, scale: int = 1024) -> DataFrame:
    """Every vector whose id is divisible by ``every`` against all others, on floor(scale * x); lengths may differ (:func:`top_k`)."""
    ok = embeddings.where(usable("embedding")).select(F.col("vec_id").alias("id"), scaled("embedding", scale).alias("w"))
    return top_k(ok.where(F.col("id") % every == 0), ok, k)


ORACLE = r"""
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS w FROM embeddings
   WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_sum(list_transform(list_zip(q.w, c.w), lambda p: p[1] * p[2])) AS BIGINT) AS score
   FROM v q JOIN v c ON q.vec_id % 100 = 0 AND q.vec_id <> c.vec_id)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM
   (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) WHERE rank <= 10
"""
