"""Exact top-k by inner product with MaxScore over vector dimensions.

A dimension is a query term, a vector's component its posting. In a shard (a block of vectors) every
query bounds each dimension's part of the score by the shard's extremes. Dimensions are ordered by
the range of their part; a split falls where the ranges behind it can no longer lift a vector from
below the query's threshold. Dimensions before the split are essential and traversed for the whole
shard; those after it are probed, widest range first, for the vectors that stay competitive. The
threshold is the query's k-th best score so far, and blocks are visited with running results; the
results of tasks are merged at the end. All arithmetic is on integers in doubles, which is exact while
the absolute products of a pair sum up to less than 2**53 (components of any size below some 46,000 after
scaling at 64 dimensions always do); beyond that scores are the nearest doubles' sums, cut to the range
of a long.

Queries and vectors meet in a grid: a pass takes as many queries as fit ``PASS_BYTES`` and reads the
vectors once, in blocks of ``BLOCK_ROWS``; the blocks of all tasks meet all queries of the pass. The
number of passes is the size of all queries over ``PASS_BYTES``, as a pass broadcasts its queries.

Vectors that are null or hold a null or non-finite component take no part; a shorter vector counts as
padded with zeros. Ties go to the smaller vec_id. Rows that repeat a vec_id are candidates each, but
a query never meets a row of its own vec_id, and repeated queries count once.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tierfold.llm import common

K = 5
QUERY_EVERY = 50
SCALE = 256
#: Queries that a pass broadcasts, as a matrix of doubles: 65,536 of 64 dimensions.
PASS_BYTES = 32 << 20
BLOCK_ROWS = 4096
LONGEST = float((1 << 63) - 1024)  # the largest double that is a long
RESULT = "query_id long, vec_id long, score long"


def quantized(table: DataFrame) -> DataFrame:
    """vec_id and floor(256 * component) of the vectors that take part."""
    ok = F.col("embedding").isNotNull() & F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x.cast("double")) & (F.abs(x.cast("double")) < float("inf")))
    return table.where(F.col("vec_id").isNotNull() & ok).select(F.col("vec_id").cast("long").alias("vec_id"), F.transform("embedding", lambda x: F.floor(x.cast("double") * SCALE).cast("double")).alias("v"))


def _matrix(lists: pa.Array, width: int) -> np.ndarray:
    lengths = np.diff(lists.offsets.to_numpy())
    values = lists.flatten().to_numpy(zero_copy_only=False)
    if len(lengths) and (lengths == width).all():
        return values.reshape(-1, width)
    out = np.zeros((len(lengths), width))
    rows = np.repeat(np.arange(len(lengths)), lengths)
    cols = np.arange(len(values)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
    out[rows[cols < width], cols[cols < width]] = values[cols < width]
    return out


class TopK:
    """The k best of each query so far, as sorted arrays of score and id."""

    def __init__(self, ids: np.ndarray, k: int):
        self.ids, self.k = ids, k
        self.score = np.full((len(ids), k), -np.inf)
        self.vec = np.full((len(ids), k), np.iinfo(np.int64).max)

    def offer(self, q: int, score: np.ndarray, vec: np.ndarray) -> None:
        s, v = np.concatenate([self.score[q], score]), np.concatenate([self.vec[q], vec])
        best = np.lexsort((v, -s))[: self.k]
        self.score[q], self.vec[q] = s[best], v[best]


def search_block(queries: np.ndarray, best: TopK, x: np.ndarray, vec: np.ndarray) -> None:
    """Offer each query the vectors of a block that can be among its best."""
    low, high = x.min(axis=0), x.max(axis=0)
    columns = np.ascontiguousarray(x.T)
    for q, query in enumerate(queries):
        a, b = query * low, query * high
        top, width = np.maximum(a, b), np.abs(b - a)
        threshold = best.score[q, -1]
        order = np.argsort(-width, kind="stable")
        behind = np.concatenate([np.cumsum(width[order][::-1])[::-1], [0.0]])  # range from each place on
        # a vector's loss against the sum of tops is what it falls short in each dimension
        slack = top.sum() - threshold
        split = int(np.searchsorted(-behind, -max(slack, 0.0) * 0.5, side="left")) if np.isfinite(threshold) else len(order)
        essential = order[: max(1, min(split, len(order)))]
        partial = query[essential] @ columns[essential]
        rest = order[len(essential) :]
        alive = np.flatnonzero(partial + top[rest].sum() >= threshold) if len(rest) or np.isfinite(threshold) else np.arange(len(vec))
        partial = partial[alive]
        at = 0
        while at < len(rest) and len(alive):
            step = rest[at : at + 8]
            at += len(step)
            partial = partial + query[step] @ columns[np.ix_(step, alive)]
            keep = partial + top[rest[at:]].sum() >= threshold
            alive, partial = alive[keep], partial[keep]
        other = vec[alive] != best.ids[q]
        alive, partial = alive[other], partial[other]
        if len(alive) > 4 * best.k:  # only the k-th best and its ties can stay
            cut = np.partition(partial, len(partial) - best.k)[len(partial) - best.k]
            alive, partial = alive[partial >= cut], partial[partial >= cut]
        if len(alive):
            best.offer(q, partial, vec[alive])


def top_k(vectors: DataFrame, queries: DataFrame, k: int = K) -> DataFrame:
    """query_id, rank, vec_id and score of each query's k best among the other vectors."""
    spark = vectors.sparkSession
    common.bound_batches(spark)
    size = queries.agg(F.count("*").alias("n"), F.max(F.size("v")).alias("width")).first()
    blocks = max(1, -(-size["n"] * 8 * max(1, size["width"] or 0) // PASS_BYTES))
    found = None
    for b in range(blocks):
        part = queries.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == b) if blocks > 1 else queries
        rows = part.dropDuplicates(["vec_id"]).toArrow().sort_by("vec_id").combine_chunks()
        ids = rows.column("vec_id").to_numpy()
        width = max((len(x) for x in rows.column("v")), default=0)
        lists = rows.column("v").chunk(0) if rows.num_rows else pa.array([], pa.list_(pa.float64()))
        shared = spark.sparkContext.broadcast((ids, _matrix(lists, width)))

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            ids, matrix = shared.value
            if not len(ids):
                return
            best, seen = TopK(ids, k), False
            held: list[pa.RecordBatch] = []
            count = 0

            def flush() -> None:
                table = pa.Table.from_batches(held).combine_chunks()
                x, vec = _matrix(table.column("v").chunk(0), matrix.shape[1]), table.column("vec_id").to_numpy()
                for at in range(0, len(vec), BLOCK_ROWS):
                    search_block(matrix, best, x[at : at + BLOCK_ROWS], vec[at : at + BLOCK_ROWS])

            for batch in batches:
                if batch.num_rows:
                    held.append(batch)
                    count, seen = count + batch.num_rows, True
                if count >= BLOCK_ROWS:
                    flush()
                    held, count = [], 0
            if held:
                flush()
            if seen:
                q, place = np.nonzero(np.isfinite(best.score))
                yield pa.RecordBatch.from_arrays([pa.array(ids[q]), pa.array(best.vec[q, place]), pa.array(np.clip(best.score[q, place], -LONGEST, LONGEST).astype(np.int64))], ["query_id", "vec_id", "score"])

        shard = vectors.select("vec_id", "v").mapInArrow(common.lean(run), RESULT)
        found = shard if found is None else found.unionByName(shard)
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op7_maxscore(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 5 best of every 50th vector among all others."""
    vectors = quantized(common.table(spark, sf_dir, "embeddings", "vec_id", "embedding"))
    return top_k(vectors, vectors.where(F.col("vec_id") % QUERY_EVERY == 0))


OP7_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(CAST(x AS DOUBLE) * 256)) AS v FROM embeddings
  WHERE embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id AS vec_id, CAST(list_inner_product(q.v, c.v) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0
), r AS (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s
)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 5
"""
