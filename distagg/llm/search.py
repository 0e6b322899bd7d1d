"""Exact top-k by inner product, a term at a time.

Vectors become sparse rows of whole numbers: term d weighs floor(256 x).  The
candidates are dealt into groups and the queries into blocks; a task has one
group and one block.  It turns its candidates into postings, a list of rows and
weights for each term, and for some queries at once scatters query weight x
posting weight into a dense array of scores.  The best k of each query are
selected there and merged over all groups.  Both sides are only ever split: no
pair leaves its task except the k best, and every candidate is scored.

Defined cases: vectors that are null or hold a null or non-finite component
take no part; terms that one side lacks weigh nothing; equal scores go to the
smaller id; a row never finds its own id; rows that share an id are candidates
each by itself and, as queries, answered together: the k best pairs of any of them;
empty tables give an empty result; extra columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

GROUP, BLOCK, AT_ONCE = 32_768, 32_768, 32


def _weights(column: pa.ChunkedArray) -> list[np.ndarray]:
    flat = column.combine_chunks()
    flat = flat.chunk(0) if isinstance(flat, pa.ChunkedArray) else flat
    ends = flat.offsets.to_numpy()
    values = np.floor(flat.values.to_numpy(zero_copy_only=False) * 256.0)
    return ends, values


def _scored(k: int):
    def run(candidates: pa.Table, queries: pa.Table) -> pa.Table:
        nothing = pa.table({"query_id": pa.array([], pa.int64()), "vec_id": pa.array([], pa.int64()), "score": pa.array([], pa.int64())})
        if not candidates.num_rows or not queries.num_rows:
            return nothing
        candidates = candidates.sort_by("vec_id")
        ends, values = _weights(candidates.column("vector"))
        ids = candidates.column("vec_id").to_numpy()
        qends, qvalues = _weights(queries.column("vector"))
        qids = queries.column("query_id").to_numpy()
        n, width = len(ids), int(max(np.diff(ends).max(), np.diff(qends).max()))
        # exact while sums stay below 2**63; larger weights use unbounded integers
        most = float(np.abs(values).max(initial=0)) * float(np.abs(qvalues).max(initial=0)) * width
        kind = np.int64 if most < 2.0**62 else object
        whole = (lambda x: x.astype(np.int64)) if kind is np.int64 else (lambda x: np.array([int(v) for v in x], object))
        row = np.repeat(np.arange(n), np.diff(ends))
        term = np.arange(len(row)) - np.repeat(ends[:-1] - ends[0], np.diff(ends))
        values = whole(values[ends[0] : ends[-1]])
        order = np.argsort(term[values != 0], kind="stable")
        row, weight = row[values != 0][order], values[values != 0][order]
        cut = np.searchsorted(term[values != 0][order], np.arange(width + 1))
        qvalues = whole(qvalues)
        out: list[tuple] = []
        for at in range(0, len(qids), AT_ONCE):
            some = range(at, min(at + AT_ONCE, len(qids)))
            query = np.zeros((len(some), width), kind)
            for r, q in enumerate(some):
                query[r, : qends[q + 1] - qends[q]] = qvalues[qends[q] : qends[q + 1]]
            scores = np.zeros((len(some), n), kind)
            for d in range(width):
                lo, hi = cut[d], cut[d + 1]
                if lo == hi or not query[:, d].any():
                    continue
                add = query[:, d, None] * weight[None, lo:hi]
                if hi - lo == n:
                    scores += add
                else:
                    scores[:, row[lo:hi]] += add
            for r, q in enumerate(some):
                other = np.flatnonzero(ids != qids[q])
                s = scores[r, other]
                if len(s) > k:
                    least = np.partition(s, len(s) - k)[len(s) - k] if kind is np.int64 else sorted(s)[len(s) - k]
                    above = np.flatnonzero(s > least)
                    keep = np.concatenate([above, np.flatnonzero(s == least)[: k - len(above)]])
                    other, s = other[keep], s[keep]
                out.append((np.full(len(s), qids[q]), ids[other], np.clip(s, -(2**63), 2**63 - 1).astype(np.int64)))
        return pa.table(dict(zip(("query_id", "vec_id", "score"), (np.concatenate(c) for c in zip(*out)))))

    return run


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 5) -> DataFrame:
    """query_id, rank, vec_id, score: the k best other rows of each query row."""

    def fit(df: DataFrame, name: str) -> DataFrame:
        x = F.col("embedding").cast("array<double>")
        fine = F.coalesce(F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))), F.lit(False))
        return df.where(F.col("vec_id").isNotNull() & fine).select(F.col("vec_id").cast("long").alias(name), x.alias("vector"))

    left, right = fit(vectors, "vec_id"), fit(queries, "query_id")
    blocks = max(1, -(-right.count() // BLOCK))
    fewest = vectors.sparkSession.sparkContext.defaultParallelism * 2
    parts = max(fewest, -(-left.count() // GROUP))
    left = left.withColumn("g", F.pmod(F.xxhash64("vec_id"), F.lit(parts)).cast("int")).withColumn("q", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    right = right.withColumn("q", F.pmod(F.xxhash64("query_id"), F.lit(blocks)).cast("int")).withColumn("g", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
    met = left.groupBy("g", "q").cogroup(right.groupBy("g", "q")).applyInArrow(_scored(k), "query_id long, vec_id long, score long")
    best = Window.partitionBy("query_id").orderBy(F.col("score").desc(), F.col("vec_id"))
    return met.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


ORACLE = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS w FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.w, c.w)::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0)
SELECT query_id, rank::INTEGER AS rank, vec_id, score FROM (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) WHERE rank <= 5
"""
