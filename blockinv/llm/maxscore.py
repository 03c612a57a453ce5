"""Exact top-k inner products by MaxScore over the dimensions of dense integer vectors.

A dimension is a term, its column a posting list. With w the query's weight, a candidate's gain in
a term is w * x minus the least value of that product over the shard, so gains are never negative
and their largest value bounds the term. Terms are ordered by bound; with the threshold of the
best k so far, the longest tail whose bounds cannot lift a candidate from nothing to the threshold
is non-essential. Essential postings are traversed for all candidates, the rest are probed in
steps for candidates that can still reach the threshold. Shards are merged afterwards.

Defined results: vectors that are null, empty or hold null, NaN or infinite values take no part,
as query or candidate; shorter vectors count as filled with zeros; equal scores go to the smaller
vec_id; a repeated vec_id is a candidate once for each row (a query never meets rows of its own
vec_id); an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockinv.llm import common, grid

TOP = 10
SCALE = 1024
EVERY = 100
PROBE = 8  # non-essential terms probed between two looks at the threshold


def best(score: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k highest scores, ties to smaller ids."""
    if len(score) > 4 * k:
        floor = np.partition(score, len(score) - k)[len(score) - k]
        at = np.flatnonzero(score >= floor)
    else:
        at = np.arange(len(score))
    return at[np.lexsort((ids[at], -score[at]))[:k]]


class Shard:
    """Postings (one contiguous column per term) and the bounds of one candidate shard."""

    def __init__(self, ids: np.ndarray, x: np.ndarray):
        order = np.argsort(ids, kind="stable")
        self.ids = ids[order]
        self.x = np.ascontiguousarray(x[order])
        self.postings = np.ascontiguousarray(self.x.T)
        self.low, self.high = self.x.min(axis=0), self.x.max(axis=0)

    def top(self, w: np.ndarray, own: int, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(ids, scores) of the k best candidates whose id is not ``own``."""
        least = np.minimum(w * self.low, w * self.high)
        bound = np.maximum(w * self.low, w * self.high) - least
        terms = np.argsort(-bound)
        tail = np.concatenate([np.cumsum(bound[terms][::-1])[::-1], [0.0]])
        base = least.sum()
        other = self.ids != own
        # threshold: exact scores of the head of the strongest posting list
        first = terms[0]
        head = np.argpartition(-w[first] * self.postings[first], min(4 * k, len(self.ids) - 1))[: 4 * k + 1]
        head = head[other[head]]
        theta = -np.inf
        if len(head) >= k:
            theta = np.partition(self.x[head] @ w, len(head) - k)[len(head) - k]
        essential = max(1, int(np.argmax(tail < theta - base))) if (tail < theta - base).any() else len(terms)
        used = terms[:essential]
        part = w[used] @ self.postings[used] + (base - least[used].sum())
        alive = np.flatnonzero(other & (part + tail[essential] >= theta))
        part = part[alive]
        at = essential
        while at < len(terms) and len(alive):
            step = terms[at : at + PROBE]
            at += len(step)
            if len(alive) > len(self.ids) // 4:
                gain = (w[step] @ self.postings[step])[alive]
            else:
                gain = self.x[np.ix_(alive, step)] @ w[step]
            part = part + gain - least[step].sum()
            if len(alive) > k:
                theta = max(theta, np.partition(part, len(part) - k)[len(part) - k])
            live = part + tail[at] >= theta
            alive, part = alive[live], part[live]
        pick = best(part, self.ids[alive], k)
        return self.ids[alive[pick]], part[pick]


def integers(column: pa.Array, width: int) -> np.ndarray:
    return np.floor(SCALE * common.padded(column, width))


def _cell(k: int):
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        qs, ids, scores = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]
        if left.num_rows and right.num_rows:
            lists = [t.column("embedding").combine_chunks() for t in (left, right)]
            width = max(int(np.diff(c.offsets.to_numpy()).max()) for c in lists)
            shard = Shard(left.column("vec_id").to_numpy(), integers(lists[0], width))
            for q, w in zip(right.column("vec_id").to_numpy(), integers(lists[1], width)):
                i, s = shard.top(w, q, k)
                qs.append(np.full(len(i), q))
                ids.append(i)
                scores.append(s)
        cols = [np.concatenate(qs), np.concatenate(ids), np.rint(np.concatenate(scores)).astype(np.int64)]
        return pa.table([pa.array(c) for c in cols], names=["query_id", "vec_id", "score"])

    return run


def top_k(vectors: DataFrame, queries: DataFrame, k: int = TOP) -> DataFrame:
    """(query_id, rank, vec_id, score): scores are exact while they stay below 2**53."""
    clean = [d.select(F.col("vec_id").cast("long"), "embedding").where(common.finite_vector("embedding") & F.col("vec_id").isNotNull()) for d in (vectors, queries)]
    return grid.search(clean[0], clean[1], _cell(k), k, "long")


def op2_maxscore(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = common.table(spark, sf_dir, "embeddings")
    return top_k(vectors, vectors.where(F.col("vec_id") % EVERY == 0))


ORACLE_SQL = {
    "op2_maxscore": f"""
WITH good AS (
  SELECT vec_id, embedding FROM embeddings
  WHERE vec_id IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), term AS (
  SELECT vec_id, generate_subscripts(embedding, 1) AS d, unnest(embedding) AS x FROM good
), weight AS (
  SELECT vec_id, d, CAST(floor({SCALE} * CAST(x AS DOUBLE)) AS BIGINT) AS x FROM term
), scored AS (
  SELECT q.vec_id AS query_id, c.vec_id, CAST(sum(q.x * c.x) AS BIGINT) AS score
  FROM weight q JOIN weight c ON q.d = c.d AND q.vec_id <> c.vec_id
  WHERE q.vec_id % {EVERY} = 0 GROUP BY ALL
), ranked AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM scored
)
SELECT query_id, rank, vec_id, score FROM ranked WHERE rank <= {TOP}"""
}
