"""Nearest neighbours by cosine: anisotropic product quantisation, four-bit tables, exact reranking.

Vectors are scaled to unit length and cut into subspaces of two dimensions with 16 centres each.
Codes and centres minimise a score-aware loss: the part of the residual parallel to the vector is
weighted ``ETA`` times the orthogonal part, because only the former shifts large inner products.
Codes are chosen by coordinate descent, centres by the normal equations of that loss.

The centres are fitted on a bounded sample (``SAMPLE`` rows with the smallest hash of vec_id);
every row is coded and scanned. A query adds up its table entries (two four-bit tables joined to
one of 256 entries) for all codes of a cell; the best ``RERANK`` of each cell are scored again on
the original vectors in double precision. The k-th best of these is a bound: each row has the angle
to its own code beside it, and its angle to the query is at least the angle from the query to that
code less its own. All rows that may still reach the bound are scored as well, so no row among the
nearest is missed, whatever the rows look like.

Defined results: vectors that are null, empty, zero or hold null, NaN or infinite values take no
part; shorter vectors count as filled with zeros; ties go to the smaller vec_id; a query never
meets rows of its own vec_id; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockinv.llm import common, grid, maxscore

TOP = 5
EVERY = 50
SAMPLE = 16_384
CENTRES = 16
ETA = 4.0
RERANK = 96
SLACK = 1e-12


def choose(x: np.ndarray, books: np.ndarray, codes: np.ndarray | None, eta: float, sweeps: int) -> np.ndarray:
    """Codes (n, m) for unit vectors x (n, m, s) under the anisotropic loss, by coordinate descent."""
    n, m, _ = x.shape
    if codes is None:
        codes = np.empty((n, m), np.int64)
        for j in range(m):
            codes[:, j] = ((x[:, j, None, :] - books[j]) ** 2).sum(axis=2).argmin(axis=1)
    along = np.stack([((x[:, j] - books[j][codes[:, j]]) * x[:, j]).sum(axis=1) for j in range(m)], axis=1)
    total = along.sum(axis=1)
    for _ in range(sweeps):
        for j in range(m):
            rest = total - along[:, j]
            gap = x[:, j, None, :] - books[j]
            par = (gap * x[:, j, None, :]).sum(axis=2)
            codes[:, j] = ((gap**2).sum(axis=2) + (eta - 1) * (rest[:, None] + par) ** 2).argmin(axis=1)
            along[:, j] = par[np.arange(n), codes[:, j]]
            total = rest + along[:, j]
    return codes


def fit(x: np.ndarray, eta: float = ETA, rounds: int = 6, seed: int = 7) -> np.ndarray:
    """Codebooks (m, 16, s) for unit vectors x (n, m, s)."""
    n, m, s = x.shape
    rng = np.random.default_rng(seed)
    books = np.stack([x[rng.choice(n, CENTRES, replace=n < CENTRES), j] for j in range(m)])
    codes = None
    for r in range(rounds):
        codes = choose(x, books, codes if r > 2 else None, eta if r > 1 else 1.0, 1)
        weight = eta if r > 1 else 1.0
        resid = np.stack([((x[:, j] - books[j][codes[:, j]]) * x[:, j]).sum(axis=1) for j in range(m)], axis=1)
        total = resid.sum(axis=1)
        for j in range(m):
            rest = total - resid[:, j] + (x[:, j] ** 2).sum(axis=1)
            for c in range(CENTRES):
                at = codes[:, j] == c
                if not at.any():
                    books[j, c] = x[rng.integers(n), j]
                    continue
                own = x[at, j]
                left = at.sum() * np.eye(s) + (weight - 1) * own.T @ own
                books[j, c] = np.linalg.solve(left, own.sum(axis=0) + (weight - 1) * (rest[at, None] * own).sum(axis=0))
    return books


def split(x: np.ndarray, s: int = 2) -> np.ndarray:
    n, d = x.shape
    pad = -d % (2 * s)
    return np.pad(x, ((0, 0), (0, pad))).reshape(n, -1, s)


def scaled(column, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(rows, lengths), each row divided by a power of two: cosines stay as they are, squares stay within range."""
    x = common.padded(column, width)
    x = np.ldexp(x, -np.frexp(np.abs(x).max(axis=1, initial=0.0))[1][:, None])
    return x, np.sqrt((x * x).sum(axis=1))


def angles(x: np.ndarray, books: np.ndarray, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(length of the code's vector, cosine of its angle to x) for unit vectors x (n, m, s)."""
    long, along = np.zeros(len(x)), np.zeros(len(x))
    for j in range(x.shape[1]):
        c = books[j][codes[:, j]]
        long += (c * c).sum(axis=1)
        along += (c * x[:, j]).sum(axis=1)
    long = np.sqrt(long)
    return long, np.clip(np.divide(along, long, out=np.zeros(len(x)), where=long > 0), -1, 1)


def _cell(books: np.ndarray, width: int, k: int, rerank: int):
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        qs, ids, scores = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]
        if left.num_rows and right.num_rows:
            own = left.column("vec_id").to_numpy()
            x, norm = scaled(left.column("embedding"), width)
            two = np.ascontiguousarray(np.frombuffer(b"".join(left.column("code").to_pylist()), np.uint8).reshape(len(x), -1).T)
            long, g = left.column("long").to_numpy(), left.column("along").to_numpy()
            per = np.divide(1.0, long, out=np.zeros(len(x)), where=long > 0)
            off = np.sqrt(np.maximum(0, 1 - g * g))
            for q, v, z in zip(right.column("vec_id").to_numpy(), *scaled(right.column("embedding"), width)):
                tables = np.einsum("mcs,ms->mc", books, split((v / z)[None])[0])
                joined = (tables[0::2, :, None] + tables[1::2, None, :]).reshape(len(two), -1)
                near = joined[0][two[0]]
                for t, c in zip(joined[1:], two[1:]):
                    near += t[c]
                near *= per  # the cosine to each code
                np.clip(near, -1, 1, out=near)
                most = near * g + np.sqrt(1 - near * near) * off  # cosine of the two angles' difference
                most[near > g] = 1
                m = min(max(rerank, k) + 1, len(near))
                at = np.argpartition(near, len(near) - m)[len(near) - m :]
                at = at[own[at] != q]
                exact = (x[at] * v).sum(axis=1) / (norm[at] * z)
                if len(at) >= k:
                    most[at] = -2
                    bound = np.partition(exact, len(at) - k)[len(at) - k]
                    more = np.flatnonzero((most >= bound - SLACK) & (own != q))
                    at, exact = np.concatenate([at, more]), np.concatenate([exact, (x[more] * v).sum(axis=1) / (norm[more] * z)])
                else:  # rows of the query's own id took the places
                    at = np.flatnonzero(own != q)
                    exact = (x[at] * v).sum(axis=1) / (norm[at] * z)
                at, exact = (a[maxscore.best(exact, own[at], k)] for a in (at, exact))
                qs.append(np.full(len(at), q))
                ids.append(own[at])
                scores.append(exact)
        cols = [np.concatenate(qs), np.concatenate(ids), np.concatenate(scores)]
        return pa.table([pa.array(c) for c in cols], names=["query_id", "vec_id", "score"])

    return run


def _coded(books: np.ndarray, width: int):
    """Rows with their codes, two of four bits a byte; each row is coded once, however many cells read it."""

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            x, norm = scaled(batch.column("embedding"), width)
            parts, facts = [], []
            for a in range(0, len(x), 8192):
                unit = split(x[a : a + 8192] / norm[a : a + 8192, None])
                parts.append(choose(unit, books, None, ETA, 2))
                facts.append(angles(unit, books, parts[-1]))
            codes = np.concatenate(parts)
            two = (codes[:, 0::2] * CENTRES + codes[:, 1::2]).astype(np.uint8)
            long, along = (pa.array(np.concatenate(f)) for f in zip(*facts))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([t.tobytes() for t in two], pa.binary()), long, along], [*batch.schema.names, "code", "long", "along"])

    return run


def nearest(vectors: DataFrame, queries: DataFrame, k: int = TOP, rerank: int = RERANK, sample: int = SAMPLE) -> DataFrame:
    """(query_id, rank, vec_id, score): score is the cosine on the original vectors."""
    fine = common.finite_vector("embedding") & F.exists("embedding", lambda v: v != 0) & F.col("vec_id").isNotNull()
    clean = [d.select(F.col("vec_id").cast("long"), "embedding").where(fine) for d in (vectors, queries)]
    rows = clean[0].orderBy(F.xxhash64("vec_id"), "vec_id").limit(sample).select("embedding").toArrow()
    width = int(clean[0].agg(F.max(F.size("embedding"))).first()[0] or 0)
    if not rows.num_rows:
        return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    x, norm = scaled(rows.column(0), width)
    books = fit(split(x / norm[:, None]))
    coded = clean[0].mapInArrow(_coded(books, width), f"vec_id long, embedding {clean[0].schema['embedding'].dataType.simpleString()}, code binary, long double, along double")
    return grid.search(coded, clean[1], _cell(books, width, k, rerank), k, "double")


def op9_anisotropic_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = common.table(spark, sf_dir, "embeddings")
    return nearest(vectors, vectors.where(F.col("vec_id") % EVERY == 0))


ORACLE_SQL: dict[str, str] = {}
