"""Packing documents into windows of 2048 ids by non-negative least squares over length bins.

A chunk of documents (at most ``CHUNK`` ids, so memory is bounded) is packed on its own, inside the
task that tokenised it; nothing is shuffled. Full windows of long documents stand alone. The tails
are binned by length (steps of ``STEP``); all combinations of at most three bins that fill a window
are the columns of a matrix, and non-negative least squares finds how often each is to be used to
meet the histogram. The counts are rounded down and carried out; the documents left over fill the
gaps (a document may be cut anywhere) and are packed one after another. What is left at the end of
a chunk is cut into sequences of descending powers of two, which need no padding.

Defined results: null text counts as empty (the end id alone); repeated rows are packed one for
one; a null doc_id stays null; an empty table gives an empty result; extra columns are ignored by
the query and kept by no stage but the last.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockinv.llm import common, tokens

WINDOW = 2048
STEP = 32
CHUNK = 1 << 22
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


@cache
def combinations(bins: int, depth: int = 3) -> np.ndarray:
    """Rows of bin counts: the ways to write ``bins`` as a sum of at most ``depth`` (<= 3) bin sizes."""
    rows = []
    for a in range(1, bins + 1):
        if a == bins:
            rows.append((a,))
        for b in range(a, bins - a + 1):
            if a + b == bins and depth >= 2:
                rows.append((a, b))
            c = bins - a - b
            if c >= b and depth >= 3:
                rows.append((a, b, c))
    out = np.zeros((len(rows), bins))
    for k, row in enumerate(rows):
        for b in row:
            out[k, b - 1] += 1
    return out


def nnls(a: np.ndarray, b: np.ndarray, rounds: int = 400) -> np.ndarray:
    """x >= 0 with least |a x - b|, by the active-set method."""
    n = a.shape[1]
    x, free = np.zeros(n), np.zeros(n, bool)
    slope = a.T @ (b - a @ x)
    eps = 1e-9 * max(1.0, np.abs(b).max(initial=0))
    for _ in range(rounds):
        if free.all() or slope[~free].max() <= eps:
            break
        free[np.argmax(np.where(free, -np.inf, slope))] = True
        while True:
            at = np.flatnonzero(free)
            try_x = np.linalg.lstsq(a[:, at], b, rcond=None)[0]
            if len(at) == 0 or try_x.min() > 0:
                x[:] = 0
                x[at] = try_x
                break
            bad = try_x <= 0
            gap = x[at][bad] - try_x[bad]
            step = np.min(np.where(gap > 0, x[at][bad] / np.where(gap > 0, gap, 1), 0))
            x[at] += step * (try_x - x[at])
            free[at[x[at] <= 1e-12]] = False
            x[~free] = 0
        slope = a.T @ (b - a @ x)
    return x


def repeats(histogram: np.ndarray, depth: int = 3) -> np.ndarray:
    """Rounded repeat count of each combination for a histogram of bins."""
    ways = combinations(len(histogram), depth)
    weight = np.where(np.arange(len(histogram)) < 8, 0.3, 1.0)  # short tails fit anywhere later
    return np.floor(nnls(ways.T * weight[:, None], histogram * weight) + 1e-6).astype(np.int64)


def pack(sizes: list[int], window: int = WINDOW, step: int = STEP) -> tuple[list[list[tuple[int, int, int]]], int]:
    """Sequences of (document, start, length) for the document ``sizes``; and the padding in ids."""
    done: list[list[tuple[int, int, int]]] = []
    bins: list[list[int]] = [[] for _ in range(window // step)]
    for d, n in enumerate(sizes):
        whole = n // window * window
        done.extend([(d, s, window)] for s in range(0, whole, window))
        if n > whole:
            bins[-(-(n - whole) // step) - 1].append(d)
    tail = [n % window for n in sizes]
    counts = np.array([len(b) for b in bins], float)
    made: list[list[int]] = []
    if counts.any():
        for way, times in zip(combinations(len(bins)), repeats(counts)):
            need = [(int(b), int(way[b])) for b in np.flatnonzero(way)]
            for _ in range(int(times)):
                if any(len(bins[b]) < k for b, k in need):
                    break
                made.append([bins[b].pop() for b, k in need for _ in range(k)])
    rest = [d for b in reversed(bins) for d in b]
    room = [window - sum(tail[d] for d in m) for m in made]
    left, gaps = sum(tail[d] for d in rest), sum(room)
    while gaps > left:  # not enough left over to fill every gap: take sequences apart
        gaps -= room.pop()
        parts = made.pop()
        left += sum(tail[d] for d in parts)
        rest.extend(parts)
    stock = [(d, sizes[d] - tail[d], tail[d]) for d in rest][::-1]

    def take(n: int) -> list[tuple[int, int, int]]:
        got = []
        while n:
            d, s, m = stock.pop()
            if m > n:
                stock.append((d, s + n, m - n))
                m = n
            got.append((d, s, m))
            n -= m
        return got

    for parts, gap in zip(made, room):
        done.append([(d, sizes[d] - tail[d], tail[d]) for d in parts] + take(gap))
    left -= gaps
    while left >= window:
        done.append(take(window))
        left -= window
    while left:
        size = 1 << (left.bit_length() - 1)
        done.append(take(size))
        left -= size
    return done, 0


def packed(docs: DataFrame, tokenizer: str | None = None, window: int = WINDOW) -> DataFrame:
    """One row per piece, see SCHEMA; each id of each document lies in exactly one piece."""
    tokenizer = tokenizer or tokens.default_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = tokens.encoder(tokenizer)
        number = TaskContext.get().partitionId() << 40

        def close(names: list, ids: list[np.ndarray]) -> pa.RecordBatch:
            nonlocal number
            done, _ = pack([len(x) for x in ids], window)
            cols: list[list] = [[] for _ in range(7)]
            for parts in done:
                offset = 0
                for d, s, n in parts:
                    crc = zlib.crc32(ids[d][s : s + n].tobytes())
                    for c, x in zip(cols, (names[d], s, n, crc, len(ids[d]), number, offset)):
                        c.append(x)
                    offset += n
                number += 1
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], [f.split()[0] for f in SCHEMA.split(", ")])

        names, ids, held = [], [], 0
        for batch in batches:
            texts, docs_of = batch.column("text").to_pylist(), batch.column("doc_id").to_pylist()
            for a, b in tokens.pieces(texts):
                for name, x in zip(docs_of[a:b], enc.encode(texts[a:b])):
                    names.append(name)
                    ids.append(x)
                    held += len(x)
                    if held >= CHUNK:
                        yield close(names, ids)
                        names, ids, held = [], [], 0
        yield close(names, ids)
        pa.default_memory_pool().release_unused()

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, SCHEMA)


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packed(docs)


def op8_nnls_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packed(common.table(spark, sf_dir, "documents"))


ORACLE_SQL: dict[str, str] = {}
