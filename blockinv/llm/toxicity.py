"""Toxicity of whole texts: noisy-channel deobfuscation, then a linear score of the restored text.

1. A character trigram model counts the letters of every document (a task adds up its own counts;
   the table is bounded by the alphabet, 31 symbols cubed).
2. Tokens that may be disguised (digits or signs among letters, a letter three times running,
   separators between letters, runs of single letters) become lattices: each character stands for
   itself, for the letters it imitates, or for nothing (separators, repeats). Viterbi decoding
   under the trigram model and channel costs picks the reading. Plain tokens pass as they are.
3. Features of the restored text are the words and their leading 3 to 6 letters, hashed, by whether
   one, two or four different chunks have them. Weights
   come from logistic regression on at most ``SAMPLE`` labelled rows (those with the smallest hash
   of doc_id) whose crc32(doc_id) mod 5 is not 0, over the ``KEPT`` most telling features.
4. Every document is scored. Labels, language, source and doc_id are no inputs of a score.

Defined results: null or empty text scores as the text without features (the model's bias);
repeated rows are scored one for one; rows with null doc_id are scored and not held out; without
labelled rows of both kinds every score is 0; an empty table gives an empty result.
"""

from __future__ import annotations

import math
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blockinv.llm import common, tokens

SAMPLE = 30_000
KEPT = 6_000
SPACE = 1 << 20
FOLDS = 5
POSITIVE = 3.0  # weight of a toxic document in training: they are few
#: fixed values: what a sign may stand for in disguised spelling
IMITATED = {
    "0": "o", "1": "il", "3": "e", "4": "a", "5": "s", "6": "g", "7": "t", "8": "b", "9": "g",
    "@": "a", "$": "s", "!": "i", "|": "il", "+": "t", "(": "c", "€": "e", "£": "l", "ø": "o",
}
DROPPED = ".-_*~^'`, ​­"
LETTERS = "abcdefghijklmnopqrstuvwxyz"
N = 31  # 0 word end, 1..26 letters, 27..30 other letters by code point
EDGE = "\"“”„«»()[]{}<>.,;:!?…|"
SINGLE = re.compile(r"(?<!\S)(?=[^\W\d_]|\S +[^\W\d_])(?:[^\W\d_] +|[0-9@$!|+(€£] +){3,}(?:[^\W\d_]|[0-9@$!|+(€£])(?!\S)")  # starts with a letter in the first two
SPACED = re.compile(r"\S +\S +\S +\S(?!\S)")
TRIPLE = re.compile(r"([^\W\d_])\1\1")
MIXED = re.compile(r"[^\W\d_][0-9@$!|+(€£ø.\-_*~^'`​­]+[^\W\d_]|^[0-9@$|+(€£][^\W\d_]{2,}|[^\W\d_]{2,}[0-9@$|+€£]$")


def symbol(c: str) -> int:
    k = ord(c) - 96
    return k if 0 < k < 27 else 27 + ord(c) % 4



def letter_codes(text: str) -> np.ndarray:
    """Symbols of a lower-cased text; everything that is no letter is a word end."""
    points = np.frombuffer(text.encode("utf-32-le", "replace"), np.uint32)
    out = np.zeros(len(points), np.int64)
    plain = (points > 96) & (points < 123)
    out[plain] = points[plain] - 96
    other = (points >= 0xC0) & (points != 0xD7) & (points != 0xF7) & (points < 0x2000)
    out[other] = 27 + points[other] % 4
    return out


def trigram_counts(docs: DataFrame) -> np.ndarray:
    """Counts (N, N, N) of letter trigrams over all documents, word ends included."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens.forget()
        total = np.zeros(N**3, np.int64)
        for batch in batches:
            texts = [t or "" for t in batch.column(0).to_pylist()]
            for a, b in tokens.pieces(texts):
                c = letter_codes(" ".join(["", "", *texts[a:b], ""]).lower())
                total += np.bincount((c[:-2] * N + c[1:-1]) * N + c[2:], minlength=N**3)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], ["gram", "n"])

    rows = docs.select(F.col("text").cast("string")).mapInArrow(count, "gram long, n long").groupBy("gram").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(N**3)
    out[rows.column(0).to_numpy()] = rows.column(1).to_numpy()
    return out.reshape(N, N, N)


def language_model(counts: np.ndarray) -> np.ndarray:
    """Log probabilities log p(c | a, b), interpolated with the bigram and unigram."""
    one = counts.sum(axis=(0, 1)) + 0.5
    one = one / one.sum()
    two = counts.sum(axis=0) + 2 * one
    two = two / two.sum(axis=1, keepdims=True)
    three = counts + 4 * two[None]
    return np.log(three / three.sum(axis=2, keepdims=True))


class Decoder:
    """Viterbi decoding of disguised tokens; states are the last two symbols and the last letter read."""

    def __init__(self, model: np.ndarray):
        self.model = model.tolist()
        self.known: dict[str, str] = {}

    def options(self, c: str) -> list[tuple[str, float]]:
        """(letter or '' for nothing, cost) readings of one character."""
        if c.isalpha() and c not in IMITATED:
            return [(c, 0.0)]
        out = [(x, 0.7) for x in IMITATED.get(c, "")]
        if c in DROPPED:
            out.append(("", 0.3))
        return out or [("", 4.0)]

    def decode(self, token: str) -> str:
        if token in self.known:
            return self.known[token]
        lm = self.model
        states: dict[tuple[int, int, str], tuple[float, tuple | None]] = {(0, 0, ""): (0.0, None)}
        for c in token:
            nxt: dict = {}
            for (a, b, last), (cost, path) in states.items():
                for letter, price in self.options(c):
                    if not letter:
                        key, new, own = (a, b, last), cost + price, path
                        if key not in nxt or new < nxt[key][0]:
                            nxt[key] = (new, own)
                        continue
                    s = symbol(letter)
                    key, new = (b, s, letter), cost + price - lm[a][b][s]
                    if key not in nxt or new < nxt[key][0]:
                        nxt[key] = (new, (path, letter))
                    if letter == last and (a, b, last) in states:  # a repeat read as nothing
                        key, new = (a, b, last), cost + 0.5 + price
                        if key not in nxt or new < nxt[key][0]:
                            nxt[key] = (new, path)
            states = nxt or states  # all of them: a few readings a character, three symbols of memory
        cost, path = min((cost - lm[a][b][0], i, path) for i, ((a, b, _), (cost, path)) in enumerate(states.items()))[::2]
        out = []
        while path:
            path, letter = path
            out.append(letter)
        word = "".join(reversed(out))
        if len(self.known) > 50_000:
            self.known.clear()
        self.known[token] = word
        return word

    def reading(self, chunk: str) -> list[str]:
        """Words that one lower-case chunk between white space is read as."""
        plain = chunk.strip(EDGE)
        if plain.isalpha():
            return [self.decode(plain) if TRIPLE.search(plain) else plain]
        if MIXED.search(chunk):
            return [self.decode(chunk.strip(EDGE.replace("!", "").replace("|", "").replace("(", ""))), *([plain] if plain else [])]
        return [plain] if plain else []

    def chunks(self, text: str) -> set[str]:
        """Different lower-case chunks of a text; runs of single letters are decoded to one."""
        text = text.lower()
        if SPACED.search(text):
            text = SINGLE.sub(lambda m: self.decode(m[0]), text)
        return set(text.split())

    def restore(self, text: str) -> list[str]:
        """Words of the restored text, in order, lower case."""
        text = SINGLE.sub(lambda m: self.decode(m[0]), text.lower())
        return [w for chunk in text.split() for w in self.reading(chunk)]


def hashed(word: str) -> list[int]:
    """Feature numbers of one word: the word itself and its beginnings."""
    b = word.encode()
    out = [zlib.crc32(b"w" + b)]
    for n in (3, 4, 5, 6):
        if len(word) > n:
            out.append(zlib.crc32(b"p" + word[:n].encode()))
    if len(word) <= 6:
        out.append(zlib.crc32(b"p" + b))
    return [x % SPACE for x in out]


class Features:
    """Feature numbers of texts; with ``pick`` (sorted) only those, as positions in it.

    A word or beginning counts by how many different chunks of the text have it: number f says at
    least one, f + SPACE at least two, f + 2 SPACE at least four.
    """

    def __init__(self, model: np.ndarray, pick: np.ndarray | None = None):
        self.decoder = Decoder(model)
        self.pick = pick
        self.base = None if pick is None else set((pick % SPACE).tolist())
        self.known: dict[str, tuple[int, ...]] = {}

    def of_chunk(self, chunk: str) -> tuple[int, ...]:
        out = {f for w in self.decoder.reading(chunk) for f in hashed(w)}
        return tuple(out if self.base is None else out & self.base)

    def of(self, text: str | None) -> np.ndarray:
        """Different feature numbers of one text; each chunk's are found once and remembered."""
        known, found = self.known, []
        if len(known) > 150_000:
            known.clear()
        for chunk in self.decoder.chunks(text or ""):
            f = known.get(chunk)
            if f is None:
                f = known[chunk] = self.of_chunk(chunk)
            if f:
                found += f
        base, count = np.unique(np.array(found, np.int64), return_counts=True)
        out = np.concatenate([base, base[count > 1] + SPACE, base[count > 3] + 2 * SPACE])
        if self.pick is None:
            return out
        at = np.searchsorted(self.pick, out)
        return at[self.pick[np.minimum(at, len(self.pick) - 1)] == out] if len(self.pick) else at[:0]


def telling(seen: np.ndarray, hit: np.ndarray, n: int, ones: float, kept: int = KEPT) -> np.ndarray:
    """Sorted places of the features whose knowledge raises the label's likelihood most."""
    p, q = (hit + 0.5) / (seen + 1.0), ones / n
    gain = hit * np.log(p / q) + (seen - hit) * np.log((1 - p) / (1 - q))
    gain[seen < 2] = 0
    pick = np.argsort(-gain)[:kept]
    return np.sort(pick[gain[pick] > 0])


def regression(col: np.ndarray, row: np.ndarray, labels: np.ndarray, width: int) -> tuple[np.ndarray, float]:
    """(weights, bias) of a logistic regression on binary features: document row[k] has feature col[k]."""
    n = len(labels)
    q = labels.mean()
    w, bias = np.zeros(width), math.log(q / (1 - q))
    scale = 1 / np.sqrt(np.bincount(col, minlength=width) + 1)
    weight = np.where(labels > 0, POSITIVE, 1.0)
    speed, momentum, bias_speed = 0.9, np.zeros(width), 0.0
    for _ in range(300):
        z = np.bincount(row, weights=w[col], minlength=n) + bias
        err = weight * (1 / (1 + np.exp(-np.clip(z, -30, 30))) - labels)
        slope = np.bincount(col, weights=err[row], minlength=width) * scale + 0.02 * w
        momentum = speed * momentum - 0.05 * slope * scale * 4
        bias_speed = speed * bias_speed - 0.3 * err.mean()
        w, bias = w + momentum, bias + bias_speed
    return w, bias


def held_out(column: str = "doc_id"):
    """True for the rows whose labels are never learnt from."""
    return F.coalesce(F.crc32(F.col(column).cast("string").cast("binary")) % FOLDS == 0, F.lit(False))


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> tuple[np.ndarray, tuple]:
    """Language model from all documents and classifier from a bounded labelled sample."""
    model = language_model(trigram_counts(docs))
    known = labels.where("toxic in (0, 1) and doc_id is not null").where(~held_out()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    known = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    # the sample is bounded, so it may be broadcast
    texts = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).join(F.broadcast(known), "doc_id")

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Features(model)
        for batch in batches:
            packed = [own.of(t).astype("<u4").tobytes() for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("toxic").cast(pa.int32()), pa.array(packed, pa.binary())], ["toxic", "f"])

    made = common.stash(docs.sparkSession, texts.select("text", "toxic").mapInArrow(features, "toxic int, f binary"), "features")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, hit = np.zeros(3 * SPACE, np.int64), np.zeros(3 * SPACE, np.int64)
        for batch in batches:
            for toxic, f in zip(batch.column("toxic").to_pylist(), batch.column("f").to_pylist()):
                f = np.frombuffer(f, "<u4")
                seen[f] += 1
                hit[f] += toxic
        at = np.flatnonzero(seen)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(seen[at]), pa.array(hit[at])], ["f", "seen", "hit"])

    n, ones = made.agg(F.count("*"), F.sum("toxic")).first()
    if not n or not ones or ones == n:
        return model, (np.zeros(0, np.int64), np.zeros(0), -math.inf)
    counts = made.mapInArrow(count, "f long, seen long, hit long").groupBy("f").agg(F.sum("seen"), F.sum("hit")).where(F.col("sum(seen)") > 1)
    counts = counts.select(*(F.col(c).cast("int") for c in counts.columns)).toArrow()
    f, seen, hit = (c.to_numpy() for c in counts.columns)
    order = np.argsort(f)  # only the features that there are: the driver holds no array over ``SPACE``
    pick = f[order][telling(seen[order], hit[order], n, ones)].astype(np.int64)
    del counts, f, seen, hit, order

    def narrow(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = [np.flatnonzero(np.isin(pick, np.frombuffer(x, "<u4"))).astype("<u4").tobytes() for x in batch.column("f").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("toxic"), pa.array(own, pa.binary())], ["toxic", "f"])

    got = made.mapInArrow(narrow, "toxic int, f binary").toArrow()
    rows = [np.frombuffer(x.as_py(), "<u4") for x in got.column("f")]
    col = np.concatenate(rows).astype(np.int64)
    row = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
    labelled = got.column("toxic").to_numpy().astype(float)
    del got, rows
    fitted = model, (pick, *regression(col, row, labelled, len(pick)))
    del col, row
    tokens.give_back()
    return fitted


def with_score(docs: DataFrame, fitted: tuple[np.ndarray, tuple]) -> DataFrame:
    """``docs`` with one more column, the score; see ``score_name``."""
    model, (pick, weight, bias) = fitted
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast((model, pick, weight, bias))
    fields, name = docs.columns, score_name(docs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens.forget()
        model, pick, weight, bias = shared.value
        own = Features(model, pick)
        for batch in batches:
            scores = np.empty(batch.num_rows)
            for k, t in enumerate(batch.column("text").to_pylist()):
                z = bias + weight[own.of(t)].sum()
                scores[k] = 1 / (1 + math.exp(min(700.0, -z))) if math.isfinite(z) else 0.0
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(scores)], [*fields, name])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())]))


def score_name(docs: DataFrame) -> str:
    return common.fresh("tox_score", docs.columns)


def scores(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, held_out, score, predicted) per row of ``docs``."""
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    out = with_score(rows, fit(rows, labels))
    return out.select("doc_id", held_out().alias("held_out"), F.col("tox_score").alias("score"), (F.col("tox_score") >= 0.5).cast("int").alias("predicted"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scored 0.5 or more go."""
    rows = docs.select("doc_id", "text")
    fitted = fit(rows, common.table(spark, sf_dir, "labels"))
    scored = with_score(docs, fitted)
    return scored.where(F.col(score_name(docs)) < 0.5).select(docs.columns)


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scores(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels"))


ORACLE_SQL: dict[str, str] = {}
