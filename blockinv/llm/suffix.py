"""Repeated byte passages removed by suffix sorting with a difference cover, one bucket at a time.

A byte goes if a ``LENGTH``-byte string that covers it also starts in a document with a smaller
doc_id. Only suffixes that can take part are sorted:

1. Each LENGTH-byte window names an anchor, its smallest hashed 24-byte gram. Equal windows name
   equal anchors, so a window whose anchor lies in one document alone is unique. Blocks exchange
   their anchors' hashes (6 bytes each, once per block) and learn which of them are shared.
2. A run of windows with one anchor is a fragment of at most 76 bytes. Blocks send each different
   fragment with a shared anchor once, with its smallest doc_id, dealt by anchor: all windows that
   can be equal meet in one bucket, and a passage that a third of all documents have is sent once
   per block. Fragments of an anchor with ``HOT`` or more of them are sent as single windows, dealt
   by their content, so that no anchor gathers in one bucket. There are as many
   buckets as the blocks need: a bucket holds about ``BUCKET`` blocks' worth of fragments.
3. A bucket is handled in portions of bounded bytes. Suffixes are ordered by their first 8 bytes
   and their rank in a difference-cover sample (residues 0, 1, 3 modulo 7): two suffixes have a
   common shift below 7 at which both are in the sample, the sample's ranks cover 42 bytes from
   there, and the last 8 bytes complete the string. Fragments start at residue 0, so whole
   fragments are compared by the sample's ranks at their start and near their end; different ones
   with one anchor are compared window by window. Each class takes its smallest doc_id.
4. The blocks get the answers back and cut their documents.

Hashes choose what meets; equality of strings from different blocks is decided by step 3, and that
of whole fragments within a block by comparing their bytes.

Defined results: null text counts as empty (its columns keep null text in ``deduplicated``); rows
with equal doc_id never remove from each other; a null doc_id counts as the largest; texts shorter
than LENGTH stay whole; an empty table gives an empty result. In ``deduplicated`` a character cut
in the middle goes as a whole.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockinv.llm import blocks, common, tokens

LENGTH = 50
GRAM = 24
SPAN = LENGTH - GRAM + 1  # grams in a window
COVER = (0, 1, 3)  # difference cover modulo 7
MODULUS = 7
PORTION = 2 << 20  # bytes of fragments sorted at once: about 30 bytes of working memory for each
CHUNK = 1 << 15  # positions hashed at once, so that working arrays stay in the processor's cache
BUCKET = 4
HOT = 1 << 15  # different fragments of an anchor, counted per block, from which on they are sent as windows
TOP = np.int64((1 << 63) - 1)


def words8(text: np.ndarray) -> np.ndarray:
    """Big-endian 8-byte word at each position; zeros follow the end."""
    m = -(-len(text) // 8) * 8
    wide = np.zeros(m + 8, np.uint8)
    wide[: len(text)] = text
    out = np.empty(m, np.uint64)
    for k in range(8):
        out[k::8] = wide[k : k + m].view(">u8")
    return out[: len(text)]


def mixed(x: np.ndarray) -> np.ndarray:
    x ^= x >> np.uint64(32)
    x *= np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(32)
    return x


def grams(text: np.ndarray) -> np.ndarray:
    """Hash of the GRAM bytes from each position; the last GRAM - 1 positions are not meaningful."""
    word = words8(text)
    gram = word * np.uint64(0xD6E8FEB86659FD93)
    for k in range(8, GRAM, 8):
        gram ^= gram >> np.uint64(31)
        gram[: max(0, len(text) - k)] ^= word[k:]
        gram *= np.uint64(0xD6E8FEB86659FD93)
    return mixed(gram)


class Fragments:
    """Windows of a block's documents, gathered into runs with one anchor: first and last window, anchor's
    hash and document of each run; ``gram`` has the hash of the GRAM bytes at each position."""

    def __init__(self, text: np.ndarray, sizes: np.ndarray):
        n = len(text)
        none = np.zeros(0, np.int64)
        self.first, self.last, self.hash, self.doc = none, none, np.zeros(0, np.uint64), none
        self.gram = np.zeros(n, np.uint64)
        if n < LENGTH:
            return
        anchor = np.empty(n, np.int32)
        for a in range(0, n, CHUNK):
            b = min(n, a + CHUNK)
            gram = grams(text[a : b + SPAN + GRAM])[: b - a + SPAN - 1]
            self.gram[a:b] = gram[: b - a]
            least = gram & np.uint64(0xFFFFFFFFFFFF0000) | np.arange(len(gram), dtype=np.uint64)  # place in the low bits
            width = 1
            while width < SPAN and width < len(least):  # sliding minimum by doubling, ties to the left
                step = min(width, SPAN - width)
                np.minimum(least[:-step], least[step:], out=least[:-step])
                width += step
            anchor[a:b] = (least[: b - a] & np.uint64(0xFFFF)).astype(np.int32) + a
        ends = np.cumsum(sizes)
        valid = np.ones(n, bool)  # windows start up to LENGTH bytes before a document's end
        for a, b in zip((ends - sizes).tolist(), ends.tolist()):
            valid[max(a, b - LENGTH + 1) : b] = False
        new = np.ones(n, bool)
        np.not_equal(anchor[1:], anchor[:-1], out=new[1:])
        new[1:] |= ~valid[:-1]
        closing = np.ones(n, bool)
        closing[:-1] = new[1:] | ~valid[1:]
        new &= valid
        closing &= valid
        self.first = np.flatnonzero(new)
        self.last = np.flatnonzero(closing)
        self.doc = np.searchsorted(ends, self.first, "right")
        self.hash = self.gram[anchor[self.first]]


def _arrays(row: dict) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    return np.frombuffer(row["text"], np.uint8), np.frombuffer(row["ids"], "<i8"), np.frombuffer(row["sizes"], "<i8")


def _anchor_rows(buckets: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens.forget()
        for batch in batches:
            for k in range(batch.num_rows):
                row = {c: batch.column(c)[k].as_py() for c in ("block", "ids", "sizes", "text")}
                text, _, sizes = _arrays(row)
                f = Fragments(text, sizes)
                order = np.argsort(f.hash)
                h, doc = f.hash[order], f.doc[order]
                first = common.same_start([h]) if len(h) else np.zeros(0, bool)
                at = np.flatnonzero(first)
                several = np.zeros(len(at), np.uint8)
                if len(at):
                    # different fragments of an anchor, by a hash of their ends
                    of = np.cumsum(first) - 1
                    twin = np.diff(np.append(at, len(h)))[of] > 1
                    ends = f.gram[f.first[order[twin]]] * np.uint64(3) ^ f.gram[f.last[order[twin]] + LENGTH - GRAM] * np.uint64(5)
                    _, one = np.unique(ends ^ h[twin] * np.uint64(7), return_index=True)
                    different = np.bincount(of[twin][one], minlength=len(at))
                    several = np.where(np.maximum.reduceat(doc, at) != np.minimum.reduceat(doc, at), blocks.counted(different), 0).astype(np.uint8)
                rows = list(blocks.by_bucket(row["block"], h[at], buckets, several))
                yield blocks.rows_of(rows, ["bucket", "block", "hashes", "several"], [pa.int32(), pa.int64(), pa.binary(), pa.binary()])

    return run


def same_bytes(text: np.ndarray, a: np.ndarray, b: np.ndarray, size: int) -> np.ndarray:
    """True where the ``size`` bytes of ``text`` at a and at b are equal."""
    view = np.lib.stride_tricks.sliding_window_view(text, size)
    out = np.empty(len(a), bool)
    for s in range(0, len(a), CHUNK):
        out[s : s + CHUNK] = (view[a[s : s + CHUNK]] == view[b[s : s + CHUNK]]).all(axis=1)
    return out


def classes_in_block(text: np.ndarray, gram: np.ndarray, start: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(number of each string's class, one string of each class) for strings of LENGTH to LENGTH + SPAN - 1 bytes.

    Strings are ordered by a hash of all their bytes; neighbours of equal hash are compared byte by byte.
    """
    if not len(start):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    end = start + size
    key = gram[start] * np.uint64(0x9E3779B97F4A7C15)
    for at in (start + GRAM, end - GRAM, np.maximum(start, end - 2 * GRAM)):
        key ^= gram[at]
        key *= np.uint64(0xBF58476D1CE4E5B9)
        key ^= key >> np.uint64(31)
    key ^= size.astype(np.uint64)
    order = np.argsort(key)
    first = blocks.common_start(key[order])
    twin = np.flatnonzero(~first)
    a, b = order[twin - 1], order[twin]
    # the first LENGTH and the last LENGTH bytes cover a string
    same = (size[a] == size[b]) & same_bytes(text, start[a], start[b], LENGTH) & same_bytes(text, end[a] - LENGTH, end[b] - LENGTH, LENGTH)
    first[twin[~same]] = True
    of = np.empty(len(start), np.int64)
    of[order] = np.cumsum(first) - 1
    return of, order[first]


class Request:
    """A block's different fragments with a shared anchor, in an order that can be made again.

    ``start``, ``size`` and ``doc`` are of all such fragments (of hot anchors: windows), ``of`` their
    classes; ``low`` and ``bucket`` are by class, ``rep`` is a member of each class."""

    def __init__(self, text: np.ndarray, ids: np.ndarray, sizes: np.ndarray, parts: list[bytes], hot: list[bytes], buckets: int):
        f = Fragments(text, sizes)
        at = np.flatnonzero(blocks.member(f.hash, blocks.joined_parts(parts)))
        start, size, doc, key = f.first[at], f.last[at] - f.first[at] + LENGTH, f.doc[at], f.hash[at]
        split = blocks.member(key, blocks.joined_parts(hot))
        if split.any():
            many = np.where(split, size - LENGTH + 1, 1)
            inside = np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)
            start, doc, key, split = np.repeat(start, many) + inside, np.repeat(doc, many), np.repeat(key, many), np.repeat(split, many)
            size = np.where(split, LENGTH, np.repeat(size, many))
            s = start[split]
            key[split] = mixed(f.gram[s] * np.uint64(3) ^ f.gram[s + GRAM] * np.uint64(5) ^ f.gram[s + LENGTH - GRAM] * np.uint64(7))
        self.start, self.size, self.doc = start, size, doc
        self.of, self.rep = classes_in_block(text, f.gram, start, size)
        self.low = np.full(len(self.rep), TOP)
        np.minimum.at(self.low, self.of, ids[doc])
        self.bucket = ((key[self.rep] >> np.uint64(33)) % np.uint64(buckets)).astype(np.int64)
        self.order = np.argsort(self.bucket, kind="stable")
        found, self.edges = np.unique(self.bucket[self.order], return_index=True)
        self.found = found.tolist()
        self.edges = np.append(self.edges, len(self.order)).tolist()

    def groups(self) -> Iterator[tuple[int, np.ndarray]]:
        """(bucket, its classes)."""
        for b, s, e in zip(self.found, self.edges, self.edges[1:]):
            yield b, self.order[s:e]


REQUEST = "bucket int, block long, n int, packed binary"


def packed(low: np.ndarray, sizes: np.ndarray, body: bytes) -> bytes:
    """Owners (byte by byte of all), sizes and bytes of fragments, compressed."""
    plain = low.astype("<i8").view(np.uint8).reshape(-1, 8).T.tobytes() + sizes.astype(np.uint8).tobytes() + body
    return zstandard.ZstdCompressor(level=1).compress(plain)


def strings(text: np.ndarray, start: np.ndarray, size: np.ndarray, pitch: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """(bytes of the given strings one after another, where each starts); each takes a multiple of ``pitch``, zeros follow it."""
    wide = -(-size // pitch) * pitch
    place = np.cumsum(wide) - wide
    out = np.zeros(int(wide.sum()), np.uint8)
    inside = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
    out[np.repeat(place, size) + inside] = text[np.repeat(start, size) + inside]
    return out, place


def unpacked(n: int, data: bytes) -> tuple[np.ndarray, np.ndarray, bytes]:
    plain = zstandard.ZstdDecompressor().decompress(data)
    low = np.ascontiguousarray(np.frombuffer(plain, np.uint8, 8 * n).reshape(8, n).T).view("<i8")[:, 0]
    return low, np.frombuffer(plain, np.uint8, n, 8 * n).astype(np.int64), plain[9 * n :]


def _request_rows(buckets: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens.forget()
        for batch in batches:
            for k in range(batch.num_rows):
                row = {c: batch.column(c)[k].as_py() for c in ("block", "ids", "sizes", "text", "parts", "hot")}
                if not row["parts"]:
                    continue
                text, ids, sizes = _arrays(row)
                r = Request(text, ids, sizes, row["parts"], row["hot"], buckets)
                rows = []
                for b, at in r.groups():
                    body, _ = strings(text, r.start[r.rep[at]], r.size[r.rep[at]])
                    rows.append((b, row["block"], len(at), packed(r.low[at], r.size[r.rep[at]], body.tobytes())))
                yield blocks.rows_of(rows, ["bucket", "block", "n", "packed"], [pa.int32(), pa.int64(), pa.int32(), pa.binary()])

    return run


def dense(keys: np.ndarray) -> tuple[np.ndarray, int]:
    """Ranks of the keys in sorted order, and how many different ones there are."""
    order = np.argsort(keys)
    rank = np.empty(len(keys), np.int64)
    step = np.cumsum(blocks.common_start(keys[order])) - 1 if len(keys) else np.zeros(0, np.int64)
    rank[order] = step
    return rank, int(step[-1]) + 1 if len(step) else 0


def cover_ranks(word: np.ndarray, n: int) -> np.ndarray:
    """Ranks of the cover sample's suffixes by their first 42 bytes; -1 outside the sample.

    ``word`` holds the 8-byte words. Seven-byte steps keep a sample position in the sample, so
    ranks double from 7 to 14 to 28 bytes and join to 42.
    """
    at = np.flatnonzero(np.isin(np.arange(MODULUS), COVER)[np.arange(n) % MODULUS])
    place = np.full(n + 64, -1, np.int64)
    place[at] = np.arange(len(at))

    def later(rank: np.ndarray, shift: int) -> np.ndarray:
        where = place[at + shift]
        return np.where(where >= 0, rank[where], -1) + 1

    r7, m = dense(word[at] >> np.uint64(8))
    r14, m = dense(r7 * (m + 1) + later(r7, 7))
    r28, _ = dense(r14 * (m + 1) + later(r14, 14))
    r42, _ = dense(r28 * (m + 1) + later(r14, 28))
    out = np.full(n + 64, -1, np.int64)
    out[at] = r42
    return out


def classes(text: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Number of the class of equal strings for strings at multiples of MODULUS in ``text``, zeros after them.

    The sample (residue 0) has a string's start, and its last place from which 42 bytes lie inside; the
    last 8 bytes complete it. Ranks are taken at these two places only.
    """
    n, step = len(start), start // MODULUS
    view = np.lib.stride_tricks.sliding_window_view(np.append(text, np.zeros(64, np.uint8)), 8)
    head = view[: len(text) : MODULUS].copy().view(">u8")[:, 0].astype(np.uint64)
    r7, m = dense(np.append(head >> np.uint64(8), np.zeros(8, np.uint64)))
    at = np.concatenate([step, step + (size - 42) // MODULUS])
    pairs = np.concatenate([at, at + 2, at + 4])
    r14, m = dense(r7[pairs] * m + r7[pairs + 1])
    a, b, c = r14.reshape(3, -1)
    r28, _ = dense(a * m + b)
    r42, top = dense(r28 * m + c)
    last, m = dense(view[start + size - 8].copy().view(">u8")[:, 0].astype(np.uint64))
    ends, _ = dense(r42[n:] * m + last)
    whole, _ = dense(r42[:n] * (int(ends.max(initial=0)) + 1) + ends)
    return dense(whole * (LENGTH + SPAN) + size)[0]


def window_owners(text: np.ndarray, start: np.ndarray, low: np.ndarray) -> np.ndarray:
    """For LENGTH-byte windows of ``text`` at ``start`` with owners ``low``: the smallest owner of an equal window.

    The windows are suffixes sorted by bucket (first 8 bytes); ties are resolved by the cover
    sample: for each shift the suffixes that reach the sample there are grouped by bucket, cover
    rank and closing word. Any two equal windows share one of the shifts.
    """
    n = len(text)
    word = words8(text)
    rank = cover_ranks(word, n)
    need = np.concatenate([start, start + LENGTH - 8])
    ids, m = dense(word[need])
    edge, _ = dense(ids[: len(start)] * m + ids[len(start) :])
    out = low.copy()
    top = int(rank.max(initial=0)) + 1
    for shift in range(MODULUS):
        at = np.flatnonzero(rank[start + shift] >= 0)
        if not len(at):
            continue
        key = edge[at] * top + rank[start[at] + shift]
        order = np.argsort(key)
        first = np.flatnonzero(blocks.common_start(key[order]))
        least = np.minimum.reduceat(low[at[order]], first)
        owner = np.repeat(least, np.diff(np.append(first, len(order))))
        np.minimum.at(out, at[order], owner)
    return out


def anchors(text: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Anchor hash of each fragment: the least gram in it, as every gram lies in a window with that anchor."""
    if not len(starts):
        return np.zeros(0, np.uint32)
    least = np.append((grams(text) >> np.uint64(32)).astype(np.uint32), np.uint32(0xFFFFFFFF))
    order = np.argsort(starts)  # ascending, so that what reduceat does between fragments is short
    edges = np.stack([starts[order], starts[order] + sizes[order] - GRAM + 1], axis=1).reshape(-1)
    out = np.empty(len(starts), np.uint32)
    out[order] = np.minimum.reduceat(least, edges)[::2]
    return out


def portions(weight: np.ndarray, group: np.ndarray, most: int) -> Iterator[slice]:
    """Slices of about ``most`` weight at whole groups; ``group`` is sorted."""
    total, a = np.cumsum(weight), 0
    ends = np.append(np.flatnonzero(group[1:] != group[:-1]) + 1, len(group)) if len(group) else np.zeros(0, np.int64)
    while a < len(weight):
        b = int(np.searchsorted(total, (total[a - 1] if a else 0) + most))
        b = int(ends[min(np.searchsorted(ends, max(b, a + 1)), len(ends) - 1)])
        yield slice(a, b)
        a = b


def answer(low: np.ndarray, sizes: np.ndarray, body: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(smallest owner of the whole fragment, mask of its windows with a still smaller owner) per fragment."""
    starts = np.cumsum(sizes) - sizes
    hashes = anchors(body, starts, sizes)
    order = np.argsort(hashes)
    owner, mask = np.empty(len(sizes), np.int64), np.zeros(len(sizes), np.uint64)
    for part in portions(sizes[order], hashes[order], PORTION):
        at = order[part]
        text, place = strings(body, starts[at], sizes[at], MODULUS)
        of = classes(text, place, sizes[at])
        n = int(of.max()) + 1
        least = np.full(n, TOP)
        np.minimum.at(least, of, low[at])
        rep = np.zeros(n, np.int64)
        rep[of] = np.arange(len(of))
        # only anchors with more than one different fragment have anything left to compare
        anchor = hashes[at[rep]]
        by = np.argsort(anchor)
        first = blocks.common_start(anchor[by])
        size = np.diff(np.append(np.flatnonzero(first), n))
        busy = by[np.repeat(size > 1, size)]
        bits = np.zeros(n, np.uint64)
        if len(busy):
            z = sizes[at[rep[busy]]]
            own, place = strings(text, place[rep[busy]], z)
            w = z - LENGTH + 1
            inside = np.arange(w.sum()) - np.repeat(np.cumsum(w) - w, w)
            found = window_owners(own, np.repeat(place, w) + inside, np.repeat(least[busy], w))
            smaller = np.where(found < np.repeat(least[busy], w), np.uint64(1) << inside.astype(np.uint64), np.uint64(0))
            bits[busy] = np.bitwise_or.reduceat(smaller, np.cumsum(w) - w)
        owner[at], mask[at] = least[of], bits[of]
    return owner, mask


def _answer_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    tokens.forget()
    for table in blocks.grouped(batches):
        counts = table.column("n").to_pylist()
        parts = [unpacked(n, x) for n, x in zip(counts, table.column("packed").to_pylist())]
        body = np.frombuffer(b"".join(p[2] for p in parts), np.uint8)
        owner, mask = answer(np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts]), body)
        edges = np.cumsum([0, *counts])
        rows = [(blk, b, owner[s:e].tobytes(), mask[s:e].tobytes()) for blk, b, s, e in zip(table.column("block").to_pylist(), table.column("bucket").to_pylist(), edges, edges[1:])]
        yield blocks.rows_of(rows, ["block", "bucket", "owner", "mask"], [pa.int64(), pa.int32(), pa.binary(), pa.binary()])


def _removed(row: dict, buckets: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Removed bytes of a block, ids and sizes of its documents."""
    text, ids, sizes = _arrays(row)
    gone = np.zeros(len(text) + 1, np.int32)
    if row["parts"]:
        r = Request(text, ids, sizes, row["parts"], row["hot"], buckets)
        owner, mask = np.zeros(len(r.rep), np.int64), np.zeros(len(r.rep), np.uint64)
        got = {a["bucket"]: a for a in row["answers"]}
        for b, at in r.groups():
            owner[at] = np.frombuffer(got[b]["owner"], "<i8")
            mask[at] = np.frombuffer(got[b]["mask"], "<u8")
        earlier = owner[r.of] < ids[r.doc]
        np.add.at(gone, r.start[earlier], 1)
        np.add.at(gone, r.start[earlier] + r.size[earlier], -1)
        some = np.flatnonzero(~earlier & (mask[r.of] != 0))
        fragment, window = np.nonzero(mask[r.of[some]][:, None] >> np.arange(SPAN, dtype=np.uint64) & np.uint64(1))
        np.add.at(gone, r.start[some][fragment] + window, 1)
        np.add.at(gone, r.start[some][fragment] + window + LENGTH, -1)
    return np.cumsum(gone[:-1]) > 0, ids, sizes


def prepared(spark: SparkSession, docs: DataFrame, size: int = blocks.SIZE, hot: int = HOT) -> tuple[DataFrame, int]:
    """Block table with what each block needs to cut its documents, and the number of buckets."""
    table = blocks.pack(spark, docs, size)
    buckets = blocks.buckets_for(spark, table, BUCKET)
    anchors = table.select("block", "ids", "sizes", "text").mapInArrow(_anchor_rows(buckets), "bucket int, block long, hashes binary, several binary")
    parts = common.stash(spark, blocks.shared(spark, anchors, buckets, hot), "shared-anchors")
    asked = blocks.with_blocks(table.select("block", "ids", "sizes", "text"), parts).mapInArrow(_request_rows(buckets), REQUEST)
    told = blocks.dealt(spark, asked, buckets).mapInArrow(_answer_rows, "block long, bucket int, owner binary, mask binary")
    told = told.groupBy("block").agg(F.collect_list(F.struct("bucket", "owner", "mask")).alias("answers"))
    both = common.stash(spark, parts.join(told, "block"), "answers")
    return blocks.with_blocks(table, both), buckets


def digests(spark: SparkSession, docs: DataFrame, size: int = blocks.SIZE, hot: int = HOT) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) per row of ``docs``."""
    table, buckets = prepared(spark, docs.select(F.col("doc_id").cast("long"), "text"), size, hot)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens.forget()
        for batch in batches:
            for k in range(batch.num_rows):
                row = {c: batch.column(c)[k].as_py() for c in ("ids", "sizes", "text", "parts", "hot", "answers")}
                gone, ids, sizes = _removed(row, buckets)
                text = np.frombuffer(row["text"], np.uint8)
                ends = np.cumsum(sizes)
                rows = []
                for d, a, b in zip(ids.tolist(), (ends - sizes).tolist(), ends.tolist()):
                    g = gone[a:b]
                    spans = int(g[:1].sum() + (g[1:] & ~g[:-1]).sum())
                    rows.append((d if d != TOP else None, b - a, int(g.sum()), spans, hashlib.sha256((text[a:b][~g] if spans else text[a:b]).tobytes()).hexdigest()))
                yield blocks.rows_of(rows, ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"], [*[pa.int64()] * 4, pa.string()])

    return table.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def deduplicated(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """``docs`` with the removed bytes cut from text; n_chars, where present, is counted anew."""
    table, buckets = prepared(spark, docs)
    columns = docs.columns
    others = [c for c in columns if c != "text"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens.forget()
        for batch in batches:
            for k in range(batch.num_rows):
                row = {c: batch.column(c)[k].as_py() for c in ("ids", "sizes", "text", "parts", "hot", "answers", "rest")}
                gone, _, sizes = _removed(row, buckets)
                text = np.frombuffer(row["text"], np.uint8)
                ends = np.cumsum(sizes)
                kept = [text[a:b][~gone[a:b]].tobytes().decode("utf-8", "ignore") for a, b in zip(ends - sizes, ends)]
                rest = pa.ipc.open_stream(row["rest"]).read_all().combine_chunks()
                cols = {c: rest.column(k).combine_chunks() for k, c in enumerate(others)} | {"text": pa.array(kept, pa.string())}
                if "n_chars" in cols:
                    cols["n_chars"] = pa.array([len(t) for t in kept], cols["n_chars"].type)
                yield pa.RecordBatch.from_arrays([cols[c] for c in columns], columns)

    return table.mapInArrow(run, docs.schema)


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents stay, without the passages that an earlier document has."""
    return deduplicated(spark, docs)


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(spark, common.table(spark, sf_dir, "documents"))


ORACLE_SQL: dict[str, str] = {}
