"""SimHash near-duplicates, candidates pruned by chains of segments on a ring.

Fingerprint: 64 bits over the XXH64 (seed 42) hashes of 3-word shingles; bit set where more than
half the hashes have it. Two fingerprints link at ``MAX_BITS`` = 3 or fewer differing bits.

Pruning: the 64 bits form a ring of four 16-bit segments. If two fingerprints differ in at most
3 bits, some start segment has running differences within 3/4, 6/4, 9/4 and 12/4 bits, that is
at most 0, 1, 2 and 3. The first two budgets become an equi-join key (segment i equal, and one
byte of segment i+1 equal, as at most one of its two bytes can differ); the others are tested
stepwise before the full distance. Only distinct fingerprints take part, so copies never meet.
Groups of one key above ``CELL`` rows are dealt into pairs of sub-blocks; a task returns only a
spanning forest of the links that it finds, never all pairs.

Defined results: null text counts as empty; texts without words have fingerprint 0 and link
like any other; repeated rows are kept one for one; a null doc_id is fingerprinted and takes the
component of the fingerprint; an empty table gives an empty result; other columns are ignored.

The pipeline's stage links documents whose sets of 5-word shingles have a Jaccard similarity of 0.8 or
more. Fingerprints of these sets are linked as above, and the similarity of what they link is checked.
Near copies at that bound differ in about ten bits, so the rest of the links is found beside them, exactly:

1. In one order of all shingles, with those of many blocks last, two such sets share a shingle among the
   first n - ceil(0.8 n) + 1 of each. Every set is compared with one set of each of these shingles.
2. Of shingles whose sets are not in one component yet, the sets meet as parity sketches: a bit is 1 if an
   odd number of shingles fall on it, so two sets differ in at least as many shingles as their sketches in
   bits, and sets that can be similar differ in at most a ninth of their joint size. Of the pairs that pass,
   those that would join the components of a group are checked first; then all that are still not in one.

So only pairs that pass leave a task. A text of fewer than five words is one shingle.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockinv.llm import blocks, common, passages, tokens

MAX_BITS = 3
WORDS = 3
CELL = 4096
BLOCK = 1 << 19
SKETCH = 12  # a sketch has at most 2^12 bits


def majority(h: np.ndarray) -> int:
    """The 64 bits that over half of the hashes have."""
    ones = np.zeros(64, np.int64)
    for k in range(0, len(h), 1 << 17):
        part = h[k : k + (1 << 17)]
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    bits = (2 * ones > len(h)).astype(np.uint8)
    return int(np.packbits(bits, bitorder="little").view(np.uint64)[0])


def fingerprint(text: bytes, words: int = WORDS) -> int:
    """Unsigned 64-bit fingerprint of one text."""
    w = text.lower().split()  # on bytes: A-Z only, and the six white-space bytes
    if not w:
        return 0
    if len(w) <= words:
        return xxhash.xxh64_intdigest(b" ".join(w), 42)
    whole = b" ".join(w)
    size = np.fromiter(map(len, w), np.int64, len(w)) + 1
    start = np.cumsum(size) - size
    end = (start + size - 1)[words - 1 :].tolist()
    digest = xxhash.xxh64_intdigest
    return majority(np.array([digest(whole[a:b], 42) for a, b in zip(start.tolist(), end)], np.uint64))


def _fingerprints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    tokens.forget()
    for batch in batches:
        prints = np.array([fingerprint(t) for t in common.texts_of(batch)], np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(prints)], ["doc_id", "fp"])


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id long, fp long) per row of ``docs``; fp holds the 64 bits as a signed number."""
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(_fingerprints, "doc_id long, fp long")


def _pairs_in_groups(chain: np.ndarray, group: np.ndarray, fp: np.ndarray, rep: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links within the runs of equal ``group``, by offset: no pair list of a group is ever held."""
    us, vs = [], []
    at, d = np.arange(len(group)), 1
    while True:
        at = at[at + d < len(group)]
        at = at[group[at + d] == group[at]]
        if not len(at):
            break
        x = fp[at] ^ fp[at + d]
        turn = (chain[at] * 16).astype(np.uint64)
        x = np.where(turn == 0, x, (x << turn) | (x >> (np.uint64(64) - np.maximum(turn, np.uint64(1)))))
        ok = np.ones(len(x), bool)
        for steps in range(1, 5):
            budget = steps * MAX_BITS // 4
            ok[ok] = np.bitwise_count(x[ok] >> np.uint64(64 - 16 * steps)) <= budget
        if ok.any():
            us.append(rep[at[ok]])
            vs.append(rep[at[ok] + d])
        if len(us) > 256:
            u, v = common.forest(np.concatenate(us), np.concatenate(vs))
            us, vs = [u], [v]
        d += 1
    none = np.zeros(0, np.int64)
    return (np.concatenate(us), np.concatenate(vs)) if us else (none, none)


def _links(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (key, ca, cb); a group never spans two calls of the pair search."""
    held: list[np.ndarray] | None = None
    u = v = np.zeros(0, np.int64)

    def search(cols: list[np.ndarray]) -> None:
        nonlocal u, v
        key, ca, cb, fp, rep = cols
        group = np.cumsum(common.same_start([key, ca, cb]))
        a, b = _pairs_in_groups(key >> 25, group, fp.view(np.uint64), rep)
        u, v = common.forest(np.concatenate([u, a]), np.concatenate([v, b]))

    for batch in batches:
        cols = [batch.column(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in ("key", "ca", "cb", "fp", "rep")]
        if held is not None:
            cols = [np.concatenate(x) for x in zip(held, cols)]
        first = np.flatnonzero(common.same_start(cols[:3]))
        cut = int(first[-1]) if len(first) else 0
        search([c[:cut] for c in cols])
        held = [c[cut:] for c in cols]
        if len(u) > 500_000:
            yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], ["u", "v"])
            u = v = np.zeros(0, np.int64)
    if held is not None:
        search(held)
    yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], ["u", "v"])


def link_forest(prints: DataFrame, cell: int = CELL) -> DataFrame:
    """(u, v): links between representatives of distinct fingerprints ``prints`` (fp long, rep long)."""
    keys = []
    for i in range(4):
        own = F.shiftrightunsigned("fp", 48 - 16 * i).bitwiseAND(0xFFFF)
        after = F.shiftrightunsigned("fp", 48 - 16 * ((i + 1) % 4)).bitwiseAND(0xFFFF)
        for half in range(2):
            byte = F.shiftright(after, 8 * half).bitwiseAND(0xFF)
            keys.append(F.lit((2 * i + half) << 24).cast("long") + F.shiftleft(own, 8) + byte)
    rows = prints.select("fp", "rep", F.explode(F.array(*keys)).alias("key"))
    size = rows.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    rows = rows.join(size, "key").withColumn("nb", F.ceil(F.col("n") / cell).cast("int"))
    own = F.pmod(F.xxhash64("fp"), F.col("nb")).cast("int")
    rows = rows.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    rows = rows.select("key", F.least("own", "other").alias("ca"), F.greatest("own", "other").alias("cb"), "fp", "rep")
    dealt = rows.repartition("key", "ca", "cb").sortWithinPartitions("key", "ca", "cb")
    return dealt.mapInArrow(_links, "u long, v long")


def near_duplicates(spark: SparkSession, docs: DataFrame) -> DataFrame:
    """(doc_id, fingerprint hex string, component_id) per row of ``docs``."""
    prints = common.keep(spark, fingerprints(docs))
    distinct = common.keep(spark, prints.groupBy("fp").agg(F.min("doc_id").alias("rep")))
    linked = common.components(spark, link_forest(distinct.where("rep is not null")))
    named = distinct.join(linked, F.col("rep") == F.col("node"), "left").select("fp", F.coalesce("component", "rep").alias("component_id"))
    return prints.join(named, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def shingle_sets(texts: list[bytes]) -> list[np.ndarray]:
    """Sorted hashes of the 5-word shingles of each text."""
    x, edges = passages.shingles(texts)
    out = []
    for text, a, b in zip(texts, edges[:-1].tolist(), edges[1:].tolist()):
        own = x[a:b] if b > a else np.array([xxhash.xxh64_intdigest(b" ".join(text.lower().split()), 5)], np.uint64)
        out.append(np.unique(own))
    return out


def similar(x: np.ndarray, y: np.ndarray) -> bool:
    """Jaccard similarity of two sets of 0.8 or more."""
    both = len(np.intersect1d(x, y, assume_unique=True))
    return 5 * both >= 4 * (len(x) + len(y) - both)


def sketch(x: np.ndarray) -> bytes:
    """Parity of the number of members on each bit; at least twice as many bits as members, as far as ``SKETCH`` goes."""
    bits = 1 << min(SKETCH, max(6, (2 * len(x) - 1).bit_length()))
    count = np.bincount((x & np.uint64(bits - 1)).astype(np.int64), minlength=bits)
    return np.packbits((count & 1).astype(np.uint8), bitorder="little").tobytes()


def close_pairs(n: np.ndarray, c: np.ndarray, sketches: list[bytes], side: int = 256) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(i, j, differing bits) of all pairs with different c that sizes n and sketches let be similar."""
    size = np.array([len(s) for s in sketches])
    for width in np.unique(size):
        at, wide = np.flatnonzero(size == width), np.flatnonzero(size == 2 * width)  # similar sizes are at most one step apart
        own = np.frombuffer(b"".join(sketches[k] for k in at), np.uint64).reshape(len(at), -1)
        halves = np.frombuffer(b"".join(sketches[k] for k in wide), np.uint64).reshape(len(wide), 2, -1 if len(wide) else own.shape[1])
        to, other = np.concatenate([at, wide]), np.concatenate([own, halves[:, 0] ^ halves[:, 1]])
        for a in range(0, len(at), side):
            i = at[a : a + side, None]
            ok = (c[i] != c[to]) & (5 * n[i] >= 4 * n[to]) & (5 * n[to] >= 4 * n[i])
            ok[:, : len(at)] &= i < at
            if not ok.any():
                continue
            bits = np.zeros(ok.shape, np.int64)
            for w in range(own.shape[1]):
                bits += np.bitwise_count(own[a : a + side, w, None] ^ other[:, w])
            r, k = np.nonzero(ok & (9 * bits <= n[i] + n[to]))
            yield i[r, 0], to[k], bits[r, k]


def spanning(a: np.ndarray, b: np.ndarray, far: np.ndarray) -> np.ndarray:
    """Places of pairs of components (a, b) that join all which the pairs join, the nearest of each first."""
    at = np.argsort(far, kind="stable")
    a, b, chosen = a[at], b[at], []
    while len(at):
        ends, place = np.concatenate([a, b]), np.tile(np.arange(len(at)), 2)
        order = np.lexsort((place, ends))
        pick = np.unique(place[order][blocks.common_start(ends[order])])
        chosen.append(at[pick])
        nodes, root = common.forest(a[pick], b[pick])
        at_a, at_b = (np.minimum(np.searchsorted(nodes, x), len(nodes) - 1) for x in (a, b))
        a, b = np.where(nodes[at_a] == a, root[at_a], a), np.where(nodes[at_b] == b, root[at_b], b)
        apart = a != b
        a, b, at = a[apart], b[apart], at[apart]
    return np.concatenate([np.zeros(0, np.int64), *chosen])


def _sets_of(row: dict, at: list[int] | None = None) -> list[np.ndarray]:
    ends = np.cumsum(np.frombuffer(row["sizes"], "<i8")).tolist()
    spans = list(zip([0, *ends], ends))
    return shingle_sets([row["text"][a:b] for a, b in (spans if at is None else [spans[k] for k in at])])


def _rows(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    tokens.forget()
    for batch in batches:
        for i in range(batch.num_rows):
            yield {c: batch.column(c)[i].as_py() for c in batch.schema.names}


def _set_nodes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for row in _rows(batches):
        sets = _sets_of(row)
        node = np.array([xxhash.xxh3_64_intdigest(x.tobytes()) for x in sets], np.uint64).view(np.int64)
        prints = np.array([majority(passages.scrambled(x, 0)) for x in sets], np.uint64).view(np.int64)
        cols = [pa.array(np.frombuffer(row["ids"], "<i8")), pa.array(node), pa.array(np.full(len(node), row["block"])), pa.array(np.arange(len(node)), pa.int32()), pa.array(prints)]
        yield pa.RecordBatch.from_arrays(cols, ["doc_id", "node", "block", "at", "fp"])


def _set_rows(buckets: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in _rows(batches):
            if row["mine"]:
                values, count = np.unique(np.concatenate(_sets_of(row, [m["at"] for m in row["mine"]])), return_counts=True)
                yield blocks.rows_of(list(blocks.by_bucket(row["block"], values, buckets, np.where(count > 1, blocks.counted(count), 0).astype(np.uint8))), ["bucket", "block", "hashes", "several"], [pa.int32(), pa.int64(), pa.binary(), pa.binary()])

    return run


def _prefixes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Size, sketch and the shared shingles in the prefix of each set that has such shingles."""
    for row in _rows(batches):
        if not row["mine"] or not row["parts"]:
            continue
        pool, hot = blocks.joined_parts(row["parts"]), blocks.joined_parts(row["hot"])
        sets = _sets_of(row, [m["at"] for m in row["mine"]])
        found = []
        for x, m in zip(sets, row["mine"]):
            level = blocks.member(x, pool).astype(np.int8) + blocks.member(x, hot)
            first = np.argsort(level, kind="stable")[: len(x) - (4 * len(x) + 4) // 5 + 1]
            first = first[level[first] > 0]
            if len(first):
                found.append((m["node"], len(x), sketch(x), x[first].view(np.int64)))
        yield blocks.rows_of(found, ["node", "n", "sketch", "shingles"], [pa.int64(), pa.int32(), pa.binary(), pa.list_(pa.int64())])


def _wanted_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for row in _rows(batches):
        if row["mine"]:
            sets = _sets_of(row, [m["at"] for m in row["mine"]])
            yield pa.RecordBatch.from_arrays([pa.array([m["node"] for m in row["mine"]], pa.int64()), pa.array([x.tobytes() for x in sets], pa.binary())], ["node", "set"])


def _similar_pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        x, y = batch.column("x").to_pylist(), batch.column("y").to_pylist()
        ok = pa.array([similar(np.frombuffer(p, np.uint64), np.frombuffer(q, np.uint64)) for p, q in zip(x, y)], pa.bool_())
        yield batch.select(["u", "v"]).filter(ok)


def _close(every: bool):
    """Rows sorted by key: pairs of a group that can be similar, all or those that would join its components."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in blocks.grouped(batches, "key"):
            node, c, n, own, cross = (group.column(k).to_numpy().astype(np.int64) for k in ("node", "c", "n", "own", "cross"))
            found = list(close_pairs(n, c, group.column("sketch").to_pylist()))
            if not found:
                continue
            i, j, far = (np.concatenate(z) for z in zip(*found))
            new = (cross[i] == 0) | (own[i] != own[j])  # a group of two sub-blocks compares sets of different ones
            i, j, far = i[new], j[new], far[new]
            if not every:
                tree = spanning(c[i], c[j], far)
                i, j = i[tree], j[tree]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(node[i], node[j])), pa.array(np.maximum(node[i], node[j]))], ["u", "v"])

    return run


def open_pairs(prefix: DataFrame, linked: DataFrame, every: bool, cell: int = CELL) -> DataFrame:
    """(u, v): sets of different components with a common shingle in their prefixes whose sketches let them be similar."""
    told = prefix.select(F.explode("shingles").alias("shingle"), "node", "n").join(linked, "node", "left").withColumn("c", F.coalesce("component", "node"))
    mixed = told.groupBy("shingle").agg(F.min("c").alias("a"), F.max("c").alias("b"), F.count("*").alias("size")).where("a < b")
    rows = told.join(mixed.select("shingle", F.ceil(F.col("size") / cell).cast("int").alias("nb")), "shingle")
    rows = rows.join(prefix.select("node", "sketch"), "node").withColumn("own", F.pmod(F.xxhash64("node"), F.col("nb")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    key = F.xxhash64("shingle", F.least("own", "other"), F.greatest("own", "other")).alias("key")
    rows = rows.select(key, "node", "c", "n", "own", (F.col("own") != F.col("other")).cast("int").alias("cross"), "sketch")
    return rows.repartition("key").sortWithinPartitions("key").mapInArrow(_close(every), "u long, v long")


def similar_documents(spark: SparkSession, docs: DataFrame, size: int = BLOCK, cell: int = CELL) -> DataFrame:
    """(doc_id, component_id) of the rows with a doc_id: linked where 5-word Jaccard is 0.8 or more."""
    table = blocks.pack(spark, docs.where("doc_id is not null").select(F.col("doc_id").cast("long"), F.col("text").cast("string")), size)
    texts = table.select("block", "ids", "sizes", "text")
    found = common.stash(spark, texts.mapInArrow(_set_nodes, "doc_id long, node long, block long, at int, fp long"), "set-nodes")
    home = found.groupBy("node").agg(F.min(F.struct("block", "at", "fp")).alias("h")).select("node", "h.block", "h.at", "h.fp")
    home = common.stash(spark, home, "set-homes")

    def mine(wanted: DataFrame) -> DataFrame:
        return blocks.with_blocks(texts, wanted.groupBy("block").agg(F.collect_list(F.struct("at", "node")).alias("mine")))

    buckets = blocks.buckets_for(spark, table, 4)
    sent = mine(home).mapInArrow(_set_rows(buckets), "bucket int, block long, hashes binary, several binary")
    parts = common.stash(spark, blocks.shared(spark, sent, buckets), "shared-shingles")
    prefix = blocks.with_blocks(mine(home), parts).mapInArrow(_prefixes, "node long, n int, sketch binary, shingles array<long>")
    prefix = common.stash(spark, prefix, "prefixes")

    def verified(pairs: DataFrame, name: str) -> DataFrame:
        pairs = common.stash(spark, pairs.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct(), f"{name}-pairs")
        want = pairs.select(F.col("u").alias("node")).union(pairs.select("v")).distinct()
        sets = common.stash(spark, mine(home.join(want, "node", "left_semi")).mapInArrow(_wanted_sets, "node long, set binary"), f"{name}-sets")
        both = pairs.join(sets.toDF("u", "x"), "u").join(sets.toDF("v", "y"), "v").select("u", "v", "x", "y")
        return common.stash(spark, both.mapInArrow(_similar_pairs, "u long, v long"), f"{name}-links")

    distinct = common.keep(spark, home.groupBy("fp").agg(F.min("node").alias("rep")))
    equal = home.join(distinct, "fp").where("node <> rep").select(F.col("node").alias("u"), F.col("rep").alias("v"))
    ring = link_forest(distinct, cell).unionByName(equal)

    alike = (F.col("n") * 5 >= F.col("n0") * 4) & (F.col("n0") * 5 >= F.col("n") * 4)
    told = prefix.select(F.explode("shingles").alias("shingle"), "node", "n")
    first = told.groupBy("shingle").agg(F.min(F.struct("node", "n")).alias("f")).select("shingle", F.col("f.node").alias("v"), F.col("f.n").alias("n0"))
    star = told.join(first, "shingle").where((F.col("node") != F.col("v")) & alike).select(F.col("node").alias("u"), "v")
    links = verified(ring.unionByName(star), "ring-and-star")
    links = links.unionByName(verified(open_pairs(prefix, common.components(spark, links), False, cell), "tree"))
    links = links.unionByName(verified(open_pairs(prefix, common.components(spark, links), True, cell), "rest"))
    linked = common.components(spark, links)
    named = found.join(linked, "node", "left").select("doc_id", F.coalesce("component", "node").alias("c"))
    return named.join(named.groupBy("c").agg(F.min("doc_id").alias("component_id")), "c").select("doc_id", "component_id")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group stays: the row with the smallest doc_id.

    Rows without doc_id stay. Of rows that repeat the smallest doc_id one stays.
    """
    first = similar_documents(spark, docs).where("doc_id = component_id").select("doc_id").distinct()
    named = docs.where("doc_id is not null")
    return named.join(first, "doc_id", "left_semi").dropDuplicates(["doc_id"]).select(docs.columns).unionByName(docs.where("doc_id is null"))


def op1_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spark, common.table(spark, sf_dir, "documents"))


ORACLE_SQL: dict[str, str] = {}
