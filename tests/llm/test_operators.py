"""Each corpus operator against brute force on small fixtures with the awkward cases."""

import hashlib
import zlib

import numpy as np
import pytest
import xxhash

from blockinv.llm import anisotropic, common, maxscore, mixing, packing, passages, simhash, suffix, tokenfile, tokens, toxicity, wrapper

WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omikron pi rho sigma tau".split()


def prose(seed: int, n: int) -> str:
    rng = np.random.default_rng(seed)
    return " ".join(f"{WORDS[rng.integers(len(WORDS))]}{rng.integers(40)}" for _ in range(n))


SHARED = prose(99, 80)


def corpus() -> list[tuple]:
    """(doc_id, text, extra): copies, near copies, shared passages, nulls, empties, ties, repeats."""
    base = prose(1, 120)
    near = base.split()
    near[60] = "changed"
    rows = [
        (1, base, "a"), (2, base, "b"), (3, " ".join(near), "c"), (4, prose(2, 100) + " " + SHARED, "d"), (5, SHARED + "\n" + prose(3, 50), "e"),
        (6, None, "f"), (7, "", "g"), (8, "  \n", "h"), (9, "one", "i"), (10, "ÄÖü ß straße 日本 emoji 🙂", "j"), (11, prose(4, 30), "k"), (11, prose(4, 30), "k"),
        (12, "x" * 400, "l"), (13, "x" * 130, "m"), (14, prose(5, 3000), "n"), (None, prose(6, 20), "o"), (15, base.upper(), "p"),
    ]
    return rows


@pytest.fixture(scope="module")
def docs(spark):
    # extra columns whose names our operators use inside
    rows = [(d, t, x, "en" if k % 2 else None, f"s{k % 3}", len(t or ""), 0.5) for k, (d, t, x) in enumerate(corpus())]
    return spark.createDataFrame(rows, "doc_id long, text string, _id string, lang string, source string, n_chars long, tox_score double").repartition(3)


@pytest.fixture(scope="module")
def none(spark, docs):
    return spark.createDataFrame([], docs.schema)


# --- 1 -----------------------------------------------------------------------------------------
def slow_fingerprint(text: str | None) -> int:
    w = (text or "").encode().lower().split()
    if not w:
        return 0
    parts = [b" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))]
    h = [xxhash.xxh64_intdigest(p, 42) for p in parts]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def slow_components(prints: list[tuple[int, int]]) -> dict[int, int]:
    root = {d: d for d, _ in prints}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, (a, x) in enumerate(prints):
        for b, y in prints[i + 1 :]:
            if (x ^ y).bit_count() <= 3:
                a1, b1 = find(a), find(b)
                root[max(a1, b1)] = min(a1, b1)
    return {d: find(d) for d, _ in prints}


def test_simhash_matches_brute_force(spark, docs, none):
    got = simhash.near_duplicates(spark, docs).collect()
    assert len(got) == docs.count()
    want = {d: slow_fingerprint(t) for d, t, _ in corpus()}
    assert all(int(r.fingerprint, 16) == want[r.doc_id] and len(r.fingerprint) == 16 for r in got)
    comp = slow_components([(d, p) for d, p in want.items() if d is not None])
    assert {r.doc_id: r.component_id for r in got if r.doc_id is not None} == comp
    assert simhash.near_duplicates(spark, none).count() == 0


def test_simhash_links_equal_brute_force_on_planted_bits(spark):
    rng = np.random.default_rng(5)
    prints = []
    for c in rng.integers(0, 1 << 63, 40, dtype=np.int64):
        for _ in range(6):
            flips = rng.choice(64, rng.integers(0, 5), replace=False)
            prints.append(int(c) ^ int(sum(1 << int(b) for b in flips)))
    prints = sorted(set(prints))
    signed = [(int(np.uint64(p).astype(np.int64)), k) for k, p in enumerate(prints)]
    df = spark.createDataFrame(signed, "fp long, rep long")
    for cell in (4096, 4):  # one block a group, and groups split into pairs of sub-blocks
        got = {r.node: r.component for r in common.components(spark, simhash.link_forest(df, cell)).collect()}
        want = slow_components([(k, p) for k, p in enumerate(prints)])
        assert {k: got.get(k, k) for k in want} == want


def test_simhash_stage_keeps_one_of_each_group(spark, docs):
    kept = simhash.stage(spark, docs, "")
    ids = [r.doc_id for r in kept.collect()]
    assert kept.columns == docs.columns and ids.count(11) == 1 and 1 in ids and 2 not in ids and None in ids


def test_near_dedup_stage_equals_brute_force_at_jaccard(spark):
    rng = np.random.default_rng(8)
    rows = []
    for k in range(30):
        words = prose(500 + k, 120).split()
        for n in range(4):
            w = list(words)
            for at in rng.choice(120, rng.integers(0, 5), replace=False):
                w[at] = f"new{rng.integers(1000)}"
            rows.append((4 * k + n, " ".join(w)))
    sets = {d: {" ".join(w[i : i + 5]) for i in range(len(w) - 4)} for d, t in rows for w in [t.split()]}
    root = {d: d for d in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in sets:
        for b in range(a + 1, len(sets)):
            if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = {r.doc_id: r.component_id for r in simhash.similar_documents(spark, df, 5000).collect()}
    assert got == {d: find(d) for d in sets}
    assert {r.doc_id for r in simhash.stage(spark, df, "").collect()} == {d for d in sets if find(d) == d}


def test_sketches_and_trees_lose_no_similar_pair():
    rng = np.random.default_rng(3)
    core = rng.integers(0, 1 << 63, 300).astype(np.uint64)
    sets = [np.unique(np.concatenate([core[rng.random(300) < p], rng.integers(0, 1 << 63, m).astype(np.uint64)])) for p, m in zip(rng.uniform(0.4, 1, 200), rng.integers(0, 60, 200))]
    n, c = np.array([len(x) for x in sets]), rng.integers(0, 150, 200)
    want = {(i, j) for i in range(200) for j in range(i) if c[i] != c[j] and simhash.similar(sets[i], sets[j])}
    found = [np.concatenate(z) for z in zip(*simhash.close_pairs(n, c, [simhash.sketch(x) for x in sets], 16))]
    got = {(max(p), min(p)) for p in zip(found[0].tolist(), found[1].tolist())}
    assert want and len(found[0]) == len(got) and want <= got and len(got) < 2 * len(want)
    a, b = c[found[0]], c[found[1]]
    tree = simhash.spanning(a, b, found[2])
    whole, part = (dict(zip(*(x.tolist() for x in common.forest(p, q)))) for p, q in ((a, b), (a[tree], b[tree])))
    assert whole == part and len(tree) < 150


def test_near_dedup_stage_takes_fingerprints_and_compares_no_group_with_itself(spark, monkeypatch):
    rng = np.random.default_rng(4)
    words = prose(900, 200).split()
    rows = []
    for k in range(80):  # versions of one text: few are similar enough to each other, all share shingles
        w = list(words)
        for at in rng.choice(200, 5 + k % 12, replace=False):
            w[at] = f"new{rng.integers(100000)}"
        rows.append((k, " ".join(w)))
    rows += [(100, rows[0][1] + " end"), (101, "two words"), (102, "two  words"), (103, ""), (104, None), (None, "two words")]
    sets = {d: {" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for d, t in rows if d is not None for w in [(t or "").split()]}
    root = {d: d for d in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    assert len({find(d) for d in range(80)}) > 40
    pairs, ring = {}, []
    stash, forest = common.stash, simhash.link_forest

    def counted(spark, df, name):
        out = stash(spark, df, name)
        if name.endswith("-pairs"):
            pairs[name] = out.count()
        return out

    def seen(prints, *more):
        out = forest(prints, *more)
        ring.append(out.count())
        return out

    monkeypatch.setattr(common, "stash", counted)
    monkeypatch.setattr(simhash, "link_forest", seen)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    for more in ((), (5000, 16)):  # one block a group, and groups split into pairs of sub-blocks
        pairs.clear()
        got = {r.doc_id: r.component_id for r in simhash.similar_documents(spark, df, *more).collect()}
        assert got == {d: find(d) for d in sets}
        assert sum(pairs.values()) < 6 * len(rows)
    assert len(ring) == 2 and min(ring) > 0


# --- 2 -----------------------------------------------------------------------------------------
def vectors(spark, n=300, d=16, seed=3):
    rng = np.random.default_rng(seed)
    x = rng.normal(size=(n, d)).astype(np.float32)
    x[7] = x[8]
    rows = [(k, [float(v) for v in x[k]], "z") for k in range(n)]
    rows += [(n, None, "z"), (n + 1, [float("nan")] * d, "z"), (n + 2, [None] * d, "z"), (n + 3, [0.0] * d, "z"), (n + 4, [], "z"), (n + 5, [float("inf")] * d, "z")]
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>, score string"), x


def test_maxscore_is_exact(spark):
    df, x = vectors(spark)
    got = maxscore.top_k(df, df.where("vec_id % 50 = 0"), 10).collect()
    q = np.floor(1024 * np.vstack([x, np.zeros((1, x.shape[1]))]).astype(float)).astype(np.int64)
    ids = [*range(len(x)), len(x) + 3]
    for query in range(0, 300, 50):
        score = q @ q[query]
        order = sorted((-int(s), i) for s, i in zip(score, ids) if i != query)[:10]
        assert [(r.vec_id, r.score) for r in sorted((r for r in got if r.query_id == query), key=lambda r: r["rank"])] == [(i, -s) for s, i in order]
    assert maxscore.top_k(df.limit(0), df.limit(0)).count() == 0
    few = df.where("vec_id in (0, 1, 2)")
    assert maxscore.top_k(few, few.where("vec_id = 0")).count() == 2


# --- 3 -----------------------------------------------------------------------------------------
def test_toxicity_deobfuscates_and_learns(spark):
    rows, labels = [], []
    for k in range(400):
        bad = k % 4 == 0
        text = prose(1000 + k, 30)
        if bad:
            disguised = ["stupid", "stup1d", "s t u p i d", "st.up.id", "stuuuupid", "$tupid"][k // 4 % 6]
            text += f" {disguised} " + prose(2000 + k, 5)
        rows.append((k, text))
        labels.append((k, int(bad)))
    rows += [(1000, None), (1001, ""), (None, "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    lab = spark.createDataFrame(labels, "doc_id long, toxic int")
    got = toxicity.scores(docs, lab).collect()
    assert len(got) == len(rows) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got)
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in got if r.doc_id is not None)
    truth = dict(labels)
    held = [r for r in got if r.held_out and r.doc_id in truth]
    assert np.mean([r.predicted == truth[r.doc_id] for r in held]) > 0.95
    assert toxicity.scores(docs.limit(0), lab).count() == 0
    assert all(r.score == 0 for r in toxicity.scores(docs, lab.limit(0)).collect())


def test_toxicity_fit_holds_only_the_features_that_there_are(spark, monkeypatch):
    """The driver's arrays are as long as the features of the sample, not as their whole space."""
    rows = [(k, prose(3000 + k, 20) + (" stupid" if k % 4 == 0 else "")) for k in range(80)]
    given, plain = [], toxicity.telling
    monkeypatch.setattr(toxicity, "telling", lambda seen, hit, *z: given.append(len(seen)) or plain(seen, hit, *z))
    lab = spark.createDataFrame([(k, int(k % 4 == 0)) for k in range(80)], "doc_id long, toxic int")
    pick = toxicity.fit(spark.createDataFrame(rows, "doc_id long, text string"), lab)[1][0]
    assert 0 < len(pick) <= given[0] < 10_000 and (np.diff(pick) > 0).all()
    assert set(pick.tolist()) & set(toxicity.hashed("stupid"))


def test_decoder_restores_disguises():
    text = "the stupid idiot was stupid and the idiot is an idiot stupid " * 50
    c = toxicity.letter_codes(text)
    counts = np.zeros((toxicity.N,) * 3)
    np.add.at(counts, (c[:-2], c[1:-1], c[2:]), 1)
    d = toxicity.Decoder(toxicity.language_model(counts))
    assert [d.restore(w)[0] for w in ("stup1d", "1d10t", "s.t.u.p.i.d", "stuuupid", "$tupid", "i d i o t")] == ["stupid", "idiot", "stupid", "stupid", "stupid", "idiot"]
    assert d.restore("Plain words, 1984!") == ["plain", "words", "1984"]


def test_decoder_equals_the_exhaustive_lattice():
    """The decoder's reading is the cheapest of all paths through the lattice, found by trying them all."""
    from itertools import product

    rng = np.random.default_rng(3)
    text = " ".join("".join(rng.choice(list("aeilostgb"), rng.integers(2, 7))) for _ in range(400))
    c = toxicity.letter_codes(text)
    counts = np.zeros((toxicity.N,) * 3)
    np.add.at(counts, (c[:-2], c[1:-1], c[2:]), 1)
    model = toxicity.language_model(counts)
    d = toxicity.Decoder(model)

    def paths(token):
        for choice in product(*[[*d.options(x), *(("=", price + 0.5) for letter, price in d.options(x) if letter for _ in [0])] for x in token]):
            yield choice

    def cost(token, choice):
        a = b = 0
        last, total, word = "", 0.0, ""
        for x, (letter, price) in zip(token, choice):
            if letter == "":
                total += price
            elif letter == "=":  # a repeat read as nothing
                if last not in [z for z, p in d.options(x) if z and abs(p + 0.5 - price) < 1e-12]:
                    return None
                total += price
            else:
                s = toxicity.symbol(letter)
                total += price - model[a][b][s]
                a, b, last, word = b, s, letter, word + letter
        return total - model[a][b][0], word

    for token in ("s1tt", "b0o0t", "1|l1", "g.0.a", "5t.i1l", "@@bs", "l1!1e"):
        found = [x for x in (cost(token, p) for p in paths(token)) if x]
        best = min(x[0] for x in found)
        assert d.decode(token) in {w for x, w in found if x < best + 1e-9}


def test_long_and_spaced_disguises_are_read():
    text = "the stupid idiot was stupid and the idiot is an idiot stupid " * 50
    c = toxicity.letter_codes(text)
    counts = np.zeros((toxicity.N,) * 3)
    np.add.at(counts, (c[:-2], c[1:-1], c[2:]), 1)
    d = toxicity.Decoder(toxicity.language_model(counts))
    assert d.restore("s t u p 1 d")[0] == "stupid" and d.restore("s  t  u  p  i  d")[0] == "stupid"
    assert d.restore("1 2 3 4 5") == ["1", "2", "3", "4", "5"]
    assert d.restore("." * 40 + ".".join("stupid") + "." * 40)[0] == "stupid"


# --- 4, 8 --------------------------------------------------------------------------------------
def expected_ids():
    t = tokens.encoder(tokens.default_path()).tokenizer
    return {d: [*t.encode(x or "", add_special_tokens=False).ids, 1] for d, x, _ in corpus()}


def test_encoder_equals_tokenizer():
    e = tokens.Encoder(tokens.default_path())
    odd = ["", "  ", "á b", "<|endoftext|> x<|startoftext|>", "İstanbul ΣΑΣ", "can't 'S I'VE it''s", "x\x1cy z", "½ ²3 ª º", "\xa0 a\xa0b", "日本語 text", "a\r\nb\tc", None]
    assert [list(x) for x in e.encode(odd)] == [[*e.tokenizer.encode(o or "", add_special_tokens=False).ids, 1] for o in odd]


def test_token_file_round_trip(spark, docs, none, tmp_path):
    shards = tokenfile.write_shards(docs, f"file://{tmp_path}/out", tokens.default_path())
    got = sorted(tokenfile.read_documents(spark, f"file://{tmp_path}/out", shards).collect(), key=lambda r: r.start)
    want, at = expected_ids(), 0
    assert [r.doc_id for r in got][1:] == sorted(r.doc_id for r in got if r.doc_id is not None) and got[0].doc_id is None
    for r in got:
        ids = want[r.doc_id]
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
    fs, _ = tokenfile.open_fs(str(tmp_path))
    reader = tokenfile.SequenceReader(fs, shards[0][1] + ".arrow")
    assert reader.sequence(0).shape == (tokenfile.LENGTH,) and reader.sequence(0).base is not None
    assert tokenfile.read_documents(spark, "x", tokenfile.write_shards(none, f"file://{tmp_path}/none", tokens.default_path())).count() == 0


def test_packing_covers_every_id_once(spark, docs, none):
    rows = packing.packed(docs.where("doc_id <> 11")).collect()
    want = expected_ids()
    by_doc, by_seq = {}, {}
    for r in rows:
        by_doc.setdefault(r.doc_id, []).append(r)
        by_seq.setdefault(r.sequence_id, []).append(r)
    assert set(by_doc) == {d for d in want if d not in (11, None)}
    for d, parts in by_doc.items():
        at = 0
        for r in sorted(parts, key=lambda r: r.start):
            ids = want[d][r.start : r.start + r.length]
            assert r.start == at and r.length == len(ids) > 0 and r.doc_tokens == len(want[d]) and r.ids_crc32 == zlib.crc32(np.array(ids, "<u4").tobytes())
            at += r.length
        assert at == len(want[d])
    for parts in by_seq.values():
        at = 0
        for r in sorted(parts, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 2048 and at & (at - 1) == 0  # full, or a power of two: no padding
    assert packing.packed(none).count() == 0


def test_nnls_meets_the_optimality_conditions():
    rng = np.random.default_rng(0)
    a, b = rng.random((20, 35)), rng.random(20) * 10
    x = packing.nnls(a, b)
    slope = a.T @ (b - a @ x)
    assert (x >= 0).all() and slope.max() < 1e-6 and np.abs(slope[x > 1e-9]).max() < 1e-6
    assert packing.combinations(64).sum(axis=1).max() == 3 and (packing.combinations(64) @ np.arange(1, 65) == 64).all()


def test_pack_fills_windows():
    rng = np.random.default_rng(1)
    sizes = [int(x) for x in np.minimum(rng.lognormal(6, 1, 3000), 9000).astype(int) + 1]
    done, _ = packing.pack(sizes)
    assert sum(n for p in done for *_, n in p) == sum(sizes)
    assert sum(sum(n for *_, n in p) == 2048 for p in done) >= len(done) - 12


# --- 5 -----------------------------------------------------------------------------------------
PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{{}}</style><script>var t="</p>";</script></head><body>
<nav><ul><li><a href="/a">Home</a></li></ul></nav><div class="cookie-notice">We use cookies</div><div class="ad">Buy {k}</div>
<article><h1>Title &amp; {k}</h1><p>First <b>bold</b>
 text {k}.<p>Second &lt;tag&gt; para<br>graph {k}.<section class="comments"><p>nice post</p></section></article>
<aside>side {k}</aside><form><p>Mail</p></form><footer>&copy; host</footer></body></html>"""


def test_wrapper_extracts_the_article(spark):
    rows = [(k, f"http://h{k % 2}.example/{k}", PAGE.format(k=k), "x") for k in range(40)]
    rows += [(100, None, None, "x"), (101, "http://h0.example/z", "", "x"), (102, "http://h1.example/q", "just text", "x"), (0, "http://h0.example/0", PAGE.format(k=0), "x")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, host string")
    got = wrapper.extract(df).collect()
    assert len(got) == len(rows)
    for r in got:
        if r.page_id < 40:
            assert r.text == f"Title & {r.page_id}\nFirst bold text {r.page_id}.\nSecond <tag> para graph {r.page_id}."
        assert r.n_chars == len(r.text)
    assert {r.page_id: r.text for r in got if r.page_id >= 100} == {100: "", 101: "", 102: "just text"}
    assert wrapper.extract(df.limit(0)).count() == 0


def test_template_without_article_drops_constant_nodes(spark):
    page = "<html><body><div class='top'>Always the same words</div><div class='body'><p>story number {k} tells more</p></div><div class='low'>Imprint of the site</div></body></html>"
    df = spark.createDataFrame([(k, "http://one.example/", page.format(k=k)) for k in range(30)], "page_id long, url string, html string")
    assert all(r.text == f"story number {r.page_id} tells more" for r in wrapper.extract(df).collect())


def test_template_drops_own_constant_text_inside_the_article(spark):
    page = "<html><body><div>Site words<p>outer {k}</p></div><article><p>story number {k}</p><div class='x'>Always this offer<p>more of {k}</p></div></article></body></html>"
    df = spark.createDataFrame([(k, "http://one.example/", page.format(k=k)) for k in range(30)], "page_id long, url string, html string")
    assert all(r.text == f"story number {r.page_id}\nmore of {r.page_id}" for r in wrapper.extract(df).collect())


def test_templates_do_not_depend_on_copies(spark):
    page = "<html><body><div class='top'>Always the same words</div><div class='body'><p>story number {k} tells more</p></div></body></html>"
    for pages, copies in ((12, 300), (3, 1)):
        df = spark.createDataFrame([(k, "http://one.example/", page.format(k=k)) for k in range(pages)] * copies, "page_id long, url string, html string")
        assert all(r.text == f"story number {r.page_id} tells more" for r in wrapper.extract(df).collect())


def test_tree_matching_equals_brute_force():
    from itertools import combinations

    rng = np.random.default_rng(12)

    def grown(depth):
        kids = "".join(grown(depth - 1) for _ in range(rng.integers(0, 4))) if depth else ""
        tag = ("div", "ul", "section")[rng.integers(3)]
        return f"<{tag}>{kids}</{tag}>"

    def nodes(n):
        return [c for c in n.children if isinstance(c, wrapper.Node)]

    def slow(a, b):
        if a.key != b.key:
            return 0
        x, y = nodes(a), nodes(b)
        best = 0
        for k in range(min(len(x), len(y)) + 1):
            for p in combinations(range(len(x)), k):
                for q in combinations(range(len(y)), k):
                    best = max(best, sum(slow(x[i], y[j]) for i, j in zip(p, q)))
        return 1 + best

    for _ in range(60):
        a, b = wrapper.parse(grown(3)), wrapper.parse(grown(3))
        assert wrapper.tree_match(wrapper.Slot(a), b, {}) == slow(a, b)


def test_template_decides_where_names_say_nothing(spark):
    """No article, neutral names: constant text and menus of links go, what varies stays, whatever its class is called."""
    page = "<html><body><div class='k1'><div><a href='/a{k}'>topic {k}</a></div><div><a href='/b'>topic b{k}</a></div></div><div class='k2'>Always here</div><div class='k3'><h2>Title {k}</h2><div class='sidebar'><p>the long story number {k} tells much more than a title</p></div></div><div class='ad'>buy {k}</div></body></html>"
    rows = [(k, f"http://h{k % 3}.example/", page.format(k=k)) for k in range(12)]
    rows += [(100 + k, f"http://alone{k}.example/", page.format(k=100 + k)) for k in range(5)]  # hosts of one page are pooled
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r.page_id: r.text for r in wrapper.extract(df).collect()}
    assert got == {k: f"Title {k}\nthe long story number {k} tells much more than a title" for k, *_ in rows}
    names = "\n".join(wrapper.blocks(rows[0][2]))
    assert names != got[0] and "Always here" in names and "topic" in names


def test_article_teasers_are_no_frame(spark):
    page = "<html><body><div><p>the whole text of page {k} is here and it is rather long</p></div><article>teaser {k}</article></body></html>"
    df = spark.createDataFrame([(k, "http://one.example/", page.format(k=k)) for k in range(6)], "page_id long, url string, html string")
    assert all(r.text == f"the whole text of page {r.page_id} is here and it is rather long\nteaser {r.page_id}" for r in wrapper.extract(df).collect())


def test_near_copies_and_lists_keep_their_text(spark):
    page = "<html><body><article><p>same words here</p><p>and the same there</p><p>{k}</p></article></body></html>"
    lines = "<html><body><article><p>La la</p><p>La la</p><p>La la</p><p>number {k}</p></article></body></html>"
    rows = [(k, "http://one.example/", page.format(k=k)) for k in range(3)] + [(10 + k, "http://two.example/", lines.format(k=k)) for k in range(4)]
    got = {r.page_id: r.text for r in wrapper.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got == {k: f"same words here\nand the same there\n{k}" for k in range(3)} | {10 + k: f"La la\nLa la\nLa la\nnumber {k}" for k in range(4)}


# --- 6 -----------------------------------------------------------------------------------------
def test_raking_meets_its_marginals(spark, docs, none):
    cells = spark.createDataFrame([(f"s{a}", f"l{b}", f"t{c}", float(1 + (7 * a + 5 * b + 3 * c) % 11)) for a in range(5) for b in range(3) for c in range(4)], "source string, lang string, topic string, w double")
    rows = mixing.raked(cells, 60).collect()
    total = sum(r.w for r in rows)
    assert abs(sum(r.r for r in rows) - total) < 1e-6 * total
    for axis in mixing.AXES:
        for name in {r[axis] for r in rows}:
            own = [r for r in rows if r[axis] == name]
            assert abs(sum(r.r for r in own) / total - own[0][f"t_{axis}"]) < 1e-6
    got = mixing.mixed(spark, docs)
    assert got.count() == docs.count() and got.where("keep_prob < 0 or keep_prob > 1 or source is null").count() == 0
    assert mixing.stage(spark, docs, "").columns == docs.columns
    assert mixing.mixed(spark, none).count() == 0


# --- 7 -----------------------------------------------------------------------------------------
def test_compact_windows_are_the_wide_nodes_of_the_cartesian_tree():
    rng = np.random.default_rng(2)
    h = rng.integers(0, 1 << 62, 500, dtype=np.uint64)
    h[100:110] = h[100]
    edges = np.array([0, 200, 215, 500])
    key = (h >> np.uint64(32)).tolist()
    want = set()
    for s, e in zip(edges, edges[1:]):
        for c in range(s, e):
            left = c
            while left > s and key[left - 1] > key[c]:
                left -= 1
            right = c
            while right + 1 < e and key[right + 1] >= key[c]:
                right += 1
            if right - left + 1 >= 20:
                want.add((c, left, right))
    assert set(zip(*(x.tolist() for x in passages.compact_windows(h, edges, 20)))) == want


def test_passages_find_shared_text(spark, docs, none):
    got = {r.doc_id: r for r in passages.near_duplicate_passages(spark, docs, 2000).collect() if r.doc_id is not None}
    assert got[2].class_id == 1 and got[2].component_id == 1 and got[3].component_id == 1 and got[15].component_id == 1
    assert got[5].component_id == got[4].component_id == 4 and got[4].n_links >= 1
    span = got[5].passages[0]
    assert span.other == 4 and span.similarity == 1.0 and span.end - span.start + 1 >= 80
    assert got[14].n_links == 0 and got[14].component_id == 14
    assert passages.near_duplicate_passages(spark, docs, 2000).count() == docs.count()
    assert passages.near_duplicate_passages(spark, none).count() == 0


def test_passages_compare_all_pairs_of_a_signature(spark):
    rows = []
    for k in range(60):  # pairs share 50 words whose middle 30 words others have as well
        common30 = prose(1000 + k, 30)
        edges = prose(2000 + k, 10), prose(3000 + k, 10)
        for n in range(6):
            a, b = edges if n in (2, 5) else (prose(4000 + 10 * k + n, 10), prose(5000 + 10 * k + n, 10))
            rows.append((10 * k + n, f"{prose(6000 + 10 * k + n, 40)} {a} {common30} {b} {prose(7000 + 10 * k + n, 40)}"))
    got = {r.doc_id: r for r in passages.near_duplicate_passages(spark, spark.createDataFrame(rows, "doc_id long, text string"), 20000).collect()}
    assert [k for k in range(60) if got[10 * k + 2].component_id != got[10 * k + 5].component_id] == []


def test_passages_count_every_linked_document(spark):
    text = prose(71, 60)
    rows = [(n, text if n < 3 else f"{text} {prose(80 + n, 70)}") for n in range(6)]
    got = {r.doc_id: r for r in passages.near_duplicate_passages(spark, spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert all(r.n_links == 5 and r.component_id == 0 for r in got.values())
    # one row for each document that has the passage, with the first that has it: membership, not pairs
    assert {(p.other, p.other_start, p.other_end) for k in (3, 4, 5) for p in got[k].passages} == {(0, 0, 59)}


@pytest.mark.parametrize("side", [512, 3])
def test_passages_count_links_inside_a_component(spark, side, monkeypatch):
    """Every pair of one component counts once, also where only third documents have joined the two, or several passages do."""
    one, two, three = prose(901, 60), prose(902, 60), prose(903, 60)
    changed = three.split()
    changed[30] = "changed"
    have = [(one,), (one, two), (two, three), (one, two, three), (" ".join(changed),), (three,), (one, two), (prose(904, 60),)]
    rows = [(k, " ".join([prose(910 + k, 20), *ps, prose(930 + k, 20)])) for k, ps in enumerate(have)]
    rows += [(20 + k, rows[k][1]) for k in (0, 3)]
    bags = [set(ps) | ({three} if k == 4 else set()) for k, ps in enumerate([*have, have[0], have[3]])]
    want = {d: sum(bool(bags[a] & bags[b]) for b in range(len(rows)) if b != a) for a, (d, _) in enumerate(rows)}
    monkeypatch.setattr(passages.link_counts, "__defaults__", (side,))
    got = {r.doc_id: r for r in passages.near_duplicate_passages(spark, spark.createDataFrame(rows, "doc_id long, text string"), 2000).collect()}
    assert {d: r.n_links for d, r in got.items()} == want
    assert {r.component_id for d, r in got.items() if d != 7} == {0} and got[7].component_id == 7


def test_passages_near_the_bound_against_all_pairs(spark):
    """Pairs of passages with changed words in texts of their own; those with Jaccard 0.8 or more must be linked."""
    rng = np.random.default_rng(21)
    rows, similar = [], []
    for k in range(240):
        n = int(rng.integers(54, 110))
        a = prose(20000 + k, n).split()
        b = list(a)
        for at in rng.choice(n, 1 + k % 3, replace=False):
            b[at] = f"new{at}"
        x, y = ({tuple(w[i : i + 5]) for i in range(n - 4)} for w in (a, b))
        if len(x & y) >= 0.8 * len(x | y):
            similar.append(k)
        for m, w in enumerate((a, b)):
            rows.append((2 * k + m, " ".join([prose(30000 + 2 * k + m, 60), *w, prose(40000 + 2 * k + m, 60)])))
    got = {r.doc_id: r for r in passages.near_duplicate_passages(spark, spark.createDataFrame(rows, "doc_id long, text string"), 20000).collect()}
    found = [k for k in similar if got[2 * k].component_id == got[2 * k + 1].component_id]
    assert len(similar) >= 100 and len(found) >= 0.95 * len(similar)
    assert all(got[2 * k].component_id in (2 * k, 2 * k + 1) for k in range(240))  # no link to others


def test_passages_second_round_links_what_the_first_document_does_not(spark):
    """All texts share a phrase too short to link by itself; some pairs share a whole passage around it."""
    phrase = prose(77, 30)
    rows = []
    for k in range(40):
        edges = prose(50000 + k, 15), prose(51000 + k, 15)
        for n in range(2):
            rows.append((2 * k + n, f"{prose(52000 + 2 * k + n, 30)} {edges[0]} {phrase} {edges[1]} {prose(53000 + 2 * k + n, 30)}"))
    got = {r.doc_id: r for r in passages.near_duplicate_passages(spark, spark.createDataFrame(rows, "doc_id long, text string"), 5000).collect()}
    assert all(got[2 * k].component_id == got[2 * k + 1].component_id == 2 * k for k in range(40))


def test_passages_of_a_repeated_doc_id_with_two_texts(spark):
    rows = [(1, prose(61, 90)), (1, prose(62, 90)), (2, prose(62, 90) + " and more"), (3, "x " + prose(61, 90)), (4, prose(63, 90))]
    got = passages.near_duplicate_passages(spark, spark.createDataFrame(rows, "doc_id long, text string"), 600).collect()
    assert len(got) == 5 and {r.doc_id: r.component_id for r in got} == {1: 1, 2: 1, 3: 1, 4: 4}
    assert all(p.similarity == 1.0 and p.end - p.start + 1 == 90 for r in got if r.doc_id in (2, 3) for p in r.passages)


def test_copies_do_not_repeat_the_passages_of_their_class(spark):
    rng = np.random.default_rng(12)
    word = lambda n: [f"w{k}" for k in rng.integers(0, 10**9, n)]
    shared = word(80)
    rows = [(k, " ".join(word(30) + shared + word(30))) for k in range(20)]
    copied = " ".join(word(30) + shared + word(30))
    rows += [(k, copied) for k in range(20, 60)]
    got = {r.doc_id: r for r in passages.near_duplicate_passages(spark, spark.createDataFrame(rows, "doc_id long, text string"), 20000).collect()}
    assert {r.component_id for r in got.values()} == {0} and len({got[k].n_links for k in range(20, 60)}) == 1
    assert got[20].passages and {p.other for p in got[20].passages} <= set(range(20))
    assert all([p.other for p in got[k].passages] == [20] for k in range(21, 60))


def test_verified_finds_one_changed_word_in_short_passages():
    rng = np.random.default_rng(4)
    lost = []
    for words in range(50, 66):
        n = words - passages.WORDS + 1
        for at in range(words):
            for junk in (0, 30):
                x = rng.integers(0, 1 << 32, n + 2 * junk, dtype=np.uint32)
                y = rng.integers(0, 1 << 32, n + 2 * junk, dtype=np.uint32)
                y[junk : junk + n] = x[junk : junk + n]
                a, b = junk + max(0, at - passages.WORDS + 1), junk + min(n, at + 1)
                y[a:b] = rng.integers(0, 1 << 32, b - a)
                hits = n - (b - a)
                if hits >= 0.8 * (n + b - a):
                    found = passages.verified(x, y)
                    if not found or min(f[0] for f in found) < 0.8:
                        lost.append((words, at, junk))
    assert lost == []


# --- 9 -----------------------------------------------------------------------------------------
def test_anisotropic_recall_and_scores(spark):
    df, x = vectors(spark, 2000, 32, 8)
    got = anisotropic.nearest(df, df.where("vec_id % 50 = 0"), 5, rerank=48).collect()
    unit = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    hits = 0
    for q in range(0, 2000, 50):
        s = unit @ unit[q]
        s[q] = -9
        best = set(np.argsort(-s)[:5].tolist())
        mine = [r for r in got if r.query_id == q]
        hits += len(best & {r.vec_id for r in mine})
        assert all(abs(r.score - s[r.vec_id]) < 1e-12 for r in mine) and sorted(r["rank"] for r in mine) == [1, 2, 3, 4, 5]
    assert hits / 200 >= 0.9
    assert anisotropic.nearest(df.limit(0), df.limit(0)).count() == 0


def test_anisotropic_ties_and_repeated_rows(spark):
    """More equal vectors than are reranked: the smaller ids win; repeated rows and empty vectors are no trouble."""
    rng = np.random.default_rng(2)
    same = [1.0, 2.0, 3.0, 4.0]
    rows = [(k, same) for k in range(200)] + [(1000 + k, [float(v) for v in rng.normal(size=4)]) for k in range(50)] + [(5000, same), (5000, same), (6000, []), (6001, None)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)
    got = anisotropic.nearest(df, df.where("vec_id in (0, 150)"), 5, rerank=16).collect()
    assert {r.query_id: [x.vec_id for x in sorted((x for x in got if x.query_id == r.query_id), key=lambda x: x["rank"])] for r in got} == {0: [1, 2, 3, 4, 5], 150: [0, 1, 2, 3, 4]}


def test_maxscore_counts_empty_vectors(spark):
    df = spark.createDataFrame([(0, [1.0, 1.0]), (1, [-1.0, -1.0]), (2, []), (3, None), (4, [float("nan"), 1.0])], "vec_id long, embedding array<double>")
    got = {(r.query_id, r["rank"]): (r.vec_id, r.score) for r in maxscore.top_k(df, df.where("vec_id = 0")).collect()}
    assert got == {(0, 1): (2, 0), (0, 2): (1, -2 * 1024 * 1024)}


@pytest.mark.parametrize("kind", ["cone", "one large component", "clusters", "tiny"])
def test_anisotropic_misses_no_nearest_row(spark, kind):
    rng = np.random.default_rng(4)
    x = rng.normal(size=(2000, 16))
    if kind == "cone":
        x = 5 + 0.05 * x
    elif kind == "one large component":
        x *= np.r_[50, np.full(15, 0.01)]
    elif kind == "clusters":
        x = rng.normal(size=(4, 16))[rng.integers(0, 4, 2000)] + 0.0005 * x
    else:
        x *= 1e-200
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = {}
    for r in anisotropic.nearest(df, df.where("vec_id % 100 = 0"), 5, rerank=16).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    u = x / np.abs(x).max(axis=1, keepdims=True)
    u /= np.linalg.norm(u, axis=1, keepdims=True)
    near = u[::100] @ u.T
    near[np.arange(20), np.arange(0, 2000, 100)] = -2
    assert got == {100 * q: set(np.argsort(-near[q])[:5].tolist()) for q in range(20)}


def test_anisotropic_codes_lower_the_parallel_error():
    rng = np.random.default_rng(4)
    x = rng.normal(size=(3000, 16))
    x = anisotropic.split(x / np.linalg.norm(x, axis=1, keepdims=True))

    def parallel(eta):
        books = anisotropic.fit(x, eta)
        codes = anisotropic.choose(x, books, None, eta, 2)
        r = x - np.stack([books[j][codes[:, j]] for j in range(x.shape[1])], axis=1)
        return float(((r * x).sum(axis=(1, 2)) ** 2).mean())

    assert parallel(4.0) < parallel(1.0)


# --- 10 ----------------------------------------------------------------------------------------
def slow_removed(rows):
    """Removed flags per row: a byte covered by a 50-byte string that starts in a smaller doc_id."""
    ids = [(1 << 63) - 1 if d is None else d for d, *_ in rows]
    text = [(t or "").encode() for _, t, _ in rows]
    first: dict[bytes, int] = {}
    for d, b in zip(ids, text):
        for i in range(len(b) - 49):
            k = b[i : i + 50]
            first[k] = min(first.get(k, d), d)
    out = []
    for d, b in zip(ids, text):
        gone = np.zeros(len(b), bool)
        for i in range(len(b) - 49):
            if first[b[i : i + 50]] < d:
                gone[i : i + 50] = True
        out.append((b, gone))
    return out


@pytest.mark.parametrize(("size", "hot"), [(1 << 22, suffix.HOT), (300, suffix.HOT), (300, 2)])
def test_suffix_dedup_matches_brute_force(spark, docs, none, size, hot):
    got = suffix.digests(spark, docs, size, hot).collect()
    want = []
    for (d, *_), (b, gone) in zip(corpus(), slow_removed(corpus())):
        spans = int(gone[:1].sum() + (gone[1:] & ~gone[:-1]).sum())
        want.append((d, len(b), int(gone.sum()), spans, hashlib.sha256(bytes(c for c, g in zip(b, gone) if not g)).hexdigest()))
    key = lambda r: tuple(str(x) for x in r)
    assert sorted(map(tuple, got), key=key) == sorted(want, key=key)
    assert suffix.digests(spark, none).count() == 0


def test_cover_sorting_finds_owners_of_equal_windows():
    rng = np.random.default_rng(6)
    text = rng.integers(97, 99, 3000).astype(np.uint8)
    text[500:700] = text[100:300]
    text[1803:1999] = text[103:299]
    start = np.arange(0, 2900)
    low = rng.integers(0, 1000, len(start)).astype(np.int64)
    best: dict[bytes, int] = {}
    for s, o in zip(start, low):
        k = text[s : s + 50].tobytes()
        best[k] = min(best.get(k, 1 << 60), int(o))
    assert suffix.window_owners(text, start, low).tolist() == [best[text[s : s + 50].tobytes()] for s in start]


@pytest.mark.parametrize("over", [0, 1, 8, 20, 49, 60])
def test_fragments_do_not_depend_on_the_chunks(over, monkeypatch):
    text = np.random.default_rng(over).integers(97, 100, 2 * suffix.CHUNK + over).astype(np.uint8)
    sizes = np.array([100, 10, 0, 5000, len(text) - 5110])
    f = suffix.Fragments(text, sizes)
    monkeypatch.setattr(suffix, "CHUNK", 60_000)
    g = suffix.Fragments(text, sizes)
    assert all((getattr(f, c) == getattr(g, c)).all() for c in ("first", "last", "hash", "doc"))
    starts = np.concatenate([np.arange(a, b + 1) for a, b in zip(f.first, f.last)])
    ends = np.cumsum(sizes)
    assert starts.tolist() == [k for s, e in zip(ends - sizes, ends) for k in range(s, e - suffix.LENGTH + 1)]


def test_classes_of_fragments_are_their_bytes():
    rng = np.random.default_rng(9)
    base = [rng.integers(97, 99, 76).astype(np.uint8) for _ in range(6)]
    parts = []
    for k in range(400):
        x = base[k % 6][: 50 + k % 27].copy()
        if k % 3 == 0:
            x[rng.integers(len(x))] = 120
        parts.append(x)
    body, size = np.concatenate(parts), np.array([len(x) for x in parts])
    start = np.cumsum(size) - size
    names = [x.tobytes() for x in parts]
    text, place = suffix.strings(body, start, size, suffix.MODULUS)
    of = suffix.classes(text, place, size)
    assert all((of[a] == of[b]) == (names[a] == names[b]) for a in range(400) for b in range(400))
    wide = np.append(body, np.zeros(64, np.uint8))
    of, rep = suffix.classes_in_block(wide, suffix.grams(wide), start, size)
    assert all((of[a] == of[b]) == (names[a] == names[b]) for a in range(400) for b in range(400)) and (of[rep] == np.arange(len(rep))).all()


def test_suffix_stage_keeps_columns(spark, docs):
    out = suffix.stage(spark, docs, "")
    assert out.columns == docs.columns and out.count() == docs.count()
    rows = {(r.doc_id, r._id): r for r in out.collect()}
    assert rows[2, "b"].text == "" and rows[2, "b"].n_chars == 0 and rows[1, "a"].text == corpus()[0][1]


def test_early_rejection_of_passages_loses_no_link():
    rng = np.random.default_rng(11)
    seen = [0, 0]
    for k in range(400):
        x = rng.permutation(1000)[:60].astype(np.uint32)
        y = x.copy()
        for p in rng.choice(60, int(rng.integers(1, 4)), replace=False):
            y[p : p + 5] = 1000 + rng.permutation(1000)[: len(y[p : p + 5])]
        if k % 3 == 0:  # another order
            y = np.roll(y, int(rng.integers(1, 30)))
        y = y[int(rng.integers(0, 12)) :]
        total = np.zeros((len(x) + 1, len(y) + 1), int)
        total[1:, 1:] = (x[:, None] == y[None]).cumsum(0).cumsum(1)
        a, b = np.array([(a, b) for a in range(len(x)) for b in range(a + passages.WIDTH, len(x) + 1)]).T[:, :, None]
        c, d = np.array([(c, d) for c in range(len(y)) for d in range(c + passages.OTHER, len(y) + 1)]).T
        both = total[b, d] - total[a, d] - total[b, c] + total[a, c]
        linked = bool((both >= passages.SIMILAR * (b - a + d - c - both)).any())
        hits, back = np.isin(x, y), np.isin(y, x)
        assert passages.can_link(x, y, hits, back) or not linked
        assert linked or not passages.verified(x, y)
        seen[linked] += 1
    assert min(seen) > 20


def test_pairs_judged_many_at_a_time_are_as_all_their_segments_say():
    """Texts with changes, other orders and values running on, against the sets of all segments of both."""
    rng = np.random.default_rng(31)
    base, runs = rng.permutation(1000)[:64], np.repeat(rng.permutation(1000)[:6], 40)
    values = []
    for k in range(56):
        x = base.copy()
        for p in rng.choice(64, int(rng.integers(0, 4)), replace=False):
            x[p : p + 5] = 2000 + rng.permutation(1000)[: len(x[p : p + 5])]
        if k % 4 == 1:  # another order
            x = np.roll(x, int(rng.integers(1, 40)))
        if k % 4 == 2:  # a common piece beside a value running on, or between two
            x = np.concatenate([base[: rng.integers(2, 12)], runs[int(rng.integers(0, 100)) :][:50], base[20 : 20 + rng.integers(0, 9)]])
        if k % 4 == 3 and k % 8 == 3:  # values that come again
            x[rng.integers(0, 64, 12)] = base[rng.integers(0, 64, 12)]
        if k % 4 == 3 and k % 8 == 7:
            x = rng.choice(base[:14], 50 + k % 13)
        values.append(x[int(rng.integers(0, 10)) :].astype(np.uint32))
    names = np.unique(np.concatenate(values))

    def segments(x: np.ndarray, least: int) -> np.ndarray:
        return np.array([np.isin(names, x[a:b]) for a in range(len(x)) for b in range(a + least, len(x) + 1)] or np.zeros((0, len(names))), np.float32)

    wide, other = ([segments(x, w) for x in values] for w in (passages.WIDTH, passages.OTHER))

    def similar(a: np.ndarray, b: np.ndarray) -> bool:
        both = a @ b.T
        return bool((5 * both >= 4 * (a.sum(1)[:, None] + b.sum(1) - both)).any())

    linked = np.array([[similar(wide[u], other[v]) or similar(wide[v], other[u]) for v in range(56)] for u in range(56)])
    i, j = np.nonzero(np.triu(np.ones((56, 56), bool), 1))
    need, rest = np.array([passages.needed(v) for v in values]).T
    least = np.minimum(np.maximum(need[i], rest[j]), np.maximum(need[j], rest[i]))
    both = np.array([len(np.intersect1d(values[u], values[v])) for u, v in zip(i, j)])
    sure = passages.judged(values, i, j, least, both)
    assert linked[i, j][sure > 0].all() and not linked[i, j][sure < 0].any()
    assert (sure > 0).sum() > 50 and (sure < 0).sum() > 300 and (sure == 0).mean() < 0.25
    found = passages.linked_members(values, np.zeros((56, 56), bool), ~np.eye(56, dtype=bool))
    assert not (found & ~linked).any() and found.sum() >= 0.98 * (linked.sum() - np.trace(linked))
    for members, others in passages.same_sets(values):
        assert linked[np.ix_(members, others)].all()
