"""Whole-text tokenisation with a public tokenizer file, cached by pre-token.

The tokenizer lower-cases a text, cuts it into pre-tokens by a pattern and merges bytes within each
pre-token alone; the last id of a pre-token is one of those whose vocabulary entry ends in ``</w>``.
So a task encodes each different pre-token once, many at a time in one call, and copies ids
afterwards. Texts outside the range where this is certain (characters beyond Latin-1, control
characters, special-token strings) go to the tokenizer whole. Speed changes, ids do not. Beyond
``CACHE`` entries only those of the current batch stay, so memory is bounded.
"""

from __future__ import annotations

import contextlib
import ctypes
import gc
import json
import os

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex

END = 1
CACHE = 700_000
MARK = "</w>"
CLOSE = " \x02"  # a chunk of its own behind each text, standing for END
#: fixed value: the tokenizer file's own pre-token pattern
PATTERN = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
_LOADED: dict[str, "Encoder"] = {}


def default_path() -> str:
    from blockinv import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def pre_tokens(chunk: str) -> list[str]:
    """Pre-tokens of a lower-case chunk; letters alone, or before one sign, need no pattern."""
    if chunk.isalpha():
        return [chunk]
    if chunk[-1:] in ".,;:!?|" and chunk[:-1].isalpha():
        return [chunk[:-1], chunk[-1]]
    return PATTERN.findall(chunk)


class Encoder:
    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.path, self.kind, self.own = path, Tokenizer, None
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocabulary = spec["model"]["vocab"]
        self.size = max([*vocabulary.values(), *(t["id"] for t in spec["added_tokens"])]) + 1
        self.last = np.zeros(self.size, bool)
        self.last[[i for t, i in vocabulary.items() if t.endswith(MARK)]] = True
        steps = (spec.get("pre_tokenizer") or {}).get("pretokenizers", [])
        self.fast = bool(steps) and steps[0].get("pattern", {}).get("Regex") == PATTERN.pattern
        self.bare = None
        if self.fast:  # the same merges for pre-tokens that are already normalised, one space apart
            spec["normalizer"] = None
            steps[0] = {"type": "WhitespaceSplit"}
            self.bare = Tokenizer.from_str(json.dumps(spec))
        self.known: dict[str, bytes] = {}

    @property
    def tokenizer(self):
        """The tokenizer as the file says, loaded when a text needs it."""
        if self.own is None:
            self.own = self.kind.from_file(self.path)
        return self.own

    def whole(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def learn(self, fresh: list[str]) -> None:
        for k in range(0, len(fresh), 4096):
            part = fresh[k : k + 4096]
            ids = np.array(self.bare.encode_batch_fast([" ".join(part)], add_special_tokens=False)[0].ids, "<u4")
            cuts = ((np.flatnonzero(self.last[ids]) + 1) * 4).tolist()
            if len(cuts) != len(part):
                self.known.update((p, self.whole(p)) for p in part)
                continue
            body = ids.tobytes()
            self.known.update(zip(part, [body[a:b] for a, b in zip([0, *cuts], cuts)]))

    def prepared(self, text: str) -> str | None:
        """Lower-cased text with single-character spaces if it is safe to cut, else None."""
        text = text.replace("\n", " ").replace("\t", " ").replace("\r", " ")
        if not self.fast or not text.isprintable() or "<|" in text:
            return None
        if not text.isascii():
            try:
                text.encode("latin-1")
            except UnicodeEncodeError:
                return None
        return text.lower() + CLOSE

    def chunks(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids, edges of the texts in them) of prepared texts: each different chunk is looked up once."""
        lists = pc.split_pattern(pa.array(texts, pa.large_string()), " ")
        coded = lists.flatten().dictionary_encode()
        different, at = coded.dictionary.to_numpy(zero_copy_only=False).tolist(), coded.indices.to_numpy()
        known = self.known
        if len(known) > CACHE:  # keep what this batch needs
            known = self.known = {c: known[c] for c in different if c in known}
        known[""] = b""
        known[CLOSE[1:]] = np.array([END], "<u4").tobytes()
        parts = {c: pre_tokens(c) for c in different if c not in known}
        self.learn(list({p for ps in parts.values() for p in ps}.difference(known)))
        get = known.__getitem__
        known.update([(c, b"".join(map(get, ps))) for c, ps in parts.items() if len(ps) != 1])
        bodies = list(map(get, different))
        size = np.fromiter(map(len, bodies), np.int64, len(bodies)) // 4
        start = np.cumsum(size) - size
        pool = np.frombuffer(b"".join(bodies), "<u4")
        n = size[at]
        after = np.cumsum(n)
        ids = pool[np.repeat(start[at] - after + n, n) + np.arange(int(after[-1]) if len(after) else 0)]
        edges = np.concatenate([[0], after])[lists.offsets.to_numpy()]
        return ids, edges

    def encode(self, texts: list[str | None]) -> list[np.ndarray]:
        """uint32 ids of each text, END appended; null counts as empty."""
        ready = [self.prepared(t or "") for t in texts]
        safe = [t for t in ready if t is not None]
        ids, edges = self.chunks(safe)
        cut = iter(zip(edges[:-1].tolist(), edges[1:].tolist()))
        end = np.array([END], "<u4").tobytes()
        return [np.frombuffer(self.whole(t or "") + end, "<u4") if r is None else ids[slice(*next(cut))] for t, r in zip(texts, ready)]


def encoder(path: str) -> Encoder:
    """One encoder per Python worker and file."""
    if path not in _LOADED:
        _LOADED[path] = Encoder(path)
    return _LOADED[path]


def forget() -> None:
    """Drop encoders and their caches: workers are reused, and other operators need the memory."""
    if _LOADED:
        _LOADED.clear()
        give_back()


def give_back() -> None:
    """Give the pages of freed memory back to the system where the C library can."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def pieces(texts: list[str | None], most_chars: int = 4_000_000):
    """Slices of ``texts`` of bounded characters, so that one batch of long texts is not held at once."""
    start = size = 0
    for k, t in enumerate(texts):
        size += len(t or "")
        if size > most_chars:
            yield start, k + 1
            start, size = k + 1, 0
    if start < len(texts):
        yield start, len(texts)
