"""Byte-pair encoding and decoding with a public vocabulary file, in batched numpy merge rounds.

The file is the JSON of the tokenizers library: a normaliser of NFC, white-space collapse and lower
case; a split into words by a pattern; the byte alphabet; merges; a suffix that marks a word's end.
Only such files are taken; another layout raises an error.

Words are encoded once per task.  The symbols of all new words lie in one flat array.  A round finds the
rank of every neighbouring pair by binary search over the sorted pair keys, takes the lowest rank in
each word, merges its places from left to right, and closes the gaps; words without a known pair leave.
A merge can only make pairs of a higher rank (checked when the file is read), so merging every place of
the lowest pair at once gives what one-by-one merging gives.

Special tokens are found in the raw text first, before normalising, as the library does.
Edge cases: null and empty texts give no tokens and an empty decoding; texts of any length are encoded
whole; rows may repeat; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import json
import re
import sys
import unicodedata
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from simspark.llm._io import column

#: Words that a task remembers; when there are more, it starts afresh.
CACHE_WORDS = 100_000


def default_path() -> str:
    from simspark import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def _byte_letters() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: itself, or the next free code from 256."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


@lru_cache(maxsize=1)
def _classes() -> dict[str, np.ndarray]:
    """Code points of the pattern classes, as (from, to) rows."""
    codes = "".join(chr(c) if not 0xD800 <= c < 0xE000 else "\0" for c in range(sys.maxunicode + 1))
    return {name: np.array([(m.start(), m.end() - 1) for m in regex.finditer(f"{name}+", codes)]) for name in (r"\p{L}", r"\p{N}", r"\s")}


def _compiled(pattern: str, most: int) -> re.Pattern:
    """The pattern for the standard matcher, which is faster; right for texts without code points over ``most``."""
    for name, ranges in _classes().items():
        pattern = pattern.replace(name, "".join(f"\\U{x:08x}-\\U{min(y, most):08x}" for x, y in ranges.tolist() if x <= most))
    return re.compile(pattern)


def _fits(text: str, code: str) -> bool:
    try:
        text.encode(code)
    except UnicodeEncodeError:
        return False
    return True


class WordBpe:
    """Encoder and decoder of one vocabulary file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model, pre = spec["model"], spec["pre_tokenizer"]["pretokenizers"]
        kinds = [x["type"] for x in spec["normalizer"]["normalizers"]], [x["type"] for x in pre]
        if kinds != (["NFC", "Replace", "Lowercase"], ["Split", "ByteLevel"]) or spec["decoder"] or model["type"] != "BPE":
            raise ValueError(f"{path}: not a word-level BPE file of the expected layout")
        vocab, suffix = model["vocab"], model["end_of_word_suffix"]
        if spec["normalizer"]["normalizers"][1]["pattern"] != {"Regex": "\\s+"} or "[^\\s" not in pre[0]["pattern"]["Regex"]:
            raise ValueError(f"{path}: white space is not what parts words")
        # no word holds white space, so collapsing it changes nothing
        self.words = [_compiled(pre[0]["pattern"]["Regex"], most) for most in (0xFF, 0xFFFF, sys.maxunicode)]
        self.special = {x["content"]: x["id"] for x in spec["added_tokens"]}
        self.cut = re.compile("|".join(f"({re.escape(x)})" for x in sorted(self.special, key=len, reverse=True))) if self.special else None
        size = max([*vocab.values(), *self.special.values()]) + 1
        self.names = [""] * size
        for k, v in [*vocab.items(), *self.special.items()]:
            self.names[v] = k
        letters = _byte_letters()
        self.inner = np.array([vocab[c] for c in letters], np.int64)
        self.final = np.array([vocab[c + suffix] for c in letters], np.int64)
        self.size = size
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        left, right = (np.array([vocab[m[i]] for m in merges], np.int64) for i in (0, 1))
        made = np.array([vocab[a + b] for a, b in merges], np.int64)
        born = np.full(size, -1, np.int64)
        np.maximum.at(born, made, -1)
        order = np.arange(len(merges))
        first = np.full(size, len(merges), np.int64)
        np.minimum.at(first, made, order)
        first[np.setdiff1d(np.concatenate([left, right]), made)] = -1
        if (np.maximum(first[left], first[right]) >= order).any():
            raise ValueError(f"{path}: a merge precedes the making of its parts")
        keys = left * size + right
        by = np.lexsort((order, keys))
        keep = np.r_[True, np.diff(keys[by]) > 0]
        self.keys, self.rank, self.made = keys[by][keep], order[by][keep], made[by][keep]
        self._none = len(merges)
        self.ids: dict[str, bytes] = {}
        self.shown: dict[str, str] = {}

    def _pair_ranks(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        key = left * self.size + right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.rank[at], self._none), at

    def merge_words(self, words: list[str]) -> list[np.ndarray]:
        """Token ids of each word (none empty)."""
        raw = [w.encode() for w in words]
        sizes = np.array([len(b) for b in raw], np.int64)
        buf = np.frombuffer(b"".join(raw), np.uint8)
        sym, word = self.inner[buf], np.repeat(np.arange(len(words)), sizes)
        ends = np.cumsum(sizes) - 1
        sym[ends] = self.final[buf[ends]]
        out: list[np.ndarray] = [None] * len(words)  # type: ignore[list-item]
        while len(sym):
            heads = np.flatnonzero(np.r_[True, word[1:] != word[:-1]])
            rank = np.full(len(sym), self._none, np.int64)
            place = np.zeros(len(sym), np.int64)
            rank[:-1], place[:-1] = self._pair_ranks(sym[:-1], sym[1:])
            rank[np.append(heads[1:], len(sym)) - 1] = self._none
            low = np.minimum.reduceat(rank, heads)
            lens = np.diff(np.append(heads, len(sym)))
            done = low == self._none
            if done.any():
                for k in np.flatnonzero(done):
                    out[word[heads[k]]] = sym[heads[k] : heads[k] + lens[k]]
            lows = np.repeat(low, lens)
            hit = (rank == lows) & (lows < self._none)
            at = np.flatnonzero(hit)
            if len(at):  # in a run of overlapping places every other one, from the left
                run = np.r_[True, np.diff(at) != 1]
                start = np.maximum.accumulate(np.where(run, np.arange(len(at)), 0))
                at = at[(np.arange(len(at)) - start) % 2 == 0]
            sym[at] = self.made[place[at]]
            keep = np.repeat(~done, lens)
            keep[at + 1] = False
            sym, word = sym[keep], word[keep]
        return out

    def _learn(self, fresh: list[str]) -> None:
        for i in range(0, len(fresh), 50_000):
            part = fresh[i : i + 50_000]
            for w, ids in zip(part, self.merge_words(part), strict=True):
                self.ids[w] = ids.astype("<u4").tobytes()
                self.shown[w] = " ".join(map(self.names.__getitem__, ids.tolist()))

    def pieces(self, text: str) -> list[str]:
        """Words of a text; special tokens stand as themselves behind a NUL, which no word can hold beside them."""
        if self.cut is None or "<|" not in text:
            return self._split(text)
        out: list[str] = []
        for part in self.cut.split(text):
            if part in self.special:
                out.append("\0" + part)
            elif part:
                out += self._split(part)
        return out

    def _split(self, text: str) -> list[str]:
        if not text.isascii():
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ")
        text = text.lower()
        words = self.words[0 if text.isascii() or _fits(text, "latin-1") else 1 if len(text.encode("utf-16-le")) == 2 * len(text) else 2]
        return words.findall(text)

    def encode(self, texts: list[str | None]) -> list[tuple[bytes, int, str]]:
        """(ids as little-endian 32-bit integers, number of ids, decoded text) of each text."""
        if len(self.ids) > CACHE_WORDS:
            self.ids.clear()
            self.shown.clear()
        for k, v in self.special.items():
            self.ids["\0" + k], self.shown["\0" + k] = v.to_bytes(4, "little"), k
        split = [self.pieces(t) if t else [] for t in texts]
        fresh: set[str] = set().union(*split)
        self._learn(list(fresh - self.ids.keys()))
        ids, shown = self.ids.__getitem__, self.shown.__getitem__
        coded = [b"".join(map(ids, s)) for s in split]
        return [(b, len(b) // 4, " ".join(map(shown, s))) for b, s in zip(coded, split, strict=True)]

    def decode(self, ids: np.ndarray) -> str:
        """Token names with single spaces between, as the library decodes a file without a decoder."""
        return " ".join(self.names[i] for i in ids.tolist())


@lru_cache(maxsize=2)
def coder(path: str) -> WordBpe:
    return WordBpe(path)


def _run(docs: DataFrame, path: str, kind: str, names: list[str], row) -> DataFrame:
    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from simspark.llm import textbytes as T

        code = coder(path)
        for batch in it:
            for a, b, part in T.slices(column(batch, "text")):
                made = [row(x) for x in code.encode(part.to_pylist())]
                yield pa.RecordBatch.from_arrays([column(batch, "doc_id").slice(a, b - a), *(pa.array(x) for x in zip(*made, strict=True))], names=["doc_id", *names])

    src = docs.select("doc_id", F.col("text").cast("string").alias("text"))
    return src.mapInArrow(run, f"doc_id {src.schema['doc_id'].dataType.simpleString()}, {kind}")


def encode(docs: DataFrame, path: str | None = None) -> DataFrame:
    """(doc_id, ids array<int>) of every text."""
    return _run(docs, path or default_path(), "ids array<int>", ["ids"], lambda x: (np.frombuffer(x[0], "<u4").astype(np.int32),))


def decode(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """(doc_id, text) from (doc_id, ids)."""
    path = path or default_path()

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code = coder(path)
        for batch in it:
            texts = [code.decode(np.asarray(x or [], np.int64)) for x in column(batch, "ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([column(batch, "doc_id"), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, f"doc_id {encoded.schema['doc_id'].dataType.simpleString()}, text string")


def as_query(docs: DataFrame, path: str | None = None) -> DataFrame:
    """The digest columns of the registered query: encoding and decoding in one pass."""
    sha = lambda b: hashlib.sha256(b).hexdigest()
    return _run(docs, path or default_path(), "n_tokens bigint, ids_sha256 string, decoded_sha256 string", ["n_tokens", "ids_sha256", "decoded_sha256"], lambda x: (x[1], sha(x[0]), sha(x[2].encode())))
