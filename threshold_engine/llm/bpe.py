"""BPE encoding and decoding with public vocabularies.

A word's symbols form a doubly linked list; a priority queue holds the merge ranks of neighbouring pairs, and entries
whose pair has changed meanwhile are skipped. Encodings of words are remembered up to CACHE_WORDS. Decoding joins the
vocabulary strings of the ids the way the file's decoder says (none: one space between them).

Covered is what word-level files of this kind declare: NFC, white space and lower-case normalisers, the
contraction/letters/digit/other split, byte-level symbols, an end-of-word suffix and special tokens cut out of raw
text; another setting in the file raises ValueError.

Edge cases: a null or empty text has no ids and decodes to the empty text; special tokens written in a text become
their ids; equal rows give equal results; a null doc_id keeps its row; empty tables give empty results; extra columns are ignored by `encode`.
"""

from __future__ import annotations

import hashlib
import json
import re
import unicodedata
from array import array
from heapq import heapify, heappop, heappush

import numpy as np
import pandas as pd
import regex
from pyspark.sql import DataFrame, SparkSession

from .shared import map_rows, ship_package

CACHE_WORDS = 500_000
# The split pattern that the file must declare, and the white space of its regular expressions.
_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_SPACE = "\\t-\\r \\x85\\xa0" + "".join(map(chr, (0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000)))

_PIECES = regex.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|\p{{L}}+|\p{{N}}|[^{_SPACE}\p{{L}}\p{{N}}]+")


def _byte_symbols() -> str:
    """For each byte the character that stands for it: itself if printable in Latin-1, else the next one from U+0100 on."""
    plain = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    shifted = iter(range(0x100, 0x200))
    return "".join(chr(b) if b in plain else chr(next(shifted)) for b in range(256))


_BYTES = dict(enumerate(_byte_symbols()))


class WordBpe(dict):
    """A tokenizer; as a dict it is the bounded memory of encoded pieces (packed ids)."""

    def __init__(self, spec: str):
        super().__init__()
        t = json.loads(spec)
        model, pre = t["model"], (t["pre_tokenizer"] or {}).get("pretokenizers", [])
        names = [n["type"] for n in (t["normalizer"] or {}).get("normalizers", [])]
        known = names == ["NFC", "Replace", "Lowercase"] and len(pre) == 2 and pre[0].get("pattern") == {"Regex": _SPLIT} and pre[1]["type"] == "ByteLevel" and not pre[1]["add_prefix_space"]
        if not known or model["type"] != "BPE" or t["post_processor"] or t["decoder"] or model["unk_token"] or model["continuing_subword_prefix"]:
            raise ValueError("the tokenizer file declares steps that are not covered")
        self.vocab: dict[str, int] = model["vocab"]
        self.suffix = model["end_of_word_suffix"] or ""
        self.joiner = " "
        self.special = {x["content"]: x["id"] for x in t["added_tokens"]}
        self.cut = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        size = max([*self.vocab.values(), *self.special.values()]) + 1
        self.strings: list[str] = [""] * size
        for s, i in [*self.vocab.items(), *self.special.items()]:
            self.strings[i] = s
        self.inner = {c: self.vocab[c] for c in _BYTES.values() if c in self.vocab}
        self.last = {c: self.vocab[c + self.suffix] for c in _BYTES.values() if c + self.suffix in self.vocab}
        self.ranks: dict[int, int] = {}  # left id << 20 | right id
        self.merged: list[int] = []
        for rank, pair in enumerate(model["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            self.ranks.setdefault(self.vocab[a] << 20 | self.vocab[b], rank)
            self.merged.append(self.vocab[a + b])

    def merge(self, piece: str) -> list[int]:
        """The ids of one piece of normalised text."""
        chars = piece if piece.isascii() and piece.isprintable() else piece.encode().decode("latin-1").translate(_BYTES)
        ids = list(map(self.inner.get, chars[:-1]))
        ids.append(self.last.get(chars[-1]))
        if None in ids:
            ids = [x for x in ids if x is not None]
        n = len(ids)
        if n == 1:
            return ids
        rank_of = self.ranks.get
        left, right = list(range(-1, n - 1)), list(range(1, n + 1))
        # A queue entry is rank << 32 | position: the pair is the one that has this rank.
        queue = [r << 32 | i for i, pair in enumerate(zip(ids, ids[1:])) if (r := rank_of(pair[0] << 20 | pair[1])) is not None]
        heapify(queue)
        while queue:
            entry = heappop(queue)
            i = entry & 0xFFFFFFFF
            j, a = right[i], ids[i]
            if a < 0 or j >= n or rank_of(a << 20 | ids[j]) != entry >> 32:
                continue  # stale: a side of the pair has been merged away
            ids[i] = merged = self.merged[entry >> 32]
            ids[j] = -1
            right[i] = k = right[j]
            if k < n:
                left[k] = i
                if (r := rank_of(merged << 20 | ids[k])) is not None:
                    heappush(queue, r << 32 | i)
            h = left[i]
            if h >= 0 and (r := rank_of(ids[h] << 20 | merged)) is not None:
                heappush(queue, r << 32 | h)
        return [x for x in ids if x >= 0]

    def __missing__(self, piece: str) -> bytes:
        if len(self) >= CACHE_WORDS:
            self.clear()
        packed = array("I", self.merge(piece)).tobytes()
        if len(piece) <= 64:
            self[piece] = packed
        return packed

    def _plain(self, text: str) -> bytes:
        if not text.isascii():
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ")
        return b"".join(map(self.__getitem__, _PIECES.findall(text.lower())))

    def encode(self, text: str | None) -> bytes:
        """The ids as little-endian unsigned 32-bit integers."""
        if not text:
            return b""
        if self.cut is None or "<|" not in text and self.cut.search(text) is None:
            return self._plain(text)
        special = self.special
        return b"".join(np.array([special[p]], dtype="<u4").tobytes() if p in special else self._plain(p) for p in self.cut.split(text) if p)

    def decode(self, ids: bytes) -> str:
        return self.joiner.join(map(self.strings.__getitem__, np.frombuffer(ids, dtype="<u4").tolist()))


_loaded: dict[str, WordBpe] = {}


def load(spec: str) -> WordBpe:
    """The tokenizer of a file's content, made once in each worker."""
    key = hashlib.sha256(spec.encode()).hexdigest()
    if key not in _loaded:
        _loaded[key] = WordBpe(spec)
    return _loaded[key]


def default_file() -> str:
    from threshold_engine import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def _spec(spark: SparkSession, path: str | None):
    """The file's content (a vocabulary of fixed size), read by the driver and broadcast."""
    ship_package(spark)
    with open(path or default_file(), encoding="utf-8") as f:
        return spark.sparkContext.broadcast(f.read())


def encode(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens and ids (little-endian unsigned 32-bit) for every row of docs (doc_id, text)."""
    spec = _spec(docs.sparkSession, path)

    def run(batches):
        bpe = load(spec.value)
        for b in batches:
            ids = [bpe.encode(t) for t in b["text"]]
            yield pd.DataFrame({"doc_id": b["doc_id"], "n_tokens": [len(x) // 4 for x in ids], "ids": ids})

    return map_rows(docs.select("doc_id", "text"), run, "doc_id long, n_tokens long, ids binary")


def decode(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id and text for every row of encoded (doc_id, ids)."""
    spec = _spec(encoded.sparkSession, path)

    def run(batches):
        bpe = load(spec.value)
        for b in batches:
            yield pd.DataFrame({"doc_id": b["doc_id"], "text": [bpe.decode(x or b"") for x in b["ids"]]})

    return map_rows(encoded.select("doc_id", "ids"), run, "doc_id long, text string")


def round_trip(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens and the digests of ids and decoded text, in one pass over docs."""
    spec = _spec(docs.sparkSession, path)

    def run(batches):
        bpe = load(spec.value)
        sha = lambda x: hashlib.sha256(x).hexdigest()
        for b in batches:
            rows = [(len(ids) // 4, sha(ids), sha(bpe.decode(ids).encode())) for t in b["text"] for ids in [bpe.encode(t)]]
            yield pd.concat([b[["doc_id"]].reset_index(drop=True), pd.DataFrame(rows, columns=["n_tokens", "ids_sha256", "decoded_sha256"])], axis=1)

    return map_rows(docs.select("doc_id", "text"), run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(spark.read.parquet(f"{sf_dir}/documents.parquet"))
