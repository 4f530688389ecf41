"""Byte-pair encoding and decoding with a priority queue over a doubly linked symbol list.

``merge_word`` keeps the symbols of one word in arrays with links to the left and right neighbour. A
heap holds (merge rank, position) of adjacent pairs; an entry whose pair has changed since it was
pushed is stale and skipped. Decoding looks ids up in the vocabulary and joins the strings.

``WordBPE`` reads a tokenizer file whose vocabulary ends words with a suffix: special strings are cut
out first, then the text is composed (NFC), white space becomes blanks, letters are lowered one by
one, and a pattern takes words; bytes become the printable letters of byte-level vocabularies. The
work is cached per blank-separated chunk and per word, both bounded, since each is encoded
independently of its neighbours.

A null or empty text has no token. Rows are independent: ties, repeated rows and empty tables need
no rule, and very long texts are handled chunk by chunk.
"""

from __future__ import annotations

import functools
import hashlib
import heapq
import json
import unicodedata

import pandas as pd
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .textkit import Frames, read, small_batches

CACHE = 250_000


@functools.cache
def byte_letters() -> dict[int, str]:
    """The printable letter of each byte: itself if it prints in Latin-1, else the next code point from 256 on."""
    plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
    rest = iter(range(256, 512))
    return {b: chr(b) if b in set(plain) else chr(next(rest)) for b in range(256)}


def merge_word(ids: list[int], ranks: dict[int, int], made: list[int]) -> list[int]:
    """The symbols of a word after all merges, lowest rank first and leftmost among equals.

    ``ranks`` has the rank of a pair at ``left << 20 | right``; ``made`` the symbol that a rank's merge makes.
    """
    n = len(ids)
    if n < 2:
        return ids
    get, push, pop = ranks.get, heapq.heappush, heapq.heappop
    now = [get(x << 20 | y) for x, y in zip(ids, ids[1:], strict=False)]
    shift = 24 if n < 1 << 24 else n.bit_length()
    place = (1 << shift) - 1
    heap = [r << shift | i for i, r in enumerate(now) if r is not None]
    if not heap:
        return ids
    now.append(None)
    ids.append(-1)
    left, right = list(range(-1, n)), list(range(1, n + 2))
    heapq.heapify(heap)
    while heap:
        entry = pop(heap)
        i, r = entry & place, entry >> shift
        if now[i] != r:
            continue
        j = right[i]
        ids[i] = new = made[r]
        ids[j] = -1
        now[j] = None
        right[i] = k = right[j]
        left[k] = i
        now[i] = r = get(new << 20 | ids[k]) if k < n else None
        if r is not None:
            push(heap, r << shift | i)
        h = left[i]
        if h >= 0:
            now[h] = r = get(ids[h] << 20 | new)
            if r is not None:
                push(heap, r << shift | h)
    return [x for x in ids if x >= 0]


class WordBPE:
    """Encoder and decoder of a word-suffix BPE file."""

    def __init__(self, path: str, cache: int = CACHE):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        vocab: dict[str, int] = model["vocab"]
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        self.ranks = {vocab[x] << 20 | vocab[y]: i for i, (x, y) in enumerate(merges)}
        self.made = [vocab[x + y] for x, y in merges]
        suffix = model.get("end_of_word_suffix") or ""
        self.inner = [vocab[byte_letters()[b]] for b in range(256)]
        self.final = [vocab[byte_letters()[b] + suffix] for b in range(256)]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.strings = {i: s for s, i in {**vocab, **self.special}.items()}
        self.words = regex.compile(spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"])
        self.cut = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")")
        self.space = regex.compile(r"\s+")
        self.cache = cache
        self.known: dict[str, tuple[int, str, str]] = {}
        self.older: dict[str, tuple[int, str, str]] = {}

    def word(self, w: str) -> list[int]:
        """Ids of one pre-token that is already lowered and composed."""
        raw = w.encode("utf-8", "surrogatepass")
        ids = [self.inner[b] for b in raw]
        ids[-1] = self.final[raw[-1]]
        return merge_word(ids, self.ranks, self.made)

    def pieces(self, text: str):
        """Pre-tokens of a text, lowered and composed, and the ids of special strings."""
        for piece in self.cut.split(text) if "<|" in text else (text,):
            if piece in self.special:
                yield self.special[piece]
            else:
                yield from self.words.findall(lowered(self.space.sub(" ", unicodedata.normalize("NFC", piece))))

    def encode(self, text: str) -> list[int]:
        """Ids of a text."""
        return [i for p in self.pieces(text) for i in ((p,) if isinstance(p, int) else self.word(p))]

    def decode(self, ids: list[int]) -> str:
        """The vocabulary strings of ids, with blanks between, as files without a decoder are read."""
        return " ".join([self.strings[i] for i in ids if i in self.strings])

    def keep(self, c: str, got: tuple[int, str, str]) -> tuple[int, str, str]:
        """Caches an entry; a full generation becomes the older one, from which entries still in use come back."""
        if len(self.known) >= self.cache:
            self.older, self.known = self.known, {}
        self.known[c] = got
        return got

    def cached(self, w: str) -> tuple[int, str, str]:
        got = self.known.get(w)
        if got is None:
            got = self.keep(w, self.older.get(w) or self.entry(self.word(w)))
        return got

    def entry(self, ids: list[int]) -> tuple[int, str, str]:
        return len(ids), " ".join(map(str, ids)), self.decode(ids)

    def chunk(self, c: str) -> tuple[int, str, str]:
        """Number of ids of a chunk, the ids joined by blanks, and the chunk decoded from its ids."""
        if (got := self.older.get(c)) is not None:
            return self.keep(c, got)
        w = lowered(c if c.isascii() else unicodedata.normalize("NFC", c))
        if w.isalpha():
            return self.cached(w)
        parts = []
        for p in self.pieces(c):
            parts.append((1, str(p), self.strings[p]) if isinstance(p, int) else self.cached(p))
        got = (sum(x[0] for x in parts), " ".join([x[1] for x in parts]), " ".join([x[2] for x in parts]))
        return self.keep(c, got) if len(c) < 64 else got

    def digest(self, text: str) -> tuple[int, str, str]:
        """Number of ids, SHA-256 of the ids and of the decoded text. Blanks and newlines end words, so chunks are independent."""
        chunk = self.chunk
        parts = [got for c in text.replace("\n", " ").split(" ") if c and (got := self.known.get(c) or chunk(c))[0]]
        ids, back = " ".join([p[1] for p in parts]), " ".join([p[2] for p in parts])
        return sum([p[0] for p in parts]), hashlib.sha256(ids.encode()).hexdigest(), hashlib.sha256(back.encode("utf-8", "surrogatepass")).hexdigest()


def lowered(text: str) -> str:
    """Each letter lowered by itself, so a sigma at a word's end is not special."""
    return text.lower() if text.isascii() else text.replace("Σ", "σ").lower()


@functools.cache
def tokenizer(path: str) -> WordBPE:
    """One encoder a Python worker and file."""
    return WordBPE(path)


def digests(path: str):
    def run(batches: Frames) -> Frames:
        bpe = tokenizer(path)
        for b in batches:
            rows = [bpe.digest(t if isinstance(t, str) else "") for t in b["text"]]
            yield pd.DataFrame(rows, columns=["n_tokens", "ids_sha256", "decoded_sha256"]).assign(doc_id=b["doc_id"].to_numpy())[["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]]

    return run


def encode_column(docs: DataFrame, path: str) -> DataFrame:
    """``docs`` (doc_id, text) as doc_id, ids, decoded."""

    def run(batches: Frames) -> Frames:
        bpe = tokenizer(path)
        for b in batches:
            ids = [bpe.encode(t if isinstance(t, str) else "") for t in b["text"]]
            yield pd.DataFrame({"doc_id": b["doc_id"], "ids": ids, "decoded": [bpe.decode(i) for i in ids]})

    small_batches(docs.sparkSession)
    return docs.select("doc_id", "text").mapInPandas(run, "doc_id bigint, ids array<int>, decoded string")


def query(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    from clickbasin import _tokenizer_assets

    small_batches(spark)
    run = digests(path or _tokenizer_assets.path("word_bpe_49k.json"))
    return read(spark, sf_dir, "documents").select("doc_id", "text").mapInPandas(run, "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string")
