"""Language-model scoring from a log-frequency Bloom filter of quantised n-gram counts.

Counts of words and word pairs of all training texts are gathered by hash, quantised to the levels
of CODEBOOK, and each n-gram enters a Bloom filter once a level up to its own. A count is read back
by probing level after level until one misses. The filter is made in segments by hash of about
SEGMENT_BYTES of text each, one after the other from the sorted counts, with BITS bits an entry. An
entry sets PROBES bits of one 64-bit word, so a probe reads one word.

A token's probability is w * c(v, t) / c(v) + (1 - w) * (c(t) + 1) / (N + V + 1), where v is the word
before it. The weight w depends on the size of c(v) and maximises, on a grid, the probability that
the pairs of all training texts have when each occurrence is left out of its own counts.

Texts are probed once: what is written has the levels of their n-grams, two bytes a token, from which
weights and scores are computed. What is broadcast has a bound: a filter of MAX_FILTER bytes, or a
sixteenth of an executor's memory if that is more, and at most HEAD frequent words. The driver passes
a filter on in pieces of PIECE bytes and holds no more than one itself. A larger filter goes out
in groups of segments, one pass over the texts a group, and each pass fills in the levels of the
n-grams that fall in it. The base score is exact: frequent words are looked up in the broadcast head,
all other words are joined with their counts.

Null and empty texts are one end token. Rows that repeat a doc_id are texts of their own; a null
doc_id is never held out. Without any training text N and V are 0 and every token has probability 1
in the base score as in the formula. An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .textkit import Frames, kept, mix, read, remainder, signed, small_batches, word_hashes, words

BITS, PROBES, MAX_FILTER, PIECE, HEAD, SEGMENT_BYTES, FLUSH = 9, 5, 96 << 20, 8 << 20, 1 << 17, 4 << 20, 2_000_000
#: The two lowest bits of a hash are the kind of n-gram: word or end 0, pair 1, start 2.
KIND = np.uint64(3)
END, START = np.uint64(0x5851F42D4C957F2C), np.uint64(0x14057B7EF767814E)
GRID = np.round(np.concatenate([[0.0, 0.002, 0.01, 0.03], np.arange(0.06, 0.96, 0.06)]), 3)
BINS = 26


def _codebook(ratio: float = 1.25, most: float = 1e13) -> np.ndarray:
    """Least counts of the levels: every small integer, then steps of ``ratio``."""
    out = [1]
    while out[-1] < most:
        out.append(max(out[-1] + 1, int(out[-1] * ratio)))
    return np.array(out, np.int64)


CODEBOOK = _codebook()
#: What a level stands for; level 0 is an n-gram that was not seen.
VALUES = np.concatenate([[0.0], (CODEBOOK[:-1] + CODEBOOK[1:] - 1) / 2.0, [float(CODEBOOK[-1])]])


def levels_of(counts: np.ndarray) -> np.ndarray:
    return np.searchsorted(CODEBOOK, counts, side="right")


def tokens(text: str | None) -> np.ndarray:
    """Hashes of a text's words and its end."""
    return np.append(word_hashes(words(text)) & ~KIND, END)


def pair_hash(before: np.ndarray, token: np.ndarray) -> np.ndarray:
    return mix(mix(before) + token * np.uint64(0x9E3779B97F4A7C15)) & ~KIND | np.uint64(1)


def joined(texts: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Tokens of all texts, the token before each (START at a text's start), and the lengths."""
    per = [tokens(t if isinstance(t, str) else None) for t in texts]
    n = np.array([len(p) for p in per], np.int64)
    tok = np.concatenate(per) if per else np.zeros(0, np.uint64)
    before = np.empty_like(tok)
    before[1:] = tok[:-1]
    before[np.cumsum(n) - n] = START
    return tok, before, n


def count_grams(batches: Frames) -> Frames:
    """g, n: counts of a part of the texts, merged up to FLUSH n-grams."""
    held: list[np.ndarray] = []
    starts = size = 0

    def flush() -> pd.DataFrame:
        g, n = np.unique(np.concatenate(held), return_counts=True)
        held.clear()
        return pd.DataFrame({"g": signed(g), "n": n})

    for b in batches:
        tok, before, n = joined(list(b["text"]))
        held += [tok, pair_hash(before, tok)]
        starts += len(n)
        size += 2 * len(tok)
        if size >= FLUSH:
            yield flush()
            size = 0
    if size:
        yield flush()
    if starts:
        yield pd.DataFrame({"g": signed(np.array([START])), "n": [starts]})


_RNG = np.random.default_rng(20250117)
#: Words with PROBES bits set; an entry's is chosen by its hash.
MASKS = np.array([np.bitwise_or.reduce(np.uint64(1) << _RNG.choice(64, PROBES, replace=False).astype(np.uint64)) for _ in range(4096)], np.uint64)


def segment_of(grams: np.ndarray, parts: int) -> np.ndarray:
    return np.mod(signed(grams) >> 2, parts)


def place(grams: np.ndarray, level, size) -> tuple[np.ndarray, np.ndarray]:
    """The word, of ``size``, and the bits in it of each (n-gram, level)."""
    with np.errstate(over="ignore"):
        h = mix(grams + np.uint64(0x632BE59BD9B4E019) * level)
    return ((h >> np.uint64(32)) * size >> np.uint64(32)).astype(np.int64), MASKS[(h & np.uint64(4095)).astype(np.int64)]


def filter_words(grams: np.ndarray, levels: np.ndarray) -> np.ndarray:
    """The words of a segment that holds each n-gram once a level up to its own."""
    entries = int(levels.sum())
    own = np.zeros(max(2, -(-entries * BITS // 64)), np.uint64)
    level = np.arange(entries) - np.repeat(np.cumsum(levels) - levels, levels) + 1
    np.bitwise_or.at(own, *place(np.repeat(grams, levels), level.astype(np.uint64), np.uint64(len(own))))
    return own


def build_segments(batches: Frames) -> Frames:
    """seg, bits, and the words of each segment with their counts (u, c). Rows come sorted by segment; one segment at a time is held."""

    def made(seg: int, parts: list[pd.DataFrame]) -> pd.DataFrame:
        g, n = (np.concatenate([p[c].to_numpy(np.int64) for p in parts]) for c in ("g", "n"))
        word = g & 3 == 0
        return pd.DataFrame({"seg": [seg], "bits": [filter_words(g.view(np.uint64), levels_of(n)).tobytes()], "u": [g[word]], "c": [n[word]]})

    own, held = None, []
    for b in batches:
        for seg, rows in b.groupby("seg", sort=True):
            if seg != own and held:
                yield made(own, held)
                held = []
            own = seg
            held.append(rows)
    if held:
        yield made(own, held)


class Filter:
    """Some of a filter's ``parts`` segments, laid end to end."""

    def __init__(self, segments: dict[int, bytes], parts: int):
        self.parts, self.words = parts, np.frombuffer(b"".join(segments.values()), np.uint64)
        self.size, self.begin = np.zeros(parts, np.uint64), np.zeros(parts, np.int64)
        at = 0
        for seg, own in segments.items():
            self.size[seg], self.begin[seg] = len(own) // 8, at
            at += len(own) // 8

    def fill(self, grams: np.ndarray, levels: np.ndarray) -> None:
        """Sets the levels of those n-grams whose segments are here: probes go on until one misses."""
        seg = segment_of(grams, self.parts)
        live = np.flatnonzero(self.size[seg] > 0)
        levels[live] = 0
        g, size, begin = grams[live], self.size[seg[live]], self.begin[seg[live]]
        for level in range(1, len(CODEBOOK) + 1):
            if not len(live):
                break
            at, mask = place(g, np.uint64(level), size)
            hit = np.flatnonzero(self.words[at + begin] & mask == mask)
            live, g, size, begin = live[hit], g[hit], size[hit], begin[hit]
            levels[live] = level


def fill_levels(own: Filter, tok: np.ndarray, before: np.ndarray, held: np.ndarray) -> np.ndarray:
    """Levels (3, tokens) of the token, the word before and the pair; ``held`` are those of earlier passes. Repeated words are probed once."""
    some, back = np.unique(np.append(tok, START), return_inverse=True)
    found = np.full(len(some), -1, np.int64)
    own.fill(some, found)
    opening = before == START
    for row, level in ((0, found[back[:-1]]), (1, np.where(opening, found[back[-1]], np.append(0, found[back[:-2]]) if len(tok) else found[:0]))):
        hit = level >= 0
        held[row][hit] = level[hit]
    own.fill(pair_hash(before, tok), held[2])
    return held


def size_class(context: np.ndarray) -> np.ndarray:
    return np.minimum(np.log2(np.maximum(context, 1.0)).astype(np.int64), BINS - 1)


def weigh(levels: np.ndarray, total: int, distinct: int) -> np.ndarray:
    """Sums of log10 probabilities (BINS, GRID) with each occurrence left out of its own counts; tokens of equal levels count together."""
    code, times = np.unique((levels[0] * 256 + levels[1]) * 256 + levels[2], return_counts=True)
    t, v, p = VALUES[code >> 16], VALUES[code >> 8 & 255], VALUES[code & 255]
    low = np.maximum(t, 1) / (total + distinct + 1)
    high = np.where(v > 1, np.maximum(np.minimum(p, v) - 1, 0) / np.maximum(v - 1, 1), 0)
    out = np.zeros((BINS, len(GRID)))
    cls = size_class(v)
    for j, w in enumerate(GRID):
        out[:, j] = np.bincount(cls, weights=times * np.log10(w * high + (1 - w) * low), minlength=BINS)
    return out


def log_probability(levels: np.ndarray, weights: np.ndarray, total: int, distinct: int) -> np.ndarray:
    t, v, p = VALUES[levels[0]], VALUES[levels[1]], VALUES[levels[2]]
    w = np.where(v > 0, weights[size_class(v)], 0.0)
    high = np.where(v > 0, np.minimum(p / np.maximum(v, 1), 1.0), 0.0)
    return np.minimum(np.log10(w * high + (1 - w) * (t + 1) / (total + distinct + 1)), 0.0)


def unpacked(levels: pd.Series) -> np.ndarray:
    """Written levels of several texts side by side, (3, tokens)."""
    return np.concatenate([np.zeros((3, 0), np.int64), *[np.frombuffer(x, np.uint8).reshape(3, -1).astype(np.int64) for x in levels]], axis=1)


class Model:
    """A filter's written segments, exact word counts, and what scoring needs of them."""

    def __init__(self, segments: DataFrame, parts: int, max_filter: int | None = None):
        self.segments, self.parts = segments, parts
        self.words = segments.select(F.explode(F.arrays_zip("u", "c")).alias("w")).select(F.col("w.u").alias("u"), F.col("w.c").alias("c"))
        row = self.words.agg(F.sum("c"), F.count("*")).first()
        self.total, self.distinct = int(row[0] or 0), int(row[1] or 0)
        self.groups: list[list[list[tuple[int, int]]]] = [[]]
        size, held, most = 0, 0, max_filter or max(MAX_FILTER, executor_bytes(segments.sparkSession) // 16)
        at = segments.select(F.spark_partition_id().alias("part"), "seg", F.length("bits").alias("n"))
        for part, seg, n in at.orderBy("part", "seg").collect():  # three numbers a segment
            if self.groups[-1] and size + n > most:
                self.groups.append([])
                size = 0
            if not self.groups[-1] or held + n > PIECE:
                self.groups[-1].append([])
                held = 0
            self.groups[-1][-1].append((part, seg))
            size, held = size + n, held + n
        self.weights = np.zeros(BINS)

    def load(self, group: list[list[tuple[int, int]]]) -> list:
        """The segments of a group, broadcast in pieces of about PIECE bytes: the driver gets one after the other, from the partitions that hold it."""
        sc, rows = self.segments.sparkSession.sparkContext, self.segments.select("seg", "bits").rdd
        sent = []
        for piece in group:
            wanted = {seg for _, seg in piece}
            found = sc.runJob(rows, lambda own, wanted=wanted: [(r[0], bytes(r[1])) for r in own if r[0] in wanted], sorted({part for part, _ in piece}))
            sent.append(sc.broadcast(dict(found)))
        return sent

    def head(self) -> tuple[np.ndarray, np.ndarray]:
        """Words, sorted, and counts: all that occur more often than some count, at most HEAD. Only these and sums a count reach the driver."""
        least = taken = 0
        for c, n in self.words.groupBy("c").count().orderBy(F.desc("c")).limit(HEAD).collect():
            taken += n
            if taken > HEAD:
                least = c
                break
        rows = self.words.where(F.col("c") > least).toPandas().sort_values("u")
        return rows["u"].to_numpy(np.int64), rows["c"].to_numpy(np.int64)

    def probed(self, docs: DataFrame) -> DataFrame:
        """``docs``: doc_id, text, train. doc_id, train, n_tokens, known, base, u, k, levels: all that weights and scores need, written."""
        parts, scale = self.parts, np.log10(self.total + self.distinct + 1.0)
        common = docs.sparkSession.sparkContext.broadcast(self.head())

        def finish(b: pd.DataFrame, tok: np.ndarray, n: np.ndarray, packed: list[bytes]) -> pd.DataFrame:
            u, c = common.value
            s = signed(tok)
            at = np.minimum(np.searchsorted(u, s), max(len(u) - 1, 0))
            hit = (u[at] == s) if len(u) else np.zeros(len(s), bool)
            base = np.where(hit, np.log10((c[at] if len(u) else 0) + 1.0), 0.0) - scale
            begin = np.cumsum(n) - n
            rare = [np.unique(s[a : a + k][~hit[a : a + k]], return_counts=True) for a, k in zip(begin, n, strict=True)]
            return pd.DataFrame({
                "doc_id": b["doc_id"], "train": b["train"], "n_tokens": n, "known": np.add.reduceat(hit.astype(np.int64), begin), "base": np.add.reduceat(base, begin),
                "u": [r[0] for r in rare], "k": [r[1] for r in rare], "levels": packed,
            })

        schema = "doc_id bigint, train boolean, n_tokens bigint, known bigint, base double, u array<bigint>, k array<bigint>, levels binary"
        texts = docs.select("doc_id", "text", "train")
        for i, group in enumerate(self.groups):
            last, sent = i == len(self.groups) - 1, self.load(group)

            def run(batches: Frames, sent=sent, last=last) -> Frames:
                own = Filter({seg: bits for piece in sent for seg, bits in piece.value.items()}, parts)
                for b in batches:
                    if not len(b):
                        continue
                    tok, before, n = joined(list(b["text"]))
                    held = fill_levels(own, tok, before, unpacked(b["levels"]) if "levels" in b else np.zeros((3, len(tok)), np.int64)).astype(np.uint8)
                    packed = [held[:, e - k : e].tobytes() for e, k in zip(np.cumsum(n), n, strict=True)]
                    yield finish(b, tok, n, packed) if last else b[["doc_id", "text", "train"]].assign(levels=packed)

            texts = kept(texts.mapInPandas(run, schema if last else "doc_id bigint, text string, train boolean, levels binary"))
            for done in [*sent, common] if last else sent:  # the rows are written
                done.destroy()
        return texts

    def fit_weights(self, rows: DataFrame) -> None:
        """``rows``: of ``probed``, those of training texts."""
        total, distinct = self.total, self.distinct

        def run(batches: Frames) -> Frames:
            out = np.zeros((BINS, len(GRID)))
            for b in batches:
                if len(b):
                    out += weigh(unpacked(b["levels"]), total, distinct)
            yield pd.DataFrame({"bin": np.repeat(np.arange(BINS), len(GRID)), "w": np.tile(np.arange(len(GRID)), BINS), "s": out.ravel()})

        sums = rows.select("levels").mapInPandas(run, "bin int, w int, s double").groupBy("bin", "w").agg(F.sum("s").alias("s")).toPandas()
        for b, own in sums.groupby("bin"):
            self.weights[b] = GRID[int(own.sort_values(["s", "w"], ascending=[False, True])["w"].iloc[0])]

    def scored(self, rows: DataFrame) -> DataFrame:
        """doc_id, train, n_tokens, n_known, base_score, score of every row of ``probed``."""
        total, distinct, weights = self.total, self.distinct, self.weights

        def run(batches: Frames) -> Frames:
            for b in batches:
                if len(b):
                    n = b["n_tokens"].to_numpy()
                    logp = log_probability(unpacked(b["levels"]), weights, total, distinct)
                    yield b.drop(columns="levels").assign(score=np.add.reduceat(logp, np.cumsum(n) - n))

        schema = "row bigint, doc_id bigint, train boolean, n_tokens bigint, known bigint, base double, score double"
        rows = rows.withColumn("row", F.monotonically_increasing_id())  # of a written table, so always the same
        rare = rows.select("row", F.explode(F.arrays_zip("u", "k")).alias("r")).select("row", F.col("r.u").alias("u"), F.col("r.k").alias("k"))
        extra = rare.join(self.words, "u").groupBy("row").agg(F.sum("k").alias("more"), F.sum(F.col("k") * F.log10(F.col("c") + F.lit(1.0))).alias("gain"))
        out = rows.select("row", "doc_id", "train", "n_tokens", "known", "base", "levels").mapInPandas(run, schema).join(extra, "row", "left")
        return out.select(
            "doc_id", "train", "n_tokens", (F.col("known") + F.coalesce("more", F.lit(0))).alias("n_known"),
            (F.col("base") + F.coalesce("gain", F.lit(0.0))).alias("base_score"), "score",
        )

    def score(self, docs: DataFrame) -> DataFrame:
        """doc_id, n_tokens, n_known, base_score, score of every row of ``docs`` (doc_id, text)."""
        return self.scored(self.probed(docs.withColumn("train", F.lit(False)))).drop("train")


def executor_bytes(spark: SparkSession) -> int:
    size = str(spark.conf.get("spark.executor.memory", "1g")).lower()
    return int(float(size.rstrip("bkmgt")) * 1024 ** "bkmgt".find(size[-1])) if size[-1] in "bkmgt" else int(size)


def counted(train: DataFrame, max_filter: int | None = None) -> Model:
    """A model of all of ``train`` (text), but for its weights."""
    small_batches(train.sparkSession)
    train = train.select("text")
    size = train.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    parts = max(1, -(-int(size) // SEGMENT_BYTES))
    grams = train.mapInPandas(count_grams, "g bigint, n bigint").withColumn("seg", F.pmod(F.shiftright("g", 2), F.lit(parts)).cast("int"))
    summed = grams.repartition("seg").groupBy("seg", "g").agg(F.sum("n").alias("n")).sortWithinPartitions("seg")
    return Model(kept(summed.mapInPandas(build_segments, "seg int, bits binary, u array<bigint>, c array<bigint>")), parts, max_filter)


def train_model(train: DataFrame, max_filter: int | None = None) -> Model:
    """A model of all of ``train`` (text)."""
    model = counted(train, max_filter)
    model.fit_weights(model.probed(train.select(F.lit(0).cast("bigint").alias("doc_id"), "text", F.lit(True).alias("train"))))
    return model


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text").withColumn("train", ~F.coalesce(remainder("doc_id", 7) == 2, F.lit(False)))
    model = counted(docs.where("train"))
    rows = model.probed(docs)
    model.fit_weights(rows.where("train"))
    return model.scored(rows).select("doc_id", (~F.col("train")).alias("held_out"), "n_tokens", "n_known", F.lit(model.total).cast("bigint").alias("train_tokens"), "base_score", "score")
