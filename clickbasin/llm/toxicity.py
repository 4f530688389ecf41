"""Toxicity by a gap-weighted subsequence kernel with Nystroem landmarks and a linear SVM.

The kernel of two strings counts common subsequences of three letters, each weighted by DECAY to the
length it spans in both, and is normalised to 1 for equal strings. Strings are blank-separated chunks
of a text, lowered, with ``^`` and ``$`` at the ends and every inner sign that is not a letter as one
gap letter; such a chunk without its inner signs, and a run of single letters, are read as one chunk
too, so broken and spelled-out words are found. Gaps
and inserted signs lower a similarity only gradually.

Landmarks are chunks and chunk beginnings that tell labelled toxic texts from others in the training
sample. A text is pooled over its chunks: for each landmark the largest similarity, the logarithm of
the summed squares, and of the same per thousand chunks; similarities under FLOOR count as 0. The
inverse root of the landmarks' kernel matrix (Nystroem) maps each pooled vector; a squared-hinge SVM
separates, and a sigmoid fitted to out-of-fold margins gives the score.

Fitting reads a bounded sample, SAMPLE rows a class in order of a hash of the id; scoring reads whole
texts. Inputs of a score are the text only. A null or empty text is scored as a text without chunks.
Without both labels in the sample every score is the share of toxic rows (0 if there is none).
Repeated rows and ties are scored alike; an empty table gives an empty result.
"""

from __future__ import annotations

import itertools
import re

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import linear
from .textkit import Frames, read, remainder, small_batches

SAMPLE, LANDMARKS, DECAY, FLOOR, LONGEST, CACHE, PART, GROUPS, MARGIN = 3000, 64, 0.6, 0.45, 20, 400_000, 256, 16, 1e-3
_LETTERS = "abcdefghijklmnopqrstuvwxyzàâäáçéèêëíîïñóôöúûùüßœæ"
_CODE = {c: i + 4 for i, c in enumerate(_LETTERS)} | {"^": 1, "$": 2}
_BASE = 64
_EDGE = re.compile(r"^[\W\d_]+|[\W\d_]+$")
_SIGNS = re.compile(r"[\W\d_]+")
_SPELLED = re.compile(r"(?<!\S)(?:[^\W\d_][\s.\-_*]+){3,}[^\W\d_](?!\S)")


def chunks(text: str) -> list[str]:
    """Marked chunks of a text; long ones as overlapping windows of LONGEST letters."""
    text = text.lower()
    spelled = [_SIGNS.sub("", m) for m in _SPELLED.findall(text)]
    out = []
    for c in itertools.chain(text.split(), spelled):  # grows by chunks without their inner signs
        if c.isalpha():
            if len(c) <= LONGEST:
                out.append("^" + c + "$")
                continue
        else:
            c = _EDGE.sub("", c)
            if not c:
                continue
            if len(whole := _SIGNS.sub("", c)) < len(c):
                spelled.append(whole)
        if len(c) <= LONGEST:
            out.append("^" + c + "$")
        else:
            cuts = [c[i : i + LONGEST] for i in range(0, len(c) - LONGEST // 2, LONGEST // 2)]
            out.extend(("^" if i == 0 else "") + x + ("$" if i == len(cuts) - 1 else "") for i, x in enumerate(cuts))
    return out


def _codes(s: str) -> list[int]:
    return [_CODE.get(c, 4 + 46 + ord(c) % 13 if c.isalpha() else 3) for c in s]


#: Codes of the first signs of Unicode, which are looked up at once.
_FIRST = np.array([_codes(chr(i))[0] for i in range(0x250)], np.int32)


def _code_rows(words: list[str]) -> np.ndarray:
    """(words, letters): codes of words of one length."""
    signs = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32)
    codes = _FIRST[np.minimum(signs, len(_FIRST) - 1)]
    for i in np.flatnonzero(signs >= len(_FIRST)):
        codes[i] = _codes(chr(signs[i]))[0]
    return codes.reshape(len(words), -1)


def _triples(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions of all three-letter subsequences of n letters and their weights."""
    got = _TRIPLES.get(n)
    if got is None:
        idx = np.array(list(itertools.combinations(range(n), 3)), np.int32).reshape(-1, 3)
        got = _TRIPLES[n] = (idx, DECAY ** (idx[:, 2] - idx[:, 0] + 1.0) if len(idx) else np.zeros(0))
    return got


_TRIPLES: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _keys(codes: np.ndarray, idx: np.ndarray) -> np.ndarray:
    return (codes[:, idx[:, 0]] * _BASE + codes[:, idx[:, 1]]) * _BASE + codes[:, idx[:, 2]]


def profile(s: str) -> dict[int, float]:
    """Weight of each three-letter subsequence of ``s``, scaled to length 1."""
    codes = np.array([_codes(s)], np.int64)
    idx, weight = _triples(len(s))
    out: dict[int, float] = {}
    for k, w in zip(_keys(codes, idx)[0].tolist() if len(idx) else [], weight.tolist(), strict=True):
        out[k] = out.get(k, 0.0) + w
    norm = sum(v * v for v in out.values()) ** 0.5
    return {k: v / norm for k, v in out.items()} if norm else {}


def kernel(a: str, b: str) -> float:
    p, q = profile(a), profile(b)
    return sum(v * q.get(k, 0.0) for k, v in p.items())


class Pooler:
    """Similarities of chunks to landmarks, and texts pooled over them."""

    def __init__(self, landmarks: list[str]):
        self.landmarks = landmarks
        profiles = [profile(z) for z in landmarks]
        keys = sorted({k for p in profiles for k in p})
        self.row = np.zeros(_BASE**3, np.int32)
        self.row[keys] = np.arange(1, len(keys) + 1)
        self.table = np.zeros((len(keys) + 1, len(landmarks)), np.float32)
        for j, p in enumerate(profiles):
            for k, v in p.items():
                self.table[self.row[k], j] = v
        alike = np.array_split(np.argsort(np.array(landmarks)), GROUPS)
        self.groups = np.stack([self.table[:, g].max(axis=1, initial=0) for g in alike], 1)
        self.most = self.groups.max(axis=1)[self.row]
        gram = np.array([[sum(v * q.get(k, 0.0) for k, v in p.items()) for q in profiles] for p in profiles]).reshape(len(profiles), -1)
        value, vector = np.linalg.eigh(gram) if len(profiles) else (np.zeros(0), np.zeros((0, 0)))
        self.root = (vector * np.where(value > 1e-3, 1 / np.sqrt(np.maximum(value, 1e-3)), 0)) @ vector.T
        self.known: dict[str, np.ndarray | None] = {}

    def similarities(self, words: list[str]) -> np.ndarray:
        """(words, landmarks); words are of one length. Rows of words all of whose similarities are under FLOOR may be 0.

        Norms are at least those of all triples apart, so a sum over the largest weight that any landmark gives each triple bounds
        a word's similarities, and so it does for each group of landmarks; only words that both leave are compared with each.
        """
        codes = _code_rows(words)
        idx, weight = _triples(codes.shape[1])
        out = np.zeros((len(words), len(self.landmarks)), np.float32)
        if not len(idx):
            return out
        keys = _keys(codes, idx)
        least = np.sqrt(weight @ weight)
        some = np.flatnonzero(self.most[keys] @ weight.astype(np.float32) >= (FLOOR - MARGIN) * least)
        rows = self.row[keys[some]]
        near = (weight.astype(np.float32) @ self.groups[rows]).max(axis=1, initial=0) >= (FLOOR - MARGIN) * least
        some, rows = some[near], rows[near]
        keys = keys[some]
        word, at = np.nonzero(rows)
        if not len(word):
            return out
        part = self.table[rows[word, at]] * weight[at, None].astype(np.float32)
        first = np.flatnonzero(np.diff(word, prepend=-1))
        raw = np.add.reduceat(part, first, axis=0)
        maybe = np.flatnonzero(raw.max(axis=1) >= (FLOOR - MARGIN) * least)
        if len(maybe):
            own = word[first[maybe]]
            out[some[own]] = raw[maybe] / self._norms(keys[own], weight)[:, None]
        return out

    @staticmethod
    def _norms(keys: np.ndarray, weight: np.ndarray) -> np.ndarray:
        order = np.argsort(keys, axis=1, kind="stable")
        sk, sw = np.take_along_axis(keys, order, 1), weight[order]
        new = np.diff(sk, axis=1, prepend=-1) != 0
        group = np.cumsum(new.ravel()) - 1
        sums = np.bincount(group, weights=sw.ravel())
        owner = np.repeat(np.arange(len(keys)), keys.shape[1])[new.ravel()]
        return np.sqrt(np.bincount(owner, weights=sums * sums, minlength=len(keys))).astype(np.float32)

    def learn(self, words: set[str]) -> None:
        """Puts similarities of new words in the cache: None, if all are under FLOOR."""
        if len(self.known) > CACHE:
            self.known.clear()
        by_length: dict[int, list[str]] = {}
        for w in words:
            if w not in self.known:
                by_length.setdefault(len(w), []).append(w)
        for same in by_length.values():
            for i in range(0, len(same), 1000):
                part = same[i : i + 1000]
                sims = self.similarities(part)
                sims[sims < FLOOR] = 0
                some = sims.max(axis=1) > 0 if sims.shape[1] else np.zeros(len(part), bool)
                self.known.update((w, sims[k].copy() if some[k] else None) for k, w in enumerate(part))

    def pooled(self, texts: list[str]) -> np.ndarray:
        """(texts, 3 x landmarks)."""
        p = len(self.landmarks)
        out = np.zeros((len(texts), 3 * p))
        for at in range(0, len(texts), PART):
            part = [chunks(t) for t in texts[at : at + PART]]
            self.learn({c for cs in part for c in cs})
            for i, cs in enumerate(part):
                near = [s for c in cs if (s := self.known.get(c)) is not None]
                if near:
                    s = np.array(near, np.float64)
                    total = (s * s).sum(axis=0)
                    out[at + i] = np.concatenate([s.max(axis=0) @ self.root, np.log1p(total) @ self.root, np.log1p(1000 * total / len(cs)) @ self.root])
        return out


def fit(docs: DataFrame, labels: DataFrame, key: str = "doc_id", label: str = "toxic", sample: int = SAMPLE, landmarks: int = LANDMARKS) -> dict:
    """A model from ``docs`` (key, text) and ``labels`` (key, label); both come already without held-out rows."""
    small_batches(docs.sparkSession)
    marked = labels.where(F.col(label).isNotNull() & F.col(key).isNotNull()).groupBy(key).agg(F.max(label).alias("y"))
    order = [F.xxhash64(F.col(key).cast("string")), F.col(key)]
    picks = marked.where("y > 0").orderBy(*order).limit(sample).unionByName(marked.where("y <= 0").orderBy(*order).limit(sample))
    rows = docs.select(key, "text").join(F.broadcast(picks), key).dropDuplicates([key]).select("text", F.col("y").cast("int").alias("y")).persist()
    try:
        n = {r[0]: r[1] for r in rows.groupBy("y").count().collect()}
        toxic, clean = sum(c for y, c in n.items() if y > 0), sum(c for y, c in n.items() if y <= 0)
        if not toxic or not clean:
            return {"rate": float(toxic > 0)}
        zs = choose_landmarks(rows, toxic, clean, landmarks)
        pool = Pooler(zs)
        got = rows.mapInPandas(_pooled_rows(zs), "y int, x array<double>").toPandas()
    finally:
        rows.unpersist()
    x, y = np.array(got["x"].tolist()), (got["y"].to_numpy() > 0).astype(np.float64)
    order = np.lexsort((*x.T[:3], y))  # independent of the order in which rows arrive
    x, y = x[order], y[order]
    scale = linear.Scale(x)
    xs, fold = scale(x), linear.folds(len(x))
    margin = np.zeros(len(x))
    for k in range(5):
        if len(set(y[fold != k])) == 2:
            margin[fold == k] = linear.raw(xs[fold == k], linear.hinge_svm(xs[fold != k], y[fold != k], ridge=20.0))
    return {"landmarks": pool.landmarks, "scale": scale, "svm": linear.hinge_svm(xs, y, ridge=20.0), "platt": linear.logistic(margin[:, None], y, ridge=1e-3)}


def _pooled_rows(zs: list[str]):
    def run(batches: Frames) -> Frames:
        pool = Pooler(zs)
        for b in batches:
            yield pd.DataFrame({"y": b["y"], "x": list(pool.pooled([t if isinstance(t, str) else "" for t in b["text"]]))})

    return run


def choose_landmarks(rows: DataFrame, toxic: int, clean: int, most: int) -> list[str]:
    """Chunks, and beginnings of 5 and 6 letters with their mark, by how much likelier toxic texts hold them; near twins of a better one go."""

    def run(batches: Frames) -> Frames:
        for b in batches:
            out = []
            for t, y in zip(b["text"], b["y"], strict=True):
                cs = set(chunks(t if isinstance(t, str) else ""))
                out.extend((c, y) for c in cs | {c[:k] for c in cs for k in (5, 6) if len(c) > k})
            yield pd.DataFrame(out, columns=["c", "y"])

    found = rows.mapInPandas(run, "c string, y int").groupBy("c").agg(F.sum((F.col("y") > 0).cast("int")).alias("t"), F.sum((F.col("y") <= 0).cast("int")).alias("n"))
    share = F.col("t") / toxic - F.col("n") / clean
    spread = F.sqrt((F.col("t") + F.col("n")) / (toxic + clean))
    ranked = found.where("t >= 3 and length(c) >= 5").withColumn("gain", F.round(share / spread, 9)).where("gain > 0.02").orderBy(F.desc("gain"), "c").limit(6 * most).collect()
    chosen: list[str] = []
    profiles: list[dict[int, float]] = []
    for r in ranked:
        p = profile(r["c"])
        if p and all(sum(v * q.get(k, 0.0) for k, v in p.items()) < 0.85 for q in profiles):
            chosen.append(r["c"])
            profiles.append(p)
        if len(chosen) == most:
            break
    return chosen or ["^zzz$"]


def score(docs: DataFrame, model: dict) -> DataFrame:
    """``docs`` (doc_id, text) as doc_id, score."""

    def run(batches: Frames) -> Frames:
        pool = Pooler(model["landmarks"]) if "landmarks" in model else None
        for b in batches:
            if pool is None:
                s = np.full(len(b), model["rate"])
            else:
                x = model["scale"](pool.pooled([t if isinstance(t, str) else "" for t in b["text"]]))
                s = linear.sigmoid(linear.raw(linear.raw(x, model["svm"])[:, None], model["platt"]))
            yield pd.DataFrame({"doc_id": b["doc_id"], "score": s})

    small_batches(docs.sparkSession)
    return docs.select("doc_id", "text").mapInPandas(run, "doc_id bigint, score double")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels")
    held = F.coalesce(remainder("doc_id", 5) == 0, F.lit(False))
    model = fit(docs.where(~held), labels.where(~held))
    return score(docs, model).select("doc_id", held.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
