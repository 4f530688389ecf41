"""Document quality by co-training a text-content view and a page-metadata view.

The content view sees shares of kinds of signs and words and a hashed profile of word shapes; the
metadata view sees language, source, length and the layout of lines. Each view is a logistic
classifier. Over a few rounds each labels the unlabelled rows that it is surest of, and these join
the other's training set. Both are then calibrated by a sigmoid on labelled rows kept back from
training, and a logistic model of the two calibrated logits gives the combined score; a document is
kept at a score of 0.5 or more.

Features of every row are made once, from whole texts, and written. Fitting takes a bounded sample of
labelled rows, SAMPLE in order of a hash of the id; in each round both views look at all unlabelled
rows and each teaches the other the TAKE times the round's number surest of a label, if they are at
least SURE. Nulls count as an empty text, language or source. Without both labels in the sample
nothing can be told apart: every score is 1 and all rows stay. Rows that repeat a doc_id are scored
each by itself; of a labelled one the least features teach. Ties in sureness go to the smaller hash of
the id. An empty table gives an empty result; further columns stay.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import linear
from .textkit import Frames, beside, fresh, kept, read, small_batches

SAMPLE, ROUNDS, TAKE, SURE, SHAPES, LANGS, SOURCES = 8000, 5, 100, 0.95, 96, 8, 32
_RUNS = [(re.compile(p), r) for p, r in ((r"[^\W\d_]+", "a"), (r"\d+", "9"), (r"[^\w\s]{2,}", "##"))]


def shape(word: str) -> str:
    """A word's outline: case of its letters, digits, and whether signs stand once or in a run."""
    case = "A" if word.isupper() and len(word) > 1 else "a" if word.islower() else "Aa"
    for pattern, r in _RUNS:
        word = pattern.sub(r, word)
    return case + word


def content_features(text: str) -> np.ndarray:
    ws = text.split()
    out = np.zeros(9 + SHAPES)
    if not ws:
        return out
    n, chars = len(ws), max(1, len(text))
    letters = sum(map(str.isalpha, text))
    repeat = sum(a == b for a, b in zip(ws, ws[1:], strict=False))
    out[:9] = [
        letters / chars, sum(map(str.isdigit, text)) / chars, sum(map(str.isupper, text)) / chars, len(text.split("|")) / n,
        len(set(ws)) / n, repeat / n, np.log1p(sum(map(len, ws)) / n), sum(1 for w in ws if not w[-1].isalnum()) / n, 1.0,
    ]
    memo: dict[str, int] = {}
    for w in ws:
        if w not in memo:
            memo[w] = 9 + zlib.crc32(shape(w).encode("utf-8", "surrogatepass")) % SHAPES
        out[memo[w]] += 1
    out[9:] = np.sqrt(out[9:] / n)
    return out


def metadata_features(text: str, lang: str, source: str) -> np.ndarray:
    lines = text.split("\n")
    sizes = np.fromiter(map(len, lines), np.int64, len(lines))
    out = np.zeros(6 + LANGS + SOURCES)
    out[:6] = [np.log1p(len(text)), np.log1p(len(lines)), np.log1p(sizes.mean()), np.log1p(sizes.max()), np.log1p(sizes.std()), float((sizes == 0).mean())]
    out[6 + zlib.crc32(lang.encode()) % LANGS] = 1
    out[6 + LANGS + zlib.crc32(source.encode("utf-8", "surrogatepass")) % SOURCES] = 1
    return out


def features(batch: pd.DataFrame) -> tuple[np.ndarray, np.ndarray]:
    def of(c: str) -> list[str]:
        return [v if isinstance(v, str) else "" for v in batch[c]]

    texts = of("text")
    content = np.array([content_features(t) for t in texts]).reshape(len(texts), -1)
    meta = np.array([metadata_features(*r) for r in zip(texts, of("lang"), of("source"), strict=True)]).reshape(len(texts), -1)
    return content, meta


FEATURES = "doc_id bigint, h bigint, c array<float>, m array<float>"


def _look() -> F.Column:
    """A hash of all that features are made of."""
    return F.xxhash64(*(F.coalesce(c, F.lit("")) for c in ("text", "lang", "source")))


def featured(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """row, doc_id, h, order, y (1 good, 0 bad, null unlabelled), c, m: the features of all rows of ``docs``, written."""

    def run(batches: Frames) -> Frames:
        for b in batches:
            c, m = features(b)
            yield pd.DataFrame({"doc_id": b["doc_id"], "h": b["h"], "c": list(c.astype(np.float32)), "m": list(m.astype(np.float32))})

    small_batches(docs.sparkSession)
    marked = labels.where("quality is not null and doc_id is not null").groupBy("doc_id").agg(F.min((F.col("quality") > 0).cast("int")).alias("y"))
    own = docs.select("doc_id", "text", "lang", "source", _look().alias("h")).mapInPandas(run, FEATURES).join(marked, "doc_id", "left")
    return kept(own.select(F.monotonically_increasing_id().alias("row"), "doc_id", "h", F.xxhash64(F.col("doc_id").cast("string")).alias("order"), "y", "c", "m"))


def _matrices(rows: pd.DataFrame) -> list[np.ndarray]:
    return [np.array(rows[v].tolist(), np.float64).reshape(len(rows), -1) for v in ("c", "m")]


def fit(rows: DataFrame, sample: int = SAMPLE, rounds: int = ROUNDS) -> dict | None:
    """Both views and their combination from ``featured`` rows; None if the labelled sample lacks a class."""
    picks = rows.where("y is not null").select("doc_id", "order").distinct().orderBy("order", "doc_id").limit(sample)
    known = rows.where("y is not null").join(F.broadcast(picks.select("doc_id")), "doc_id")
    known = known.groupBy("doc_id").agg(F.min(F.struct("order", "y", "c", "m")).alias("r")).select("doc_id", "r.*").toPandas().sort_values(["order", "doc_id"])
    y = known["y"].to_numpy(np.float64)
    if len(set(y)) < 2:
        return None
    pool = rows.where("y is null")

    def surest(views: list[tuple], take: int) -> list[pd.DataFrame]:
        """For each view, the unlabelled rows it is surest of, at most ``take`` a label, with their label."""

        def run(batches: Frames) -> Frames:
            for b in batches:
                out = []
                for view, (x, (scale, w)) in enumerate(zip(_matrices(b), views, strict=True)):
                    p = linear.sigmoid(linear.raw(scale(x), w))
                    for label, sure in ((1, p), (0, 1 - p)):
                        some = sure >= SURE
                        out.append(pd.DataFrame({"row": b["row"][some], "order": b["order"][some], "view": view, "label": label, "sure": sure[some]}))
                yield pd.concat(out)

        w = Window.partitionBy("view", "label").orderBy(F.desc("sure"), "order", "row")
        found = pool.select("row", "order", "c", "m").mapInPandas(run, "row bigint, order bigint, view int, label int, sure double")
        best = found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= take).select("row", "view", "label")
        got = pool.select("row", "c", "m").join(F.broadcast(best), "row").toPandas()  # 4 times ``take`` rows at most
        return [got[got["view"] == v].sort_values("row") for v in (0, 1)]

    return co_train(*_matrices(known), y, surest, rounds)


def co_train(content: np.ndarray, meta: np.ndarray, y: np.ndarray, surest, rounds: int = ROUNDS) -> dict:
    """``y``: 1 good, 0 bad. Every fourth labelled row calibrates only. ``surest(views, take)`` gives each view's surest unlabelled rows."""
    rows = np.arange(len(y))
    back = rows[3::4] if len(set(y[3::4])) == 2 and len(y) > 40 and len(set(np.delete(y, rows[3::4]))) == 2 else rows
    train = np.setdiff1d(rows, back) if len(back) < len(rows) else rows
    views = [content, meta]
    scales = [linear.Scale(v[train]) for v in views]
    xs = [s(v) for s, v in zip(scales, views, strict=True)]
    taught: list[dict[int, tuple[np.ndarray, float]]] = [{}, {}]
    weights: list[np.ndarray] = []
    for r in range(rounds + 1):
        weights = []
        for x, scale, extra in zip(xs, scales, taught, strict=True):
            more = np.array([f for f, _ in extra.values()]).reshape(len(extra), x.shape[1])
            target = np.concatenate([y[train], np.array([t for _, t in extra.values()], np.float64)])
            trust = np.concatenate([np.ones(len(train)), np.full(len(extra), 0.5)])
            weights.append(linear.logistic(np.concatenate([x[train], scale(more) if len(extra) else more]), target, trust, ridge=2.0))
        if r == rounds:
            break
        for view, got in enumerate(surest(list(zip(scales, weights, strict=True)), TAKE * (r + 1))):
            other = 1 - view
            taught[other].update((int(i), (f, float(t))) for i, f, t in zip(got["row"], _matrices(got)[other], got["label"], strict=True))
    logits = [linear.raw(x[back], w) for x, w in zip(xs, weights, strict=True)]
    platt = [linear.logistic(z[:, None], y[back], ridge=1e-2) for z in logits]
    both = np.stack([linear.raw(z[:, None], p) for z, p in zip(logits, platt, strict=True)], 1)
    return {"scales": scales, "weights": weights, "platt": platt, "joint": linear.logistic(both, y[back], ridge=0.1), "taught": [len(t) for t in taught]}


def view_scores(model: dict, content: np.ndarray, meta: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    z = [linear.raw(linear.raw(s(v), w)[:, None], p) for v, s, w, p in zip((content, meta), model["scales"], model["weights"], model["platt"], strict=True)]
    return linear.sigmoid(z[0]), linear.sigmoid(z[1]), linear.sigmoid(linear.raw(np.stack(z, 1), model["joint"]))


SCORES = "content_score double, metadata_score double, quality_score double"


def score(rows: DataFrame, model: dict | None) -> DataFrame:
    """doc_id, h, the three scores and ``keep`` of ``featured`` rows."""

    def run(batches: Frames) -> Frames:
        for b in batches:
            c, m, s = view_scores(model, *_matrices(b)) if model is not None and len(b) else (np.ones(len(b)),) * 3
            yield pd.DataFrame({"doc_id": b["doc_id"], "h": b["h"], "content_score": c, "metadata_score": m, "quality_score": s})

    return rows.select("doc_id", "h", "c", "m").mapInPandas(run, f"doc_id bigint, h bigint, {SCORES}").withColumn("keep", F.col("quality_score") >= 0.5)


def good_documents(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs`` that the classifier keeps."""
    rows = featured(docs, labels)
    own, look = fresh(docs.columns, "own", "look")
    bad = score(rows, fit(rows)).where("not keep").select(F.col("doc_id").alias(own), F.col("h").alias(look)).distinct()
    return beside(docs, bad, F.col("doc_id").eqNullSafe(F.col(own)) & (_look() == F.col(look)), "left_anti")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = featured(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))
    return score(rows, fit(rows)).drop("h")
