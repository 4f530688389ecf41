"""Runs of words that stand elsewhere too, wherever lines and paragraphs break.

Every window of ``min_words`` consecutive words has an anchor, its smallest hash of half as many words,
which depends on nothing outside the window. Equal windows have equal anchors, so only windows whose
anchor occurs again can repeat, and only those are sent, with a 64-bit hash of all their words. Of
equal windows the first stays; of the others the words are cut, but for those that the first itself
covers. No pairs are formed: rows grow with the words in candidate windows, not with a group's square.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from .textkit import Frames, among, kept, mix, signed, word_hashes, words

_BASE = 0x9E3779B97F4A7C15
_BACK = pow(_BASE, -1, 2**64)
_WORD = re.compile(r"[^\t-\r ]+")
ROWS = 50_000


@lru_cache(maxsize=8)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    return tuple(np.multiply.accumulate(np.concatenate(([np.uint64(1)], np.full(n, b, np.uint64)))) for b in (_BASE, _BACK))


def grams(h: np.ndarray, width: int) -> np.ndarray:
    """Hashes of all ``width`` consecutive words, from prefix sums."""
    up, down = _powers(max(1 << 15, 1 << len(h).bit_length()))
    sums = np.concatenate(([np.uint64(0)], np.cumsum(h * up[: len(h)], dtype=np.uint64)))
    return mix((sums[width:] - sums[:-width]) * down[: len(h) - width + 1])


def sliding_min(x: np.ndarray, span: int) -> np.ndarray:
    done = 1
    while done < span:
        step = min(done, span - done)
        x = np.minimum(x[: len(x) - step], x[step:])
        done += step
    return x


def anchored(h: np.ndarray, min_words: int) -> tuple[np.ndarray, np.ndarray, np.ndarray] | None:
    """Hashes of half windows, anchors of windows and hashes of windows, given the words' hashes; none for fewer words."""
    if len(h) < min_words:
        return None
    half = (min_words + 1) // 2
    g = grams(h, half)
    span = min_words - half + 1
    return g, sliding_min(g, span), mix(mix(g[: len(g) - span + 1]) + g[span - 1 :])


def anchors_of(h: np.ndarray, min_words: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct anchors of all windows, and those that stand at several places."""
    if (found := anchored(h, min_words)) is None:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    a, n = np.unique(found[0][np.isin(found[0], found[1])], return_counts=True)
    return signed(a), signed(a[n > 1])


def _marked(text: str, lines) -> np.ndarray:
    """For each word, whether its line is one of ``lines``; one more False at the end."""
    sizes = [len(x.encode("utf-8", "surrogatepass").split()) for x in text.split("\n")]
    flags = np.zeros(len(sizes), bool)
    flags[np.asarray([] if lines is None else lines, np.int64)] = True
    return np.append(np.repeat(flags, sizes), False)


def _windows(min_words: int):
    """Windows whose anchor occurs again, but for those that removed lines hold; of equal windows of a text, the first.

    ``place`` is twice the first word's number, and one more if all words lie in repeated lines; ``lost``: some word lies in a removed
    line. One further row a text has in ``own`` the words that its other equal windows cover beside the first, as start, stop, ...
    """

    names = ["doc_id", "t", "place", "h", "lost", "n", "own"]

    def of(d, t, text, chosen, again, gone) -> list[list] | None:
        if (found := anchored(word_hashes(words(text)), min_words)) is None:
            return None
        at = np.flatnonzero(np.isin(signed(found[1]), np.asarray(chosen, np.int64)))
        known, lost = (c[at + min_words] - c[at] for c in (np.concatenate(([0], np.cumsum(_marked(text, x)))) for x in (again, gone)))
        left = lost < min_words
        at, known, lost, h = at[left], known[left] == min_words, lost[left] > 0, found[2][at[left]]
        if not len(at):
            return None
        order = np.lexsort((at, lost, h))
        begins = np.append(True, h[order][1:] != h[order][:-1])
        first = order[begins]
        later, of = order[~begins], first[np.cumsum(begins) - 1][~begins]
        apart = at[later] - at[of]
        # words of a later window that the first covers stay
        start = np.where((apart > 0) & (apart < min_words), at[of] + min_words, at[later])
        stop = np.where((apart < 0) & (-apart < min_words), at[of], at[later] + min_words)
        by = np.argsort(start, kind="stable")
        own, n = _merged(start[by], stop[by], ~known[later][by])
        k = len(first)
        out = [[d] * k, [t] * k, (2 * at + known)[first].tolist(), signed(h[first]).tolist(), lost[first].tolist(), [0] * k, [None] * k]
        return [x + y for x, y in zip(out, ([d], [t], [0], [0], [False], [n], [own]), strict=True)] if own else out

    def run(batches: Frames) -> Frames:
        for b in batches:
            held: list[list] = [[] for _ in names]
            for row in b[["doc_id", "t", "text", "chosen", "again", "gone"]].itertuples(index=False):
                if (part := of(*row)) is not None:
                    for x, y in zip(held, part, strict=True):
                        x.extend(y)
                if len(held[0]) >= ROWS:
                    yield pd.DataFrame(dict(zip(names, held, strict=True)))
                    held = [[] for _ in names]
            if held[0]:
                yield pd.DataFrame(dict(zip(names, held, strict=True)))

    return run


def _merged(start: np.ndarray, stop: np.ndarray, fresh: np.ndarray) -> tuple[list[int], int]:
    """Joined spans as start, stop, start, stop, ..., and how many of them hold a fresh one; starts ascend."""
    if not len(start):
        return [], 0
    reach = np.maximum.accumulate(stop)
    first = np.flatnonzero(np.append(True, start[1:] > reach[:-1]))
    ends = reach[np.append(first[1:], len(start)) - 1]
    return np.stack((start[first], ends), axis=1).reshape(-1).tolist(), int(np.logical_or.reduceat(fresh, first).sum())


def _spans(min_words: int):
    def run(batches: Frames) -> Frames:
        for b in batches:
            out = []
            for d, t, codes, firsts, own, more in zip(b["doc_id"], b["t"], b["codes"], b["firsts"], b["own"], b["n"], strict=True):
                codes = np.unique(np.asarray([] if codes is None else codes, np.int64))
                place, off = codes // (min_words + 1), codes % (min_words + 1)
                pos, fresh = place // 2, place % 2 == 0
                _, n = _merged(pos, pos + min_words, fresh)
                inner = np.asarray([] if own is None else own, np.int64).reshape(-1, 2)
                start, stop = np.concatenate([(pos + off)[off < min_words], inner[:, 0]]), np.concatenate([(pos + min_words)[off < min_words], inner[:, 1]])
                order = np.argsort(start, kind="stable")
                spans, m = _merged(start[order], stop[order], np.ones(len(order), bool))
                out.append((d, t, n + (0 if pd.isna(more) else int(more)), m, spans, [d] if firsts is None else firsts))
            yield pd.DataFrame(out, columns=["doc_id", "t", "n_runs", "n_cut", "spans", "firsts"])

    return run


def repeated_runs(docs: DataFrame, texts: DataFrame, lines: DataFrame, min_words: int) -> DataFrame:
    """doc_id, t, n_runs, n_cut, spans, firsts of the texts that hold windows which occur again.

    ``docs``: doc_id, t, text; ``texts``: one row a distinct text, known by its least doc_id and t, with arrays anchors and twice;
    ``lines``: doc_id, t, again, gone, the lines of repeated and of removed paragraphs. Of equal windows the first outside removed
    lines stays; windows inside removed lines go with them and take no part. ``spans`` are the words to cut, as start, stop, start,
    stop, ...; ``firsts`` the documents of the first places. ``n_runs`` and ``n_cut`` count joined windows that repeat, but for those
    which repeated lines hold already, and that are cut.
    """
    texts = texts.withColumn("no", F.monotonically_increasing_id())  # of a written table, so always the same
    each = texts.select("no", F.explode("anchors").alias("h"))
    again = each.groupBy("h").agg(F.count("*").alias("n")).where("n > 1").select("h")
    again = again.unionByName(texts.select(F.explode("twice").alias("h"))).distinct()
    chosen = each.join(again, "h").groupBy("no").agg(F.collect_list("h").alias("chosen"))
    chosen = texts.select("no", "doc_id", "t").join(chosen, "no").drop("no").join(lines, ["doc_id", "t"], "left")
    found = kept(among(docs, chosen, ["doc_id", "t"]).mapInPandas(_windows(min_words), "doc_id bigint, t bigint, place bigint, h bigint, lost boolean, n int, own array<int>"))
    windows = found.where("own is null")
    first = windows.groupBy("h").agg(F.count("*").alias("n"), F.min(F.struct("lost", "doc_id", "t")).alias("at")).where("n > 1").select("h", "at")
    rows = windows.select("doc_id", "t", "place", "h").join(first, "h")
    here = (F.col("doc_id") == F.col("at.doc_id")) & (F.col("t") == F.col("at.t"))
    code = F.col("place") * (min_words + 1) + F.when(here, min_words).otherwise(0)  # all words of a later window go, none of the first
    by = rows.select("doc_id", "t", code.alias("code"), F.col("at.doc_id").alias("first")).groupBy("doc_id", "t")
    by = by.agg(F.collect_list("code").alias("codes"), F.collect_set("first").alias("firsts"))
    inner = found.where("own is not null").select("doc_id", "t", "n", "own")
    by = by.join(inner, ["doc_id", "t"], "full")
    return by.mapInPandas(_spans(min_words), "doc_id bigint, t bigint, n_runs int, n_cut int, spans array<int>, firsts array<bigint>")


def cut(text: str, gone, spans) -> str:
    """``text`` without the lines ``gone`` and the words of ``spans``; lines that lose their last word go as well."""
    drop = set() if gone is None else {int(i) for i in gone}
    out, at, k, spans = [], 0, 0, [] if spans is None else [int(x) for x in spans]
    for no, line in enumerate(text.split("\n")):
        found = list(_WORD.finditer(line))
        end = at + len(found)
        while k < len(spans) and spans[k + 1] <= at:
            k += 2
        if no not in drop:
            pieces, here, j = [], 0, k
            while j < len(spans) and spans[j] < end:
                a, b = max(spans[j], at) - at, min(spans[j + 1], end) - at
                pieces.append(line[here : found[a].start()])
                here = found[b].start() if b < len(found) else len(line)
                j += 2
            left = line if not pieces else "".join([*pieces, line[here:]])
            if not pieces:
                out.append(left)
            elif _WORD.search(left):
                out.append(left if here < len(line) else left.rstrip("\t\v\f\r "))
        at = end
    return "\n".join(out)


@F.pandas_udf(StringType())
def cut_texts(parts: Iterator[tuple[pd.Series, pd.Series, pd.Series]]) -> Iterator[pd.Series]:
    for text, gone, spans in parts:
        yield pd.Series([cut(t, g, s) if isinstance(t, str) else None for t, g, s in zip(text, gone, spans, strict=True)], dtype=object)
