"""Repeated passages across documents: paragraph MinHash banding, exact verification, components.

Texts that are equal, by their MD5, are one text, at its smallest doc_id. Of a text of ``min_words``
words or more every later copy is cut as a whole, and only the first takes part in what follows.

A paragraph is a line of ``min_words`` words or more, or a block of consecutive shorter lines, which
ends at an empty line, at a long one and at the ends of the text; blocks of ``min_words`` words or more
take part, so line breaks hide no paragraph. It is numbered by its first line. Equal shingle sets, by
128 bits and their size, are one class, and classes link at a Jaccard similarity of 0.8 or more on
five-word shingles. Of each component the first occurrence by (doc_id, paragraph) stays; later ones,
in the same document too, are removed. What such paragraphs can't show, runs of ``min_words`` equal
words inside differing paragraphs or across them, is found by ``runs`` and cut as well; the first
place stays.

Null and empty texts have no paragraph. Rows that repeat a doc_id are one document, and those with
equal texts the same occurrence. A row with a null doc_id takes no part and keeps its text. An empty
table gives an empty result. Further columns stay as they are, whatever their names.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import banding
from .runs import anchors_of, cut_texts, repeated_runs
from .textkit import Frames, among, five_grams, fresh, kept, observed, read, shingles_of, sifted, signed, small_batches, word_hashes

MIN_WORDS, LIMIT_NUM, LIMIT_DEN, SEEN = 50, 4, 5, 200_000
LANES, ROWS = banding.tuned(LIMIT_NUM / LIMIT_DEN, most=128)
SLACK = banding.slack_of(LIMIT_NUM / LIMIT_DEN, LANES)
CLASS = ["k1", "k2", "n"]


def hashed_lines(text: str | None) -> tuple[np.ndarray, list[int]]:
    """Hashes of all words, and how many each line has."""
    lines = [x.split() for x in text.encode("utf-8", "surrogatepass").lower().split(b"\n")] if text else []
    return word_hashes([w for x in lines for w in x]), [len(x) for x in lines]


def long_paragraphs(sizes: list[int], min_words: int = MIN_WORDS):
    """(first line, last line, first word, end) of each paragraph that is long enough, given the lines' numbers of words."""
    begin = at = end = 0  # the block's first line, the words before it, and the words read
    for no, n in enumerate([*sizes, 0]):  # an empty line closes the last block
        if 0 < n < min_words:
            end += n
            continue
        if end - at >= min_words:
            yield begin, no - 1, at, end
        if n:
            yield no, no, end, end + n
        begin, at = no + 1, end + n
        end = at


def paragraph_sets(text: str | None, min_words: int = MIN_WORDS):
    """(first line, last line, shingle set) of each long paragraph."""
    h, sizes = hashed_lines(text)
    for no, last, a, b in long_paragraphs(sizes, min_words):
        yield no, last, shingles_of(h[a:b])


SKETCH = "doc_id bigint, key string, words int, anchors array<bigint>, twice array<bigint>, para int, last int, k1 bigint, k2 bigint, n bigint, bands array<bigint>, sig array<bigint>"


def _sketches(min_words: int):
    """A row for each document (para -1) and one for each long paragraph. In a task, a text is looked at once, and bands are made once a class."""
    names = [f.split(" ")[0] for f in SKETCH.split(", ")]

    def run(batches: Frames) -> Frames:
        texts: set[str] = set()
        classes: set[tuple[int, int]] = set()
        for b in batches:
            heads, paras, sets = [], [], []
            for d, t, key in zip(b["doc_id"], b["text"], b["key"], strict=True):
                if key in texts:
                    heads.append((d, key, -1, None, None))
                    continue
                if len(texts) < SEEN:
                    texts.add(key)
                h, sizes = hashed_lines(t if isinstance(t, str) else None)
                heads.append((d, key, len(h), *anchors_of(h, min_words)))
                if len(h) >= min_words:
                    g = five_grams(h)
                    for no, last, a, e in long_paragraphs(sizes, min_words):
                        paras.append((d, key, no, last))
                        sets.append(np.unique(g[a : e - 4]) if e - a >= 5 else shingles_of(h[a:e]))
            keys, fresh, at = banding.set_keys(sets), [], {}
            for i, k in enumerate(keys):
                if k not in classes and k not in at:
                    at[k] = len(fresh)
                    fresh.append(i)
            made = banding.sketches([sets[i] for i in fresh], LANES, ROWS) if fresh else ([], [])
            sketch = {i: (x, y) for i, x, y in zip(fresh, *made, strict=True)}
            if len(classes) < SEEN:
                classes.update(at)
            none, n = [None] * len(paras), len(heads)
            cols = [[r[j] for r in heads] for j in range(5)]
            for c, more in zip(cols, ([p[0] for p in paras], [p[1] for p in paras], [0] * len(paras), none, none), strict=True):
                c += more
            cols += [[-1] * n + [p[2] for p in paras], [0] * n + [p[3] for p in paras]]
            cols += [[0] * n + [k[0] for k in keys], [0] * n + [k[1] for k in keys], [0] * n + [len(s) for s in sets]]
            cols += [[None] * n + [sketch.get(i, (None, None))[j] for i in range(len(paras))] for j in (0, 1)]
            yield pd.DataFrame(dict(zip(names, cols, strict=True)))

    return run


def _sets(min_words: int):
    def run(batches: Frames) -> Frames:
        for b in batches:
            out = []
            for t, paras, ids in zip(b["text"], b["paras"], b["ids"], strict=True):
                chosen = dict(zip(paras, ids, strict=True))
                out.extend((chosen[no], signed(s)) for no, _, s in paragraph_sets(t, min_words) if no in chosen)
            yield pd.DataFrame(out, columns=["id", "s"])

    return run


def passages(docs: DataFrame, min_words: int = MIN_WORDS) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Three tables of ``docs`` (doc_id, text, key, t), where key is the text's MD5 and t a short form of it.

    Rows (doc_id, key, times); texts (key, t, doc_id of the first row, copied, words, anchors, twice), each known by doc_id and t; places
    (doc_id, t, para, last, root, first_doc, first_t, first_para, spots), long paragraphs that occur again with their component's
    first place and size.
    """
    small_batches(docs.sparkSession)
    base = kept(docs.mapInPandas(_sketches(min_words), SKETCH))
    heads = base.where("para = -1")
    texts = heads.groupBy("key").agg(F.min("doc_id").alias("doc_id"), F.max("doc_id").alias("top"), F.max("words").alias("words"), *[F.first(c, True).alias(c) for c in ("anchors", "twice")])
    texts = kept(texts.withColumn("t", short("key")).withColumn("copied", F.col("doc_id") < F.col("top")).drop("top"))
    paras = base.where("para >= 0")
    classes = paras.groupBy(CLASS).agg(F.first("bands", True).alias("bands"), F.first("sig", True).alias("sig"))
    classes = kept(classes.withColumn("id", F.monotonically_increasing_id()))
    spots = paras.select("key", "para", "last", *CLASS).distinct().join(classes.select(*CLASS, "id"), CLASS)
    spots = kept(spots.join(texts.select("key", "t", "doc_id"), "key").select("doc_id", "t", "para", "last", "id"))
    place = F.struct("doc_id", "t", "para")
    rows = kept(heads.groupBy("doc_id", "key").agg(F.count("*").alias("times")))
    del base, heads, paras  # their files go before the next steps need room

    def sets(ids: DataFrame) -> DataFrame:
        firsts = spots.join(ids, "id", "left_semi").groupBy("id").agg(F.min(place).alias("at"))
        chosen = firsts.groupBy("at.doc_id", "at.t").agg(F.collect_list(F.struct("at.para", "id")).alias("c")).select("doc_id", "t", F.col("c.para").alias("paras"), F.col("c.id").alias("ids"))
        return among(docs, chosen, ["doc_id", "t"]).mapInPandas(_sets(min_words), "id bigint, s array<bigint>").dropDuplicates(["id"])

    roots = banding.link_components(classes.select("id", "n", "bands", "sig"), sets, LIMIT_NUM, LIMIT_DEN, LANES, SLACK)
    where = spots.join(roots, "id", "left").withColumn("root", F.coalesce("root", "id")).drop("id")
    first = where.groupBy("root").agg(F.min(place).alias("at"), F.count("*").alias("spots")).where("spots > 1")
    first = first.select("root", F.col("at.doc_id").alias("first_doc"), F.col("at.t").alias("first_t"), F.col("at.para").alias("first_para"), "spots")
    return rows, texts, kept(where.join(first, "root"))


def short(key: str) -> F.Column:
    return F.xxhash64(key)


def marks(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """doc_id, key, n_repeated, n_removed, first_docs, whole, gone, spans of the rows of ``docs`` (doc_id, text, key, t) that hold repeated passages.

    ``whole``: the text is a later copy; ``gone``: lines to remove; ``spans``: words to cut, as start, stop, start, stop, ...
    """
    rows, texts, places = passages(docs, min_words)
    text = ["doc_id", "t"]
    if not rows.where("times > 1").isEmpty():
        docs = docs.dropDuplicates(["doc_id", "key"])
    later = (F.col("doc_id") != F.col("first_doc")) | (F.col("t") != F.col("first_t")) | (F.col("para") != F.col("first_para"))
    per = places.withColumn("later", later).withColumn("no", F.sequence("para", "last")).groupBy(text).agg(
        F.count("*").alias("n_paras"), F.sum(F.col("later").cast("int")).alias("n_gone"), F.array_distinct(F.flatten(F.collect_list("no"))).alias("again"),
        F.array_distinct(F.flatten(F.collect_list(F.when(F.col("later"), F.col("no"))))).alias("gone"), F.collect_set("first_doc").alias("para_firsts"),
    )
    per = kept(per)
    runs = repeated_runs(docs, texts, per.select(*text, "again", "gone"), min_words)
    copied = texts.where(F.col("copied") & (F.col("words") >= min_words)).select(*text, F.lit(1).alias("copies"))
    found = per.join(runs, text, "full").join(copied, text, "full").join(texts.select(*text, "key"), text).withColumnRenamed("doc_id", "first")
    none = F.array().cast("array<bigint>")
    whole = (F.col("doc_id") != F.col("first")) & F.col("copies").isNotNull()
    n = lambda *names: sum((F.coalesce(c, F.lit(0)) for c in names), F.lit(0).cast("bigint"))
    out = rows.join(found, "key").where((F.col("doc_id") == F.col("first")) | whole)
    return out.select(
        "doc_id", "key", n("n_paras", "n_runs", "copies").alias("n_repeated"), F.when(whole, F.lit(1).cast("bigint")).otherwise(n("n_gone", "n_cut")).alias("n_removed"),
        F.array_sort(F.array_union(F.array_union(F.coalesce("para_firsts", none), F.coalesce("firsts", none)), F.when(F.col("copies").isNotNull(), F.array("first")).otherwise(none))).alias("first_docs"),
        whole.alias("whole"), F.when(F.size("gone") > 0, F.col("gone")).alias("gone"), F.when(F.size("spans") > 0, F.col("spans")).alias("spans"),
    )


def marked(docs: DataFrame, min_words: int = MIN_WORDS) -> tuple[DataFrame, dict[str, str]]:
    """``docs`` with the columns of ``marks`` and the text that is left, under names that clash with none of its own; these names."""
    known = ["doc_id", "key", "n_repeated", "n_removed", "first_docs", "whole", "gone", "spans"]
    name = dict(zip([*known, "own", "left", "maybe"], fresh(docs.columns, *known, "own", "left", "maybe"), strict=True))
    own = docs.select("doc_id", "text", F.md5(F.col("text").cast("binary")).alias("key")).where("doc_id is not null and text is not null").withColumn("t", short("key"))
    found, seen = observed(marks(own, min_words).toDF(*(name[c] for c in known)), F.count(F.lit(1)).alias("n"))
    keyed = docs.withColumn(name["own"], F.md5(F.col("text").cast("binary")))
    at = [name["doc_id"], name["key"]]
    keyed = sifted(keyed, ["doc_id", name["own"]], found, seen["n"] or 0, at, name["maybe"])
    met = keyed.where(name["maybe"]).join(found.hint("merge"), (F.col("doc_id") == F.col(at[0])) & (F.col(name["own"]) == F.col(at[1])), "left")
    met = met.unionByName(keyed.where(~F.col(name["maybe"])), allowMissingColumns=True)  # these rows are not shuffled
    some = F.col(name["gone"]).isNotNull() | F.col(name["spans"]).isNotNull()
    cut = cut_texts(F.when(some & ~F.col(name["whole"]), F.col("text")), F.col(name["gone"]), F.col(name["spans"]))
    return met.withColumn(name["left"], F.when(F.col(name["whole"]), F.lit("")).when(some, cut).otherwise(F.col("text"))), name


def drop_repeats(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """``docs`` without later occurrences of a repeated passage; every row stays."""
    met, name = marked(docs, min_words)
    return met.select(*(F.col(name["left"]).alias("text") if c == "text" else F.col(c) for c in docs.columns))


def report(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """One row a document: how many repeated passages it holds and how many of them are removed, the documents of their first places, and the text that is left."""
    met, name = marked(docs.select("doc_id", "text"), min_words)
    none = F.array().cast("array<bigint>")
    return met.select(
        "doc_id", F.coalesce(name["n_repeated"], F.lit(0)).cast("bigint").alias("n_repeated"), F.coalesce(name["n_removed"], F.lit(0)).cast("bigint").alias("n_removed"),
        F.coalesce(name["first_docs"], none).alias("first_docs"), F.col(name["left"]).alias("text"),
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(read(spark, sf_dir, "documents"))
