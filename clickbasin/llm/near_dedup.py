"""Near-duplicate documents by b-bit MinHash.

Empty or null texts have an empty set and link with nothing. Equal sets, by 128 bits and their size,
are one class, met once. Rows that repeat a doc_id are one document: their classes are linked, and so
is whatever links with any of them. A null doc_id links with nothing and is kept. An empty table
gives an empty result; further columns are ignored by the query and kept by ``drop_near``.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import banding
from .textkit import Frames, beside, kept, read, shingle_set, signed, small_batches

#: Similarity of linked documents.
LIMIT_NUM, LIMIT_DEN = 85, 100

CLASS = ["k1", "k2", "n"]


def signatures(lanes: int, rows: int):
    def run(batches: Frames) -> Frames:
        for b in batches:
            sets = [shingle_set(t if isinstance(t, str) else None) for t in b["text"]]
            some = [i for i, s in enumerate(sets) if len(s)]
            k1, k2 = np.zeros(len(sets), np.int64), np.zeros(len(sets), np.int64)
            bands, sig = [[] for _ in sets], [[] for _ in sets]
            if some:
                own = [sets[i] for i in some]
                keys, made = np.array(banding.set_keys(own), np.int64), banding.sketches(own, lanes, rows, banding.SIGNED_LANES)
                k1[some], k2[some] = keys[:, 0], keys[:, 1]
                for i, x, y in zip(some, *made, strict=True):
                    bands[i], sig[i] = x, y
            yield pd.DataFrame({"doc_id": b["doc_id"], "k1": k1, "k2": k2, "n": [len(s) for s in sets], "bands": bands, "sig": sig})

    return run


def full_sets(batches: Frames) -> Frames:
    """id, s of the rows whose set is the class they were chosen for: a repeated doc_id may have several texts."""
    for b in batches:
        out = []
        for i, text, *key in zip(b["id"], b["text"], b["k1"], b["k2"], strict=True):
            s = shingle_set(text if isinstance(text, str) else None)
            if len(s) and banding.set_keys([s]) == [tuple(key)]:
                out.append((i, signed(s)))
        yield pd.DataFrame(out, columns=["id", "s"])


def near_components(docs: DataFrame, num: int = LIMIT_NUM, den: int = LIMIT_DEN) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row of ``docs`` (doc_id, text)."""
    small_batches(docs.sparkSession)
    docs = docs.select("doc_id", "text")
    lanes, rows = banding.tuned(num / den)
    base = kept(docs.mapInPandas(signatures(lanes, rows), "doc_id bigint, k1 bigint, k2 bigint, n bigint, bands array<bigint>, sig array<bigint>"))
    own = base.where("n > 0 and doc_id is not null")
    classes = own.groupBy(CLASS).agg(F.min("doc_id").alias("rep"), F.first("bands").alias("bands"), F.first("sig").alias("sig"))
    classes = kept(classes.withColumn("id", F.monotonically_increasing_id()))

    def sets(ids: DataFrame) -> DataFrame:
        chosen = classes.join(ids, "id", "left_semi").select(F.col("rep").alias("doc_id"), "id", "k1", "k2")
        return beside(docs, chosen, "doc_id").mapInPandas(full_sets, "id bigint, s array<bigint>").dropDuplicates(["id"])

    known = own.select("doc_id", *CLASS).join(classes.select(*CLASS, "id"), CLASS)
    same = known.groupBy("doc_id").agg(F.min("id").alias("a"), F.max("id").alias("z"), F.collect_set("id").alias("ids")).where("a <> z")
    same = same.select("a", F.explode("ids").alias("b")).where("a <> b")
    roots = banding.link_components(classes.select("id", "n", "bands", "sig"), sets, num, den, banding.SIGNED_LANES, banding.slack_of(num / den, banding.SIGNED_LANES), given=same)
    rooted = classes.select(*CLASS, "rep", "id").join(roots, "id", "left").withColumn("root", F.coalesce("root", "id"))
    least = rooted.groupBy("root").agg(F.min("rep").alias("component_id"))
    places = rooted.join(least, "root").select(*CLASS, "component_id")
    linked = own.select("doc_id", *CLASS).join(places, CLASS).select("doc_id", F.col("n").alias("n_shingles"), "component_id")
    alone = base.where("not (n > 0 and doc_id is not null)").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
    return linked.unionByName(alone).withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def drop_near(docs: DataFrame, num: int = LIMIT_NUM, den: int = LIMIT_DEN) -> DataFrame:
    """The rows of ``docs`` that stand for their group: the smallest doc_id of each component."""
    gone = near_components(docs, num, den).where("not kept").select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_components(read(spark, sf_dir, "documents"))
