"""Exact top-k inner products by MaxScore over signed integer postings.

A vector's component x becomes floor(1024 x). Each dimension has two posting lists in a shard, of
positive and of negative components. For a query, a list whose products are positive is a term with
a score bound (weight times the list's largest value); the other list of that dimension only lowers
scores and has bound 0. Terms are split where the bounds of the rest sum to less than the k-th best
score so far: vectors in no essential list cannot win, the essential lists are traversed, and the
survivors are probed list by list while partial score plus remaining bounds stay competitive.

Vectors are dense, so a list is a row of magnitudes over all vectors of the shard, zero where one is
not in it, and traversing lists is a product of their weights and rows. All numbers are integers below
2^53 in size, so products in floating point are exact; a query that could exceed that uses integers.

Shards are blocks of rows, so no key gathers more than a block; each gives k rows a query, merged by
score and id. A task starts with the scores of long vectors as bounds, which then grow from shard to
shard. Queries go out in blocks of QUERY_BYTES, one scan a block. Vectors that are null or hold a null
or non-finite component take no part; shorter vectors count as filled up with zeros. Each row of a
repeated id is a candidate; a repeated query id asks once, with its least vector. An empty table gives
no row.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .textkit import Frames, read

K, SCALE, SHARD_ROWS, QUERY_BYTES, SEEDS, GROUP = 10, 1024, 4096, 16 << 20, 64, 8


class Shard:
    """Posting lists of one block of vectors: row d the positive, row width + d the negative components of dimension d, as magnitudes."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray):
        order = np.argsort(ids, kind="stable")
        self.ids, own = ids[order], vectors[order].T
        self.width, self.most = len(own), np.abs(own).sum(axis=0).max(initial=0)
        self.lists = np.concatenate([np.maximum(own, 0), np.maximum(-own, 0)])
        self.bound = self.lists.max(axis=1, initial=0)
        self.long = np.argsort(-np.einsum("ij,ij->j", own.astype(np.float64), own.astype(np.float64)), kind="stable")[:SEEDS]
        self.exact = self.lists.astype(np.float64)

    def best(self, own: int, query: np.ndarray, k: int, floor: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Ids and scores of the k best rows but those with the query's own id; ``floor``: a score known to be reached by k rows elsewhere."""
        lists = self.exact if int(np.abs(query).max(initial=0)) * int(self.most) < 2**53 else self.lists
        dims = np.flatnonzero(query)
        weight = np.abs(query[dims]).astype(lists.dtype)
        good = np.where(query[dims] > 0, dims, dims + self.width)
        bad = np.where(query[dims] > 0, dims + self.width, dims)
        allowed = self.ids != own
        limit = -(2**62) if floor is None else floor
        seeds = self.long[allowed[self.long]]
        if len(seeds) >= k:
            limit = max(limit, int(np.partition(weight @ (lists[np.ix_(good, seeds)] - lists[np.ix_(bad, seeds)]), -k)[-k]))
        order = np.argsort(-weight * self.bound[good], kind="stable")
        good, rise = good[order], weight[order]
        bounds = rise * self.bound[good]
        rest = np.append(np.cumsum(bounds[::-1])[::-1], 0)
        cut = int(np.argmax(rest < limit)) if rest[-1] < limit else len(good)
        acc = rise[:cut] @ lists[good[:cut]] if cut else np.zeros(len(self.ids), lists.dtype)
        # with a limit above 0 a row in no essential list has no score yet and the rest can't lift it to the limit
        live = np.flatnonzero(allowed & (acc + rest[cut] >= limit))
        acc = acc[live]
        for names, up, after in ((good[cut:], rise[cut:], rest[cut:]), (bad, -weight, np.zeros(len(bad) + 1, rest.dtype))):
            for i in range(0, len(names), GROUP):
                part = names[i : i + GROUP]
                acc = acc + up[i : i + GROUP] @ lists[np.ix_(part, live)]
                stay = acc + after[i + len(part)] >= limit
                live, acc = live[stay], acc[stay]
        top = np.lexsort((self.ids[live], -acc))[:k]
        return self.ids[live[top]], acc[top].astype(np.int64)


def filled(rows, least: int = 0) -> np.ndarray:
    """Vectors as a matrix of ``least`` columns or more; short ones end in zeros."""
    width = max([least, *map(len, rows)])
    out = np.zeros((len(rows), width), np.int64)
    for i, r in enumerate(rows):
        out[i, : len(r)] = r
    return out


def search_shards(sent, k: int):
    """A mapInPandas function: the k best of each shard for each query of the broadcast block; bounds grow from shard to shard of a task."""

    def run(batches: Frames) -> Frames:
        asked, weights = sent.value
        best: dict[int, np.ndarray] = {}

        def search(held: list[pd.DataFrame]) -> Frames:
            rows = [v for b in held for v in b["v"]]
            vectors = filled(rows, weights.shape[1])
            shard = Shard(np.concatenate([b["vec_id"].to_numpy(np.int64) for b in held]), vectors)
            found = []
            for own, q in zip(asked.tolist(), filled(weights, vectors.shape[1]), strict=True):
                known = best.get(own)
                ids, scores = shard.best(own, q, k, int(known[-1]) if known is not None and len(known) == k else None)
                if len(ids):
                    merged = scores if known is None else np.concatenate([known, scores])
                    best[own] = -np.sort(-merged)[:k]
                    found.append((own, ids, scores))
            if found:
                yield pd.DataFrame({"query_id": np.repeat([f[0] for f in found], [len(f[1]) for f in found]), "vec_id": np.concatenate([f[1] for f in found]), "score": np.concatenate([f[2] for f in found])})

        held, size = [], 0
        for b in batches:
            for at in range(0, len(b), SHARD_ROWS):
                held.append(b[at : at + SHARD_ROWS])
                size += len(held[-1])
                if size >= SHARD_ROWS:
                    yield from search(held)
                    held, size = [], 0
        if size:
            yield from search(held)

    return run


def quantised(vectors: DataFrame, scale: int = SCALE) -> DataFrame:
    ok = F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != F.lit(float("inf"))))
    v = F.transform("embedding", lambda x: F.floor(x.cast("double") * F.lit(scale)).cast("bigint"))
    return vectors.where(ok).select("vec_id", v.alias("v"))


def top_k(vectors: DataFrame, queries: DataFrame, k: int = K, query_bytes: int = QUERY_BYTES) -> DataFrame:
    """``vectors``, ``queries``: vec_id, v (bigint arrays). query_id, rank, vec_id, score."""
    asked = queries.groupBy("vec_id").agg(F.min("v").alias("v"))
    size = asked.agg(F.sum(F.size("v") * 8 + 16)).first()[0] or 0
    blocks = max(1, -(-int(size) // query_bytes))
    found = None
    for i in range(blocks):
        rows = asked.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == i).orderBy("vec_id").collect()  # a block of queries
        sent = vectors.sparkSession.sparkContext.broadcast((np.array([r[0] for r in rows], np.int64), filled([r[1] for r in rows])))
        part = vectors.mapInPandas(search_shards(sent, k), "query_id bigint, vec_id bigint, score bigint")
        found = part if found is None else found.unionByName(part)
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = quantised(read(spark, sf_dir, "embeddings"))
    return top_k(vectors, vectors.where("vec_id % 100 = 0"))


SQL = """
with v as (select vec_id, list_transform(embedding, lambda x: floor(1024 * x::double)::bigint) v from embeddings
           where vec_id is not null and embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
s as (select q.vec_id query_id, c.vec_id vec_id, list_sum(list_transform(list_zip(q.v, c.v), lambda p: p[1] * p[2]))::bigint score
      from v q join v c on q.vec_id % 100 = 0 and c.vec_id <> q.vec_id),
r as (select *, row_number() over (partition by query_id order by score desc, vec_id)::int rank from s)
select query_id, rank, vec_id, score from r where rank <= 10
"""
