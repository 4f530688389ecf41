"""Connected components over an edge table: by one task if there are few edges, else by alternating large-star and small-star contraction.

A round of contraction takes eight stages of as many tasks as there are shuffle partitions, however few the edges are, so
one task joins up to ``FEW_EDGES``. With more, every round groups by vertex with a partial aggregate
and joins the minimum back, so a vertex with a third of all edges is pre-aggregated on the map side
and the join may be split by AQE. Edges stay on the executors; the driver sees one count and one
checksum a round, gathered while the round is written to the shared folder.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textkit import Frames, kept, observed

#: Edges, of 16 bytes each, that one task joins by itself; more of them go through rounds on all executors.
FEW_EDGES = 1 << 18


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Vertices of ``edges`` with the smallest vertex they reach: columns ``id``, ``root``.

    Self loops, nulls and repeated edges are ignored; a vertex without an edge has no row.
    """
    e, seen = _written(edges.where(f"{a} <> {b}").select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct())
    if seen[0] <= FEW_EDGES and {kind for _, kind in e.dtypes} == {"bigint"}:
        return kept(e.coalesce(1).mapInPandas(_joined, "id bigint, root bigint"))
    while seen[0]:
        e, now = _written(_small_star(_large_star(e)))
        if now == seen:
            break
        seen = now
    roots = e.groupBy("u").agg(F.min("v").alias("root")).select(F.col("u").alias("id"), "root")
    return kept(roots.unionByName(roots.select(F.col("root").alias("id"), "root").distinct()))


def _written(e: DataFrame) -> tuple[DataFrame, tuple]:
    out, found = observed(e, F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("sum"))
    return out, (found["n"], found["sum"])


def _joined(batches: Frames) -> Frames:
    """id, root of the vertices of all edges u, v: roots hang themselves on the least root beside them until no edge lies between two."""
    edges = [b.to_numpy(np.int64) for b in batches]
    if not edges:
        return
    ids, at = np.unique(np.concatenate(edges), return_inverse=True)
    ends, root = at.reshape(-1, 2), np.arange(len(ids))
    while len(ends):
        ends = root[ends]
        ends = ends[ends[:, 0] != ends[:, 1]]
        np.minimum.at(root, ends.max(axis=1), ends.min(axis=1))
        while not np.array_equal(root, up := root[root]):
            root = up
    yield pd.DataFrame({"id": ids, "root": ids[root]})


def _large_star(e: DataFrame) -> DataFrame:
    both = e.select("u", "v").unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    hung = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return hung.where("u <> v").distinct()


def _small_star(e: DataFrame) -> DataFrame:
    least = e.groupBy("u").agg(F.min("v").alias("m"))
    hung = e.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    own = least.select("u", F.col("m").alias("v"))
    return hung.unionByName(own).where("u <> v").distinct()
