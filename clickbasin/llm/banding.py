"""b-bit MinHash signatures, bands, and components of linked sets that never list all pairs of a group.

Minima over 32-bit permuted shingle hashes make bands, tuned so that a pair at the limit shares none
with probability 1e-5 at most. Only the two low bits of each minimum are kept, 32 to a word. With C =
1/4 the chance that unrelated minima agree, the estimate is (matches / lanes - C) / (1 - C).

Nodes are distinct sets, and links inside a component change nothing, so candidates come in two
rounds, each confirmed on full sets. In the first every set meets one other: of each bucket the head
is the member that most other sets meet in any bucket, the likely centre of a group of edited copies,
and a set meets the head that most of its buckets name. That joins most of a group, however large,
with one pair a set. The second round is in buckets that still hold several components. There the
members outside the component of most members, the outsiders, meet all members of other components.

With at most ``FEW`` outsiders in a bucket that is at most ``FEW`` pairs a member. With more, shingles
that no set of another component holds bound what a set can share: with u of them, a set of n links
with sets of t*n to (n - u)/t - u shingles only, and with none if that range is empty; two sets share
at most the smaller of their n - u. Outsiders look for partners by size class within their range.
These bounds are exact. What stays quadratic is a large group without a centre, of sets that resemble
each other just under the limit.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .graph import components
from .textkit import beside, kept, mix, observed, signed

#: Minima of which bands are made, at most, and minima whose low bits make a signature.
MOST_LANES, SIGNED_LANES, BITS = 192, 384, 2

#: Bytes of full sets that are broadcast to confirm pairs; beyond it pairs and sets are shuffled.
BROADCAST_SETS = 4 << 20

#: Members outside a bucket's largest component that meet all its members without further bounds.
FEW = 8


def slack_of(limit: float, lanes: int) -> float:
    """4.3 standard deviations of the estimate from ``lanes`` minima at the limit, so that the estimate loses less than a band does."""
    same = limit + (1 - limit) / 2**BITS
    return 4.3 * (same * (1 - same) / lanes) ** 0.5 / (1 - 1 / 2**BITS)


def tuned(limit: float, miss: float = 1e-5, most: int = MOST_LANES) -> tuple[int, int]:
    """(lanes, rows): the longest bands that lose a pair at ``limit`` with probability ``miss`` at most.

    Lanes are a multiple of 32, so that packed words are full; among equal rows the fewest lanes win.
    """
    for rows in range(8, 1, -1):
        for lanes in range(32, most + 1, 32):
            if lanes % rows == 0 and (1 - limit**rows) ** (lanes // rows) <= miss:
                return lanes, rows
    raise ValueError(f"no bands of {most} minima find pairs from a similarity of {limit} on")


def _permutations(seed: int = 20240611) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(seed)
    return (rng.integers(0, 2**31, SIGNED_LANES, dtype=np.uint32) * np.uint32(2) + np.uint32(1), rng.integers(0, 2**32, SIGNED_LANES, dtype=np.uint32))


_A, _B = _permutations()


def minima(shingles: np.ndarray, begins: np.ndarray, lanes: int = SIGNED_LANES, block: int = 4096) -> np.ndarray:
    """Minima, a row a set, of sets that lie end to end in ``shingles`` and start at ``begins``; a block of shingles at a time."""
    x = (shingles ^ (shingles >> np.uint64(32))).astype(np.uint32)
    best = np.full((len(begins), lanes), 0xFFFFFFFF, np.uint32)
    for at in range(0, len(x), block):
        h = _A[:lanes, None] * x[None, at : at + block] + _B[:lanes, None]
        lo = int(np.searchsorted(begins, at, "right")) - 1
        hi = int(np.searchsorted(begins, at + block, "left"))
        part = np.minimum.reduceat(h, np.maximum(begins[lo:hi] - at, 0), axis=1).T
        np.minimum(best[lo:hi], part, out=best[lo:hi])
    return best


def band_keys(best: np.ndarray, rows: int) -> np.ndarray:
    """Keys of each set's bands, a row a set."""
    grid = best.reshape(len(best), -1, rows).astype(np.uint64)
    acc = np.broadcast_to(np.arange(grid.shape[1], dtype=np.uint64) + np.uint64(1), grid.shape[:2])
    for i in range(rows):
        acc = mix(acc * np.uint64(0x100000001B3) + grid[:, :, i])
    return signed(np.ascontiguousarray(acc))


def packed(best: np.ndarray) -> np.ndarray:
    """The two low bits of each scrambled minimum, 32 lanes in a 64-bit word, a row a set."""
    low = ((best ^ (best >> np.uint32(15))) * np.uint32(0x2C1B3C6D)) >> np.uint32(30)
    shifts = np.arange(32, dtype=np.uint64) * np.uint64(BITS)
    return signed(np.bitwise_or.reduce(low.astype(np.uint64).reshape(len(best), -1, 32) << shifts, axis=2))


def laid(sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sets that are not empty, end to end, where each begins, and their sizes."""
    n = np.fromiter(map(len, sets), np.int64, len(sets))
    return (np.concatenate(sets) if sets else np.zeros(0, np.uint64)), np.cumsum(n) - n, n


def set_keys(sets: list[np.ndarray]) -> list[tuple[int, int]]:
    """128 bits that stand for each whole shingle set."""
    flat, begins, n = laid(sets)
    if not len(flat):
        return [(0, 0)] * len(sets)
    s = mix(flat)
    k1 = np.add.reduceat(s, begins)
    k2 = np.bitwise_xor.reduceat(mix(s + np.repeat(n.astype(np.uint64), n)), begins)
    return list(zip(signed(k1).tolist(), signed(k2).tolist(), strict=True))


def sketches(sets: list[np.ndarray], lanes: int, rows: int, more: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Band keys and packed signatures, of ``more`` minima if that is more, of sets that are not empty, a row a set."""
    flat, begins, _ = laid(sets)
    best = minima(flat, begins, max(lanes, more))
    return band_keys(np.ascontiguousarray(best[:, :lanes]), rows), packed(best)


def estimate(x: Column, y: Column, lanes: int) -> Column:
    """Collision-corrected similarity of two packed signatures."""
    odd = F.lit(0x5555555555555555).cast("bigint")
    differ = None
    for i in range(lanes // 32):
        d = x[i].bitwiseXOR(y[i])
        n = F.bit_count(d.bitwiseOR(F.shiftrightunsigned(d, 1)).bitwiseAND(odd))
        differ = n if differ is None else differ + n
    chance = 1 / 2**BITS
    return ((1 - differ / lanes) - chance) / (1 - chance)


def shared_buckets(nodes: DataFrame) -> DataFrame:
    """key, id, members of the buckets that hold two nodes or more. ``nodes``: id, bands."""
    bands = nodes.select("id", F.explode("bands").alias("key"))
    return bands.join(bands.groupBy("key").agg(F.count("*").alias("members")).where("members > 1"), "key")


def first_pairs(shared: DataFrame) -> DataFrame:
    """Each node with the head that most of its buckets name; of a bucket, the node with the most company in all its buckets is the head."""
    company = shared.groupBy("id").agg(F.sum("members").alias("company"))
    heads = shared.join(company, "id").groupBy("key").agg(F.max(F.struct("company", (-F.col("id")).alias("less"))).alias("top"))
    met = shared.join(heads.select("key", (-F.col("top.less")).alias("head")), "key").where("id <> head")
    return met.groupBy("id").agg(F.mode("head", True).alias("a")).select("a", F.col("id").alias("b"))


def mixed_buckets(shared: DataFrame, roots: DataFrame) -> DataFrame:
    """key, id, root, main, outside: the rows of buckets that hold several components, with the component of most members and how many others there are."""
    own = shared.select("key", "id").join(roots, "id", "left").withColumn("root", F.coalesce("root", "id"))
    parts = own.groupBy("key", "root").agg(F.count("*").alias("n"))
    many = parts.groupBy("key").agg(F.sum("n").alias("members"), F.max(F.struct("n", "root")).alias("top"), F.count("*").alias("roots"))
    return own.join(many.where("roots > 1").select("key", F.col("top.root").alias("main"), (F.col("members") - F.col("top.n")).alias("outside")), "key")


def holdings(sets: DataFrame, roots: DataFrame) -> DataFrame:
    """``sets``: id, s array of distinct shingles. id, n, u: the size, and how many shingles no set of another component holds.

    Only those shingles, which the aggregate over all leaves, meet the sets again.
    """
    each = sets.join(roots, "id", "left").select("id", F.coalesce("root", "id").alias("root"), F.explode("s").alias("h"))
    by = each.groupBy("h").agg(F.min("root").alias("lo"), F.max("root").alias("hi"))
    own = each.join(by.where("lo = hi").select("h"), "h").groupBy("id").agg(F.count("*").alias("u"))
    return sets.select("id", F.size("s").cast("bigint").alias("n")).join(own, "id", "left").select("id", "n", F.coalesce("u", F.lit(0)).alias("u"))


def size_class(n: Column) -> Column:
    """Size classes, four to a doubling, so that a range of partners spans few of them; never decreasing in ``n``."""
    return F.floor(F.log2(n) * 4)


def bounded(sets: DataFrame, roots: DataFrame, limit: float) -> DataFrame:
    """id, n, u, lo, hi of the sets that can reach ``limit`` with a set of another component: those have lo to hi shingles."""
    rows = holdings(sets, roots).withColumn("lo", F.col("n") * limit - 1e-6).withColumn("hi", (F.col("n") - F.col("u")) / limit - F.col("u") + 1e-6)
    return rows.where("lo <= hi")


def _met(x: DataFrame, y: DataFrame, on: list[str], limit: float, slack: float, lanes: int, more: Column | None = None) -> DataFrame:
    """Pairs of an outsider in ``x`` and a row of another component in ``y`` that agree on ``on``."""
    cond = (F.col("x.root") != F.col("y.root")) & ((F.col("y.root") == F.col("y.main")) | (F.col("x.id") < F.col("y.id")))
    for c in on:
        cond &= F.col(f"x.{c}") == F.col(f"y.{c}")
    cond &= F.least("x.n", "y.n") >= F.greatest("x.n", "y.n") * limit - 1e-6
    cond &= estimate(F.col("x.sig"), F.col("y.sig"), lanes) >= limit - slack
    cond &= F.lit(True) if more is None else more
    return x.where("root <> main").alias("x").join(y.alias("y"), cond).select(F.least("x.id", "y.id").alias("a"), F.greatest("x.id", "y.id").alias("b"))


def later_pairs(mixed: DataFrame, nodes: DataFrame, full: DataFrame, roots: DataFrame, limit: float, slack: float, lanes: int) -> DataFrame:
    """Pairs that share a bucket, lie in different components, and that neither size nor bounds nor estimate exclude."""
    few = mixed.where(F.col("outside") <= FEW).join(nodes.select("id", "n", "sig"), "id")
    pairs = _met(few, few, ["key"], limit, slack, lanes)
    many = mixed.where(F.col("outside") > FEW)
    if not many.isEmpty():
        bounds = kept(bounded(full.join(many.select("id").distinct(), "id", "left_semi"), roots, limit))
        rows = kept(many.join(bounds, "id").join(nodes.select("id", "bands", "sig"), "id"))
        seek = rows.withColumn("cls", F.explode(F.sequence(size_class(F.greatest("lo", F.lit(1))), size_class(F.greatest("hi", F.lit(1))))))
        common = F.least(F.col("x.n") - F.col("x.u"), F.col("y.n") - F.col("y.u"))
        fits = F.col("x.n").between(F.col("y.lo"), F.col("y.hi")) & (common >= limit * (F.col("x.n") + F.col("y.n") - common) - 1e-6)
        # of the buckets that a pair shares, one gives it: a mixed one whose key comes first
        fits &= F.array_min(F.array_intersect("x.bands", "y.bands")) == F.col("x.key")
        pairs = pairs.unionByName(_met(seek, rows.withColumn("cls", size_class(F.col("n"))), ["key", "cls"], limit, slack, lanes, fits))
    return pairs.distinct()


def promising(pairs: DataFrame, nodes: DataFrame, least: float, lanes: int) -> DataFrame:
    """Drops pairs whose packed estimate lies far below the limit."""
    x, y = nodes.select(F.col("id").alias("a"), F.col("sig").alias("sa")), nodes.select(F.col("id").alias("b"), F.col("sig").alias("sb"))
    return pairs.join(y, "b").join(x, "a").where(estimate(F.col("sa"), F.col("sb"), lanes) >= least).select("a", "b")


def confirm_sets(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """Pairs a, b whose sets (id, s) hold den * |intersection| >= num * |union|."""
    pairs = kept(pairs)
    sets = beside(sets, pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id"))).distinct(), "id", "left_semi")
    x, y = sets.select(F.col("id").alias("a"), F.col("s").alias("sa")), sets.select(F.col("id").alias("b"), F.col("s").alias("sb"))
    if (sets.agg(F.sum(F.size("s") * 8 + 32)).first()[0] or 0) <= BROADCAST_SETS:  # many pairs of few sets
        x, y = F.broadcast(x), F.broadcast(y)
    met = pairs.join(x, "a").join(y, "b").withColumn("both", F.size(F.array_intersect("sa", "sb")))
    return met.where(F.col("both") * den >= num * (F.size("sa") + F.size("sb") - F.col("both"))).select("a", "b")


def link_components(nodes: DataFrame, sets, num: int, den: int, lanes: int, slack: float, given: DataFrame | None = None) -> DataFrame:
    """Components (id, root) of nodes that link at a similarity of num / den or more; a node without a link may have no row.

    ``nodes``: id, n, bands array, sig array, one row for each distinct set, written already. ``sets(ids)`` gives the full sets
    id, s. ``given``: links a, b that hold anyway.
    """
    limit = num / den
    shared = kept(shared_buckets(nodes))
    ids = kept(shared.select("id").distinct())
    full = kept(sets(ids))
    nodes = kept(beside(nodes, ids, "id", "left_semi"))
    found = confirm_sets(promising(first_pairs(shared), nodes, limit - slack, lanes), full, num, den)
    roots = components(found if given is None else found.unionByName(given))
    rows = F.count(F.lit(1)).alias("n")
    mixed, seen = observed(mixed_buckets(shared, roots), rows)
    if not seen["n"]:
        return roots
    more, seen = observed(confirm_sets(later_pairs(mixed, nodes, full, roots, limit, slack, lanes), full, num, den), rows)
    return components(roots.select(F.col("id").alias("a"), F.col("root").alias("b")).unionByName(more)) if seen["n"] else roots
