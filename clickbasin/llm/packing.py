"""Packing token sequences by cutting-stock column generation.

Every document is encoded and ended with id 0, cut into whole sequences and one remainder. Only the
histogram of remainder lengths (fewer rows than a sequence has ids) reaches the driver. There a
linear program over patterns, multisets of lengths that fit a sequence, is solved by a revised
simplex whose columns come from an unbounded knapsack by dynamic programming at the current prices.
A sequence whose length is a power of two needs no padding, so such a pattern costs its own length
and every other one a whole sequence. Whole parts of the solution become patterns; what rounding
leaves over is packed best-fit decreasing, which is at most one sequence a basic pattern.

Pieces of one length are ranked by two-level counts (hashed buckets of bounded size, then offsets),
and a pattern takes the next ranks of each of its lengths, so no group of equal lengths meets in one
task. The pattern table, bounded by the histogram, is broadcast.

A null or empty text is the end id alone. Rows that repeat a doc_id are packed each by itself. An
empty table gives no row. Very long texts are cut like others. Further columns are ignored.
"""

from __future__ import annotations

import functools
import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .textkit import Frames, kept, read, small_batches

WIDTH, CACHE, BUCKET_ROWS = 1024, 250_000, 100_000


class ByteBPE:
    """Ids of byte-level BPE as little-endian 32-bit bytes, cached per blank-separated chunk.

    In a text whose lines are neither empty nor begin, end or are broken by more than single blanks,
    pre-tokens never cross a blank's start or a newline, so each chunk is encoded by itself, with its
    leading blank; any other text goes through the encoder whole.
    """

    def __init__(self, path: str, cache: int = CACHE):
        import base64

        from clickbasin import _tokenizer_assets
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.coder = tiktoken.Encoding("byte_level", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={"<|endoftext|>": len(ranks)})
        self.cache, self.known, self.older, self.first = cache, {}, {}, {}
        self.newline = self.whole("\n")
        self.ends = {c: self.whole(c) for c in ".,;:!?"}

    def whole(self, text: str) -> bytes:
        return self.coder.encode_to_numpy(text, allowed_special="all").astype("<u4", copy=False).tobytes()

    def chunk(self, c: str) -> bytes | None:
        """Bytes of a blank and ``c``; None if ``c`` is empty or begins or ends with white space."""
        if c and c[-1] in self.ends and c[:-1].isalpha():
            return (self.known.get(c[:-1]) or self.fresh(c[:-1])) + self.ends[c[-1]]
        if not c or c[0].isspace() or c[-1].isspace():
            return None
        return self.fresh(c)

    def fresh(self, c: str) -> bytes:
        got = self.older.get(c)
        if got is None:
            got = self.whole(" " + c)
        if len(self.known) >= self.cache:
            self.older, self.known = self.known, {}
        self.known[c] = got
        return got

    def start(self, c: str) -> bytes | None:
        got = self.first.get(c)
        if got is None:
            if not c or c[0].isspace() or c[-1].isspace():
                return None
            if len(self.first) >= self.cache // 8:
                self.first.clear()
            self.first[c] = got = self.whole(c)
        return got

    def encode(self, text: str) -> bytes:
        lines = []
        for line in text.split("\n"):
            first, *rest = line.split(" ")
            parts = [self.start(first)]
            parts += [self.known.get(c) or self.chunk(c) for c in rest]
            if None in parts:
                return self.whole(text)
            lines.append(b"".join(parts))
        return self.newline.join(lines)


@functools.cache
def coder(path: str) -> ByteBPE:
    return ByteBPE(path)


def cut_pieces(path: str, width: int = WIDTH):
    def run(batches: Frames) -> Frames:
        bpe = coder(path)
        for b in batches:
            out = []
            for doc_id, text in zip(b["doc_id"], b["text"], strict=True):
                ids = bpe.encode(text if isinstance(text, str) else "") + b"\x00\x00\x00\x00"
                n = len(ids) // 4
                out.extend((doc_id, at, min(width, n - at), zlib.crc32(ids[4 * at : 4 * (at + width)]), n) for at in range(0, n, width))
            yield pd.DataFrame(out, columns=["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    return run


def price_pattern(prices: np.ndarray, cost: np.ndarray) -> tuple[float, float, np.ndarray]:
    """Largest value minus cost over patterns, the best value per cost, and the pattern's count of each length.

    ``prices[l]`` is the value of one piece of length l (-inf: none); ``cost[t]`` that of a sequence filled to t.
    """
    width = len(cost) - 1
    best, step = np.full(width + 1, -np.inf), np.zeros(width + 1, np.int64)
    best[0] = 0.0
    for t in range(1, width + 1):
        value = prices[1 : t + 1] + best[t - 1 :: -1][:t]
        i = int(value.argmax())
        best[t], step[t] = value[i], i + 1
    gain = best - cost
    gain[0] = -np.inf
    t = int(gain.argmax())
    count = np.zeros(width + 1, np.int64)
    profit, ratio = float(gain[t]), float((best[1:] / cost[1:]).max())
    while t > 0:
        count[step[t]] += 1
        t -= step[t]
    return profit, ratio, count


def sequence_cost(width: int) -> np.ndarray:
    """Ids that a sequence filled to t takes: all of them, but t itself at a power of two."""
    t = np.arange(width + 1)
    return np.where((t & (t - 1)) == 0, t, width) / width


def solve(demand: dict[int, int], width: int = WIDTH, gap: float = 5e-4, most: int = 500) -> tuple[list[tuple[dict[int, int], int]], float]:
    """Patterns with their whole multiplicities that meet ``demand`` (length -> pieces) exactly, and the linear program's lower bound."""
    lens = np.array(sorted(k for k, v in demand.items() if v > 0), np.int64)
    if not len(lens):
        return [], 0.0
    need = np.array([demand[int(k)] for k in lens], np.float64)
    cost_at, m = sequence_cost(width), len(lens)
    columns, x = first_basis(lens, need, width)
    cost = cost_at[(lens @ columns).astype(np.int64)]
    inverse, bound = np.linalg.inv(columns), float(lens @ need) / width
    for _ in range(most):
        duals = cost @ inverse
        prices = np.full(width + 1, -np.inf)
        prices[lens] = duals
        profit, ratio, count = price_pattern(prices, cost_at)
        value = float(cost @ x)
        bound = max(bound, value / max(ratio, 1e-12))
        if profit <= 1e-9 or value - bound <= gap * value:
            break
        a = count[lens].astype(np.float64)
        d = inverse @ a
        up = d > 1e-9
        ratios = np.where(up, x / np.where(up, d, 1.0), np.inf)
        r = int(ratios.argmin())
        if not np.isfinite(ratios[r]):
            break
        theta = ratios[r]
        x = np.maximum(x - theta * d, 0.0)
        x[r] = theta
        pivot = inverse[r] / d[r]
        inverse -= np.outer(d, pivot)
        inverse[r] = pivot
        columns[:, r] = a
        cost[r] = cost_at[int(a @ lens)]
    times = np.floor(x + 1e-7).astype(np.int64)
    left = need.astype(np.int64) - (columns @ times).astype(np.int64)
    while (left < 0).any():  # rounding up by 1e-7 can't take a piece twice
        short = int(np.flatnonzero(left < 0)[0])
        r = int(np.flatnonzero((columns[short] > 0) & (times > 0))[0])
        times[r] -= 1
        left = need.astype(np.int64) - (columns @ times).astype(np.int64)
    out = [({int(k): int(c) for k, c in zip(lens, columns[:, r], strict=True) if c}, int(times[r])) for r in range(m) if times[r]]
    return out + best_fit({int(k): int(n) for k, n in zip(lens, left, strict=True) if n}, width), bound


def first_basis(lens: np.ndarray, need: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Columns and multiplicities of a basic solution: each pattern runs until one of its lengths is used up.

    A pattern is the longest length left and what fills the rest: one length that fits exactly, else a
    pair that does, else the longest that fits. No later pattern has a used-up length, so the columns are
    independent.
    """
    m = len(lens)
    index = {int(k): i for i, k in enumerate(lens)}
    left, alive = need.copy(), set(index)
    columns, x = np.zeros((m, m)), np.zeros(m)
    order = sorted(alive)
    while alive:
        while order[-1] not in alive:
            order.pop()
        pattern, room = [order[-1]], width - order[-1]
        while room:
            if room in alive:
                pattern.append(room)
                break
            fits = [k for k in order if k <= room and k in alive]
            if not fits:
                break
            pair = next((k for k in reversed(fits) if room - k in alive), None)
            pattern.append(fits[-1] if pair is None else pair)
            room -= pattern[-1]
        a = np.zeros(m)
        for k in pattern:
            a[index[k]] += 1
        used = np.flatnonzero(a)
        times = left[used] / a[used]
        r = int(used[times.argmin()])
        columns[:, r], x[r] = a, times.min()
        left -= a * x[r]
        alive.discard(int(lens[r]))
        order = [k for k in order if k in alive] if len(order) > 2 * len(alive) else order
    return columns, x


def best_fit(demand: dict[int, int], width: int) -> list[tuple[dict[int, int], int]]:
    """Best-fit decreasing: each piece goes to the fullest sequence with room."""
    rooms: dict[int, list[dict[int, int]]] = {}
    done: list[dict[int, int]] = []
    for length in sorted(demand, reverse=True):
        for _ in range(demand[length]):
            room = min((r for r in rooms if r >= length), default=None)
            p = {} if room is None else rooms[room].pop()
            if room is not None and not rooms[room]:
                del rooms[room]
            p[length] = p.get(length, 0) + 1
            left = (width if room is None else room) - length
            (rooms.setdefault(left, []) if left else done).append(p)
    return [(p, 1) for p in [*done, *(p for ps in rooms.values() for p in ps)]]


def ranges(patterns: list[tuple[dict[int, int], int]]) -> list[tuple[int, int, int, int, int, int]]:
    """(length, first rank, last rank + 1, pieces a sequence, first sequence, offset) of each pattern's share of a length."""
    taken: dict[int, int] = {}
    out, base = [], 0
    for pattern, times in patterns:
        offset = 0
        for length, per in sorted(pattern.items(), reverse=True):
            lo = taken.get(length, 0)
            taken[length] = lo + per * times
            out.append((length, lo, lo + per * times, per, base, offset))
            offset += per * length
        base += times
    return out


def ranked(pieces: DataFrame, counts: dict[int, int]) -> DataFrame:
    """``pieces`` with ``rank``, from 0 within a length, dealt over buckets of about BUCKET_ROWS."""
    spread = {k: -(-n // BUCKET_ROWS) for k, n in counts.items() if n > BUCKET_ROWS}
    parts = F.coalesce(F.create_map(*[F.lit(x) for kv in spread.items() for x in kv])[F.col("length")], F.lit(1)) if spread else F.lit(1)
    dealt = pieces.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "start"), parts))
    sizes = dealt.groupBy("length", "bucket").count()
    before = sizes.withColumn("before", F.sum("count").over(Window.partitionBy("length").orderBy("bucket")) - F.col("count")).drop("count")
    own = F.row_number().over(Window.partitionBy("length", "bucket").orderBy("doc_id", "start")) - 1
    return dealt.withColumn("own", own).join(before, ["length", "bucket"]).withColumn("rank", F.col("own") + F.col("before")).drop("own", "bucket", "before")


def pack(docs: DataFrame, path: str, width: int = WIDTH) -> DataFrame:
    """One row a piece of ``docs`` (doc_id, text) with its sequence and offset."""
    spark = docs.sparkSession
    small_batches(spark)
    pieces = kept(docs.select("doc_id", "text").mapInPandas(cut_pieces(path, width), "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint"))
    counts = {r[0]: r[1] for r in pieces.groupBy("length").count().collect()}  # at most `width` rows
    patterns, _ = solve({k: n for k, n in counts.items() if k < width}, width)
    rows = ranges([*patterns, ({width: 1}, counts.get(width, 0))])
    schema = "length bigint, lo bigint, hi bigint, per bigint, base bigint, at bigint"
    table = F.broadcast(spark.createDataFrame(pd.DataFrame(rows, columns=["length", "lo", "hi", "per", "base", "at"]).astype("int64"), schema))
    met = ranked(pieces, counts).alias("p").join(table.alias("t"), (F.col("p.length") == F.col("t.length")) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi")))
    nth = F.col("rank") - F.col("lo")
    return met.select(
        "doc_id", "start", F.col("p.length").alias("length"), "ids_crc32", "doc_tokens",
        (F.col("base") + F.floor(nth / F.col("per"))).alias("sequence_id"), (F.col("at") + F.pmod(nth, F.col("per")) * F.col("p.length")).alias("offset"),
    )


def token_file() -> str:
    from clickbasin import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def query(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    return pack(read(spark, sf_dir, "documents"), path or token_file())
