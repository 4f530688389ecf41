"""The multiplicative recurrence for non-negative linear-link Poisson regressions, one per target.

w'[k,j] = w[k,j] * (sum over examples of y x / mu) / u[j], with mu the example's mean at the present
weights. Only examples with y > 0 enter the sum, u does not change, and rows of different targets do
not meet, so a step is one join, one aggregate by (k, j) and a division. Three plans give the same
step:

long       two joins over (eid, j), (eid, k) and (k, j); plain relational, and the shape of its SQL;
vector     active (example, target) rows are dealt by target, or by target and salt for frequent ones;
           each share begins with the target's weights, which a task spreads into one dense vector at
           a time, and emits sums by (k, j), so that nothing of size d m meets anywhere;
broadcast  the weights, if d m 8 bytes are within a bound, go to all workers as a matrix; each task
           sums its share by (k, j) before one small shuffle. ``flush_limit`` bounds that share.

``fit`` picks broadcast while the matrix is within MATRIX_BYTES and vector beyond it, where the
weights are checkpointed each step, so that no lineage grows. Under broadcast the examples are packed
once into flat arrays, which all steps read; while they need at most ONE_TASK products a step, one task
does all steps, so that no step waits for a job.
"""

from __future__ import annotations

import tempfile
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import init_weights

MATRIX_BYTES = 64 << 20

#: Products of a weight and a count in a step up to which one task does all steps, and of those that are expanded at once.
ONE_TASK, AT_ONCE = 8_000_000, 1_000_000

#: Shares a target's rows are dealt into by default, so that a frequent target is no single task.
SALTS = 4


def bigram_key(k: Column | str, j: Column | str) -> Column:
    """Target in the high and feature in the low 32 bits of one number; j must not be negative."""
    k, j = (F.col(c) if isinstance(c, str) else c for c in (k, j))
    return F.shiftleft(k.cast("bigint"), 32).bitwiseOR(j.cast("bigint"))


def key_target(c: Column | str) -> Column:
    return F.shiftright(F.col(c) if isinstance(c, str) else c, 32).cast("int")


def key_feature(c: Column | str) -> Column:
    return (F.col(c) if isinstance(c, str) else c).bitwiseAND(F.lit(0xFFFFFFFF).cast("bigint")).cast("int")


def means(x: DataFrame, y: DataFrame, w: DataFrame) -> DataFrame:
    """eid, k, y, mu of active pairs."""
    mu = y.join(x, "eid").join(w, ["k", "j"]).groupBy("eid", "k").agg(F.sum(F.col("w") * F.col("x")).alias("mu"))
    return y.join(mu, ["eid", "k"])


def numerators_long(x: DataFrame, y: DataFrame, w: DataFrame) -> DataFrame:
    """k, j, num."""
    ratio = means(x, y, w).select("eid", "k", F.try_divide("y", "mu").alias("r"))
    return ratio.join(x, "eid").groupBy("k", "j").agg(F.sum(F.col("r") * F.col("x")).alias("num"))


def pairs(examples: DataFrame) -> DataFrame:
    """k, y, xi, xv of active (example, target) pairs."""
    return examples.select("xi", "xv", F.inline(F.arrays_zip(F.col("yi").alias("k"), F.col("yv").alias("y")))).select("k", "y", "xi", "xv").where("y > 0")


def weight_vectors(w: DataFrame) -> DataFrame:
    """k, xi, xv: each target's weights as parallel arrays of features and weights."""
    return w.groupBy("k").agg(F.sort_array(F.collect_list(F.struct("j", "w"))).alias("c")).select("k", F.col("c.j").alias("xi"), F.col("c.w").alias("xv"))


def weight_maps(w: DataFrame) -> DataFrame:
    """k, wm: each target's weights as a map, for the product of two sparse vectors."""
    return w.groupBy("k").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("j", "w")))).alias("wm"))


def dot_map(wm: Column, xi: Column, xv: Column) -> Column:
    """Sparse example times sparse weights, which searches the weights for each feature: the baseline of the dense vector."""
    zero = F.lit(0.0)
    products = F.zip_with(xi, xv, lambda j, v: F.coalesce(F.try_element_at(wm, j), zero) * v)
    return F.aggregate(products, zero, lambda a, p: a + p)


def dealt(examples: DataFrame, w: DataFrame, salts: int = SALTS) -> DataFrame:
    """k, part, y, xi, xv: active pairs and, first of each share (k, part), the target's weights with a null y.

    ``salts`` of 1 deals by target alone; more deal each target's pairs at random over so many shares, to all of which its weights go.
    """
    part = F.pmod(F.xxhash64("xi", "xv", "y"), F.lit(salts)).cast("int")
    rows = pairs(examples).select(F.col("k").cast("int").alias("k"), part.alias("part"), F.col("y").cast("double").alias("y"), "xi", "xv")
    vectors = weight_vectors(w).select(F.col("k").cast("int").alias("k"), F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("part"), F.lit(None).cast("double").alias("y"), "xi", "xv")
    return rows.unionByName(vectors).repartition("k", "part").sortWithinPartitions("k", "part", F.col("y").asc_nulls_first())


def sum_shares(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """k, j, num of each run of rows of one target; the target's weights lie in one dense vector while its rows pass."""
    own, dense = None, np.zeros(0)
    for b in frames:
        if not len(b):
            continue
        k, part, y = b["k"].to_numpy(np.int64), b["part"].to_numpy(np.int64), b["y"].to_numpy(np.float64)
        cuts = np.flatnonzero(np.append(True, (np.diff(k) != 0) | (np.diff(part) != 0) | np.isnan(y[1:])))
        for lo, hi in zip(cuts, np.append(cuts[1:], len(b)), strict=True):
            if np.isnan(y[lo]):  # a share begins
                j = np.asarray(b["xi"].iloc[lo], np.int64)
                own, dense = (k[lo], part[lo]), np.zeros(int(j.max(initial=-1)) + 1)
                dense[j] = np.asarray(b["xv"].iloc[lo], np.float64)
                lo += 1
            if lo >= hi or own != (k[hi - 1], part[hi - 1]):  # a target without weights has no mean
                continue
            n = b["xi"].iloc[lo:hi].map(len).to_numpy()
            j, v = np.concatenate(b["xi"].iloc[lo:hi].to_numpy()).astype(np.int64), np.concatenate(b["xv"].iloc[lo:hi].to_numpy()).astype(np.float64)
            row = np.repeat(np.arange(hi - lo), n)
            mu = np.bincount(row, weights=np.where(j < len(dense), dense[np.minimum(j, len(dense) - 1)], 0.0) * v, minlength=hi - lo)
            r = np.divide(y[lo:hi], mu, out=np.zeros(hi - lo), where=mu > 0)
            some, back = np.unique(j, return_inverse=True)
            yield pd.DataFrame({"k": np.int32(k[hi - 1]), "j": some.astype(np.int32), "num": np.bincount(back, weights=r[row] * v)})


def numerators_vector(examples: DataFrame, w: DataFrame, salts: int = SALTS) -> DataFrame:
    return dealt(examples, w, salts).mapInPandas(sum_shares, "k int, j int, num double").groupBy("k", "j").agg(F.sum("num").alias("num"))


def numerators_by_feature(x: DataFrame, y: DataFrame, w: DataFrame) -> DataFrame:
    """The same sums with examples and weights met by feature only, so that means of all targets are made, active or not."""
    mu = x.join(w, "j").groupBy("eid", "k").agg(F.sum(F.col("w") * F.col("x")).alias("mu"))
    ratio = mu.join(y, ["eid", "k"]).select("eid", "k", F.try_divide("y", "mu").alias("r"))
    return ratio.join(x, "eid").groupBy("k", "j").agg(F.sum(F.col("r") * F.col("x")).alias("num"))


def numerators_broadcast(examples: DataFrame, dense: np.ndarray, flush_limit: int = 4_000_000, sent=None) -> DataFrame:
    """``dense``: (d, m) weights. Each task keeps sums by (k, j) and emits them at ``flush_limit`` non-zeros or its end. ``sent``: their broadcast, if made."""
    sent = sent or examples.sparkSession.sparkContext.broadcast(dense)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        w = sent.value
        keys: list[np.ndarray] = []
        sums: list[np.ndarray] = []
        size = 0

        def flush() -> pd.DataFrame:
            key, back = np.unique(np.concatenate(keys), return_inverse=True)
            num = np.bincount(back, weights=np.concatenate(sums), minlength=len(key))
            return pd.DataFrame({"k": (key >> 32).astype(np.int32), "j": (key & 0xFFFFFFFF).astype(np.int32), "num": num})

        for b in frames:
            if not len(b):
                continue
            n = b["xi"].map(len).to_numpy()
            j, v = np.concatenate(b["xi"].to_numpy()).astype(np.int64), np.concatenate(b["xv"].to_numpy()).astype(np.float64)
            row = np.repeat(np.arange(len(b)), n)
            k = b["k"].to_numpy(np.int64)
            p = w[k[row], j] * v
            mu = np.bincount(row, weights=p, minlength=len(b))
            r = np.divide(b["y"].to_numpy(np.float64), mu, out=np.zeros(len(b)), where=mu > 0)
            keys.append((k[row] << 32) | j)
            sums.append(r[row] * v)
            size += len(j)
            if size >= flush_limit:
                yield flush()
                keys, sums, size = [], [], 0
        if keys:
            yield flush()

    parts = pairs(examples).mapInPandas(run, "k int, j int, num double")
    return parts.groupBy("k", "j").agg(F.sum("num").alias("num"))


def packed(examples: DataFrame) -> DataFrame:
    """A row a batch of examples: their counts of features and targets, indices and values as bytes, and ``products``, the products a step makes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            xn, yn = (np.diff(b.column(c).offsets.to_numpy()).astype(np.int32) for c in ("xi", "yi"))
            xi, xv, yi, yv = (b.column(c).flatten().to_numpy(zero_copy_only=False) for c in ("xi", "xv", "yi", "yv"))
            products = int(np.repeat(xn, yn)[yv > 0].sum(dtype=np.int64))
            parts = [xn, xi.astype(np.int32), xv.astype(np.float64), yn, yi.astype(np.int32), yv.astype(np.float64)]
            yield pa.RecordBatch.from_arrays([*(pa.array([a.tobytes()], pa.binary()) for a in parts), pa.array([products], pa.int64())], names=["xn", "xi", "xv", "yn", "yi", "yv", "products"])

    return examples.select("xi", "xv", "yi", "yv").mapInArrow(run, "xn binary, xi binary, xv binary, yn binary, yi binary, yv binary, products bigint")


def unpacked(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, ...]]:
    """For some active pairs at a time, of at most AT_ONCE products if one pair has no more: k and y a pair; the pair, feature and count a product."""
    for r in batch.to_pylist():
        xn, xi, xv, yn, yi, yv = (np.frombuffer(r[c], t) for c, t in (("xn", np.int32), ("xi", np.int32), ("xv", np.float64), ("yn", np.int32), ("yi", np.int32), ("yv", np.float64)))
        row = np.repeat(np.arange(len(yn)), yn)[yv > 0]
        k, y, n = yi[yv > 0].astype(np.int64), yv[yv > 0], xn[row].astype(np.int64)
        start, ends = (np.cumsum(xn, dtype=np.int64) - xn)[row], np.cumsum(n)
        lo = 0
        while lo < len(k):
            hi = max(lo + 1, int(np.searchsorted(ends, ends[lo] - n[lo] + AT_ONCE, "right")))
            of = np.repeat(np.arange(hi - lo), n[lo:hi])
            at = np.arange(len(of)) + np.repeat(start[lo:hi] - (ends[lo:hi] - ends[lo] + n[lo] - n[lo:hi]), n[lo:hi])
            yield k[lo:hi], y[lo:hi], of, xi[at].astype(np.int64), xv[at]
            lo = hi


def add_pairs(dense: np.ndarray | None, pieces: Iterator[tuple[np.ndarray, ...]], num: np.ndarray, fits: np.ndarray, met: np.ndarray) -> None:
    """Adds to ``num`` (d, m) the sums of y x / mu, to ``fits`` and ``met`` (d) each target's y log mu - log y! and its pairs with a mean. None: sums of y x."""
    for k, y, of, j, v in pieces:
        at = k[of] * num.shape[1] + j
        r = y
        if dense is not None:
            mu = np.bincount(of, weights=dense.ravel()[at] * v, minlength=len(k))
            some = mu > 0
            r = np.divide(y, mu, out=np.zeros(len(k)), where=some)
            whole = np.concatenate([[0.0], np.cumsum(np.log(np.arange(1, int(y.max(initial=1)) + 1)))])
            fits += np.bincount(k[some], weights=y[some] * np.log(mu[some]) - whole[np.maximum(y[some].astype(np.int64), 1)], minlength=len(fits))
            met += np.bincount(k[some], minlength=len(met))
        num += np.bincount(at, weights=r[of] * v, minlength=num.size).reshape(num.shape)


def start_from(b: np.ndarray, u: np.ndarray, t: np.ndarray) -> np.ndarray:
    """``init_target`` on dense sums b (d, m) of y x."""
    z = b @ u
    return b * np.divide(t, z, out=np.zeros_like(t), where=z > 0)[:, None]


def stepped(dense: np.ndarray, num: np.ndarray, u: np.ndarray) -> np.ndarray:
    return np.divide(dense * num, u, out=np.zeros_like(dense), where=u > 0)


def fitted_ll(dense: np.ndarray, u: np.ndarray, fits: np.ndarray, met: np.ndarray) -> float:
    return float((fits - dense @ u)[met > 0].sum())


def fit_packed(blocks: DataFrame, dense: np.ndarray | None, u: np.ndarray, t: np.ndarray, steps: int, trace: bool) -> tuple[np.ndarray, list[tuple[int, float]]]:
    """Weights after ``steps`` from ``dense`` (None: from the target start), and with ``trace`` the log-likelihood before the first and after each step."""
    d, m, sc = len(t), len(u), blocks.sparkSession.sparkContext
    few = (blocks.agg(F.sum("products")).first()[0] or 0) <= ONE_TASK
    if few:
        sent = sc.broadcast((dense, u, t))

        def alone(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            (w, u, t), pieces, seen = sent.value, [p for b in batches for p in unpacked(b)], []
            if w is None:
                b, fits, met = np.zeros((d, m)), np.zeros(d), np.zeros(d)
                add_pairs(None, pieces, b, fits, met)
                w = start_from(b, u, t)
            for n in range(steps + trace):
                num, fits, met = np.zeros((d, m)), np.zeros(d), np.zeros(d)
                add_pairs(w, pieces, num, fits, met)
                seen.append(fitted_ll(w, u, fits, met))
                w = stepped(w, num, u) if n < steps else w
            k, j = np.nonzero(w)
            rows = [*zip(k.tolist(), j.tolist(), w[k, j].tolist(), strict=True), *((-1, n, ll) for n, ll in enumerate(seen))]
            yield pa.RecordBatch.from_pandas(pd.DataFrame(rows, columns=["k", "j", "num"]).astype({"k": "int32", "j": "int32", "num": "float64"}), preserve_index=False)

        got = blocks.coalesce(1).mapInArrow(alone, "k int, j int, num double").toPandas()
        sent.destroy()
        out, own = np.zeros((d, m)), got[got["k"] >= 0]
        out[own["k"], own["j"]] = own["num"]
        return out, [(int(n), float(ll)) for n, ll in got[got["k"] < 0][["j", "num"]].sort_values("j").itertuples(index=False)] if trace else []

    def summed(dense: np.ndarray | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        sent = sc.broadcast(dense)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            num, fits, met = np.zeros((d, m)), np.zeros(d), np.zeros(d)
            for b in batches:
                add_pairs(sent.value, unpacked(b), num, fits, met)
            k, j = np.nonzero(num)
            some = np.flatnonzero(met)
            cells = {"k": np.r_[k, some, some], "j": np.r_[j, np.full(len(some), -1), np.full(len(some), -2)], "num": np.r_[num[k, j], fits[some], met[some]]}
            yield pa.RecordBatch.from_pandas(pd.DataFrame(cells).astype({"k": "int32", "j": "int32"}), preserve_index=False)

        got = blocks.mapInArrow(run, "k int, j int, num double").groupBy("k", "j").agg(F.sum("num").alias("num")).toPandas()
        sent.destroy()
        k, j, v = got["k"].to_numpy(), got["j"].to_numpy(), got["num"].to_numpy()
        num, fits, met = np.zeros((d, m)), np.zeros(d), np.zeros(d)
        num[k[j >= 0], j[j >= 0]], fits[k[j == -1]], met[k[j == -2]] = v[j >= 0], v[j == -1], v[j == -2]
        return num, fits, met

    dense, history = start_from(summed(None)[0], u, t) if dense is None else dense, []
    for n in range(steps + trace):
        num, fits, met = summed(dense)
        if trace:
            history.append((n, fitted_ll(dense, u, fits, met)))
        dense = stepped(dense, num, u) if n < steps else dense
    return dense, history


def update(w: DataFrame, num: DataFrame, u: DataFrame, reg: tuple[str, float] | None = None) -> DataFrame:
    """Next weights. l1 adds its strength to u; l2 is the positive root of the penalised surrogate; unit_l1 and unit_l2 rescale vectors."""
    rows = w.join(num, ["k", "j"]).join(u, "j").withColumn("a", F.col("w") * F.col("num"))
    kind, rho = reg or (None, 0.0)
    if kind == "l2" and rho > 0:
        new = (-F.col("u_total") + F.sqrt(F.col("u_total") * F.col("u_total") + 4 * rho * F.col("a"))) / (2 * rho)
    else:
        new = F.try_divide(F.col("a"), F.col("u_total") + F.lit(rho if kind == "l1" else 0.0))
    out = rows.select("k", "j", F.coalesce(new, F.lit(0.0)).alias("w"))
    if kind in ("unit_l1", "unit_l2"):
        size = F.sum("w") if kind == "unit_l1" else F.sqrt(F.sum(F.col("w") * F.col("w")))
        out = out.join(out.groupBy("k").agg(size.alias("z")), "k").select("k", "j", F.try_divide("w", "z").alias("w"))
    return out


def step(x: DataFrame, y: DataFrame, w: DataFrame, u: DataFrame, plan: str = "long", examples: DataFrame | None = None, reg: tuple[str, float] | None = None) -> DataFrame:
    if plan == "long":
        num = numerators_long(x, y, w)
    elif plan == "vector":
        num = numerators_vector(examples, w)
    else:
        num = numerators_broadcast(examples, dense_matrix(w))
    return update(w, num, u, reg)


def shape_of(w: DataFrame) -> tuple[int, int]:
    row = w.agg(F.max("k"), F.max("j")).first()
    return (row[0] or 0) + 1, (row[1] or 0) + 1


def dense_matrix(w: DataFrame, limit: int = MATRIX_BYTES) -> np.ndarray:
    """Weights as (d, m), after a check that they fit in ``limit`` bytes."""
    d, m = shape_of(w)
    if d * m * 8 > limit:
        raise ValueError(f"{d} x {m} weights take more than {limit} bytes; use the vector plan")
    rows, out = w.toPandas(), np.zeros((d, m))
    out[rows["k"].to_numpy(np.int64), rows["j"].to_numpy(np.int64)] = rows["w"].to_numpy(np.float64)
    return out


def log_likelihood(x: DataFrame, y: DataFrame, w: DataFrame, u: DataFrame) -> DataFrame:
    """k, ll: sum of y log mu - log y!, less the sum of w u, which is the sum of all means."""
    fits = means(x, y, w).groupBy("k").agg(F.sum(F.col("y") * F.log("mu") - log_factorial(F.col("y"))).alias("fit"))
    total = w.join(u, "j").groupBy("k").agg(F.sum(F.col("w") * F.col("u_total")).alias("total"))
    return fits.join(total, "k").select("k", (F.col("fit") - F.col("total")).alias("ll"))


def log_factorial(n: Column) -> Column:
    return F.aggregate(F.sequence(F.lit(1), F.greatest(n.cast("int"), F.lit(1))), F.lit(0.0), lambda a, i: a + F.log(i.cast("double")))


def poisson_pmf(n: Column, mu: Column) -> Column:
    return F.exp(n * F.log(mu) - mu - log_factorial(n))


def gradient(x: DataFrame, y: DataFrame, w: DataFrame, u: DataFrame) -> DataFrame:
    """k, j, w, g: derivative of the log-likelihood."""
    num = numerators_long(x, y, w)
    return w.join(num, ["k", "j"], "left").join(u, "j").select("k", "j", "w", (F.coalesce("num", F.lit(0.0)) - F.col("u_total")).alias("g"))


def kkt_residual(grad: DataFrame) -> DataFrame:
    """k, kkt: |g| where w > 0 and max(g, 0) where w = 0, at most."""
    return grad.groupBy("k").agg(F.max(F.when(F.col("w") > 0, F.abs("g")).otherwise(F.greatest("g", F.lit(0.0)))).alias("kkt"))


@dataclass
class Model:
    weights: DataFrame
    feature_totals: DataFrame
    target_totals: DataFrame
    history: list[tuple[int, float]] = field(default_factory=list)

    def save(self, path: str) -> None:
        self.weights.write.mode("overwrite").parquet(f"{path}/weights")
        self.feature_totals.write.mode("overwrite").parquet(f"{path}/feature_totals")
        self.target_totals.write.mode("overwrite").parquet(f"{path}/target_totals")
        spark = self.weights.sparkSession
        spark.createDataFrame(self.history or [(0, 0.0)], "step int, loglik double").write.mode("overwrite").parquet(f"{path}/history")

    @classmethod
    def load(cls, spark, path: str) -> Model:
        read = lambda name: spark.read.parquet(f"{path}/{name}")
        return cls(read("weights"), read("feature_totals"), read("target_totals"), [tuple(r) for r in read("history").orderBy("step").collect()])


def kept(df: DataFrame) -> DataFrame:
    """Checkpointed to the folder the cluster names; a temporary one only in local mode, where one machine does all."""
    sc = df.sparkSession.sparkContext
    if sc.getCheckpointDir() is None:
        named = df.sparkSession.conf.get("spark.checkpoint.dir", None)
        if not named and (not sc.master.startswith("local") or sc.master.startswith("local-cluster")):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="clickbasin-"))
    return df.checkpoint(eager=True)


def first_weights(x, y, u, t, init: str = "target") -> DataFrame:
    if init == "target":
        return init_weights.init_target(x, y, u, t)
    if init.startswith("feature"):
        return init_weights.init_feature(x, y, u, init.partition("_")[2] or "both")
    return {"uniform": init_weights.init_uniform, "random": init_weights.init_random}[init](x, y, u, t)


def fit(x: DataFrame, y: DataFrame, examples: DataFrame, init: str = "target", max_iter: int = 17, tol: float | None = None, reg: tuple[str, float] | None = None,
        plan: str = "auto", warm_start: DataFrame | None = None, trace: bool = False) -> Model:
    """Weights after ``max_iter`` steps, or as soon as the log-likelihood grows by less than ``tol`` of itself."""
    spark = x.sparkSession
    u, t = kept(x.groupBy("j").agg(F.sum("x").alias("u_total"))), kept(y.groupBy("k").agg(F.sum("y").alias("t_total")))
    if plan in ("auto", "broadcast") and reg is None and tol is None and warm_start is None:
        d, m = ((r or 0) + 1 for r in (t.agg(F.max("k")).first()[0], u.agg(F.max("j")).first()[0]))
        if d * m * 8 <= MATRIX_BYTES:
            us, ts = np.zeros(m), np.zeros(d)
            for r in u.collect():  # m numbers, within the bound just checked
                us[r[0]] = r[1]
            for r in t.collect():
                ts[r[0]] = r[1]
            dense = None
            if init != "target":
                rows, dense = first_weights(x, y, u, t, init).toPandas(), np.zeros((d, m))
                dense[rows["k"].to_numpy(np.int64), rows["j"].to_numpy(np.int64)] = rows["w"].to_numpy(np.float64)
            blocks = packed(examples).persist()
            try:
                dense, history = fit_packed(blocks, dense, us, ts, max_iter, trace)
            finally:
                blocks.unpersist()
            k, j = np.nonzero(dense)
            rows = pd.DataFrame({"k": k.astype(np.int32), "j": j.astype(np.int32), "w": dense[k, j]})
            return Model(spark.createDataFrame(rows, "k int, j int, w double"), u, t, history)
    w = first_weights(x, y, u, t, init)
    if warm_start is not None:
        w = w.join(warm_start.withColumnRenamed("w", "w0"), ["k", "j"], "full").select("k", "j", F.coalesce("w0", "w").alias("w"))
    w = kept(w)
    d, m = shape_of(w)
    small = d * m * 8 <= MATRIX_BYTES
    plan = ("broadcast" if small else "vector") if plan == "auto" else plan
    out = Model(w, u, t)

    def note(n: int, w: DataFrame) -> bool:
        if not trace and tol is None:
            return False
        out.history.append((n, float(log_likelihood(x, y, w, u).agg(F.sum("ll")).first()[0])))
        return tol is not None and len(out.history) > 1 and out.history[-1][1] - out.history[-2][1] < tol * abs(out.history[-2][1])

    note(0, w)
    if plan == "broadcast" and reg is None and not trace and tol is None:
        totals = np.zeros(m)
        for r in u.where(F.col("j") < m).collect():  # m numbers, within the bound just checked
            totals[r[0]] = r[1]
        dense = dense_matrix(w)
        for _ in range(max_iter):
            num = np.zeros((d, m))
            sent = spark.sparkContext.broadcast(dense)
            rows = numerators_broadcast(examples, dense, sent=sent).toPandas()
            sent.destroy()
            num[rows["k"], rows["j"]] = rows["num"]
            dense = np.divide(dense * num, totals, out=np.zeros_like(dense), where=totals > 0)
        k, j = np.nonzero(dense)
        out.weights = spark.createDataFrame(pd.DataFrame({"k": k.astype(np.int32), "j": j.astype(np.int32), "w": dense[k, j]}), "k int, j int, w double")
        return out
    for n in range(1, max_iter + 1):
        w = kept(step(x, y, w, u, plan, examples, reg))
        if note(n, w):
            break
    out.weights = w
    return out


def fit_local(x: pd.DataFrame, y: pd.DataFrame, max_iter: int = 17, init: str = "target") -> np.ndarray:
    """The same fit in numpy on one machine: reference, and the non-parallel baseline. x: eid, j, x; y: eid, k, y. (d, m) weights."""
    eids = np.sort(pd.unique(pd.concat([x["eid"], y["eid"]])))
    X = np.zeros((len(eids), int(x["j"].max()) + 1))
    Y = np.zeros((len(eids), int(y["k"].max()) + 1))
    np.add.at(X, (np.searchsorted(eids, x["eid"]), x["j"].to_numpy()), x["x"].to_numpy(float))
    np.add.at(Y, (np.searchsorted(eids, y["eid"]), y["k"].to_numpy()), y["y"].to_numpy(float))
    u, t, b = X.sum(0), Y.sum(0), Y.T @ X
    z = b @ u
    w = b * np.divide(t, z, out=np.zeros_like(t), where=z > 0)[:, None]
    for _ in range(max_iter):
        mu = X @ w.T
        r = np.divide(Y, mu, out=np.zeros_like(Y), where=mu > 0)
        w = np.divide(w * (r.T @ X), u, out=np.zeros_like(w), where=u > 0)
    return w


def fit_in_one_task(x: DataFrame, y: DataFrame, max_iter: int = 17, chunk_bytes: int = 16 << 20) -> DataFrame:
    """k, j, w as ``fit_local``, by one task of one worker; it holds the examples as they are, and a dense share of them of ``chunk_bytes`` at a time."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        sets = [[], [], []], [[], [], []]
        for b in frames:
            for (n, i, v), (a, c) in zip(sets, (("xi", "xv"), ("yi", "yv")), strict=True):
                n.append(b[a].map(len).to_numpy(np.int32))
                i.extend(a.astype(np.int32) for a in b[a])
                v.extend(a.astype(np.float64) for a in b[c])
        if not sets[0][0]:
            return
        flat = [(np.append(0, np.cumsum(np.concatenate(n))), *(np.concatenate(z) if z else np.zeros(0, t) for z, t in ((i, np.int32), (v, np.float64)))) for n, i, v in sets]
        sets = None
        m, d = (int(i.max(initial=0)) + 1 for _, i, _ in flat)
        size, share = len(flat[0][0]) - 1, max(1, chunk_bytes // 8 // (m + d))

        def dense(part: tuple, width: int, lo: int, hi: int) -> np.ndarray:
            at, i, v = part
            out = np.zeros((hi - lo, width))
            out[np.repeat(np.arange(hi - lo), np.diff(at[lo : hi + 1])), i[at[lo] : at[hi]]] = v[at[lo] : at[hi]]
            return out

        def chunks() -> Iterator[tuple[np.ndarray, np.ndarray]]:
            for lo in range(0, size, share):
                hi = min(size, lo + share)
                yield dense(flat[0], m, lo, hi), dense(flat[1], d, lo, hi)

        u, t, b = np.bincount(flat[0][1], weights=flat[0][2], minlength=m), np.bincount(flat[1][1], weights=flat[1][2], minlength=d), np.zeros((d, m))
        for X, Y in chunks():
            b += Y.T @ X
        z = b @ u
        w = b * np.divide(t, z, out=np.zeros_like(t), where=z > 0)[:, None]
        for _ in range(max_iter):
            num = np.zeros((d, m))
            for X, Y in chunks():
                mu = X @ w.T
                num += np.divide(Y, mu, out=np.zeros_like(Y), where=mu > 0).T @ X
            w = np.divide(w * num, u, out=np.zeros_like(w), where=u > 0)
        k, j = np.nonzero(w)
        yield pd.DataFrame({"k": k.astype(np.int32), "j": j.astype(np.int32), "w": w[k, j]})

    return every_example(x, y).coalesce(1).mapInPandas(run, "k int, j int, w double")


def every_example(x: DataFrame, y: DataFrame) -> DataFrame:
    """xi, xv, yi, yv of all examples, also of those without a feature or a target."""
    xs = x.groupBy("eid").agg(F.collect_list("j").alias("xi"), F.collect_list(F.col("x").cast("double")).alias("xv"))
    ys = y.groupBy("eid").agg(F.collect_list("k").alias("yi"), F.collect_list(F.col("y").cast("double")).alias("yv"))
    none = {"xi": "array<int>", "xv": "array<double>", "yi": "array<int>", "yv": "array<double>"}
    return xs.join(ys, "eid", "full").select(*(F.coalesce(F.col(c).cast(t), F.array().cast(t)).alias(c) for c, t in none.items()))
