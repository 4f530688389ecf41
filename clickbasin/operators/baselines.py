"""Baselines: sign-constrained linear regression, gradient and Newton steps, a log-link Poisson fit, and trivial predictors."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from clickbasin.sources.tables import LAYOUT

from .examples import DAY, WindowPlan, unit_hash
from .learner import gradient, kept, log_likelihood, means

FTYPES = [f for f, _ in LAYOUT]


def linear_design(behavior: DataFrame, clicks: DataFrame, users: DataFrame, cut_us: int, history_us: int, response_us: int, half_life_us: int | None = None) -> DataFrame:
    """user_id, n_<type> and r_<type> for six types, y.

    Intensities count a user's events of a type in the history before ``cut_us`` (decayed, if asked); recencies
    are days since the last one, the whole history where there is none. y says if the user clicked in the
    response window after it. ``behavior`` has us and is already restricted to the category modelled.
    """
    past = behavior.where((F.col("us") >= cut_us - history_us) & (F.col("us") < cut_us))
    weight = F.col("cnt").cast("double") if half_life_us is None else F.col("cnt") * F.pow(F.lit(2.0), (F.col("us") - cut_us) / F.lit(float(half_life_us)))
    aggs = []
    for f in FTYPES:
        aggs += [F.sum(F.when(F.col("ftype") == f, weight)).alias(f"n_{f}"), F.max(F.when(F.col("ftype") == f, F.col("us"))).alias(f"l_{f}")]
    wide = users.select("user_id").distinct().join(past.groupBy("user_id").agg(*aggs), "user_id", "left")
    clicked = clicks.where((F.col("us") >= cut_us) & (F.col("us") < cut_us + response_us)).select("user_id").distinct().withColumn("y", F.lit(1.0))
    cols = [F.coalesce(f"n_{f}", F.lit(0.0)).alias(f"n_{f}") for f in FTYPES]
    cols += [(F.coalesce(F.lit(cut_us) - F.col(f"l_{f}"), F.lit(history_us)) / F.lit(float(DAY))).alias(f"r_{f}") for f in FTYPES]
    return wide.join(clicked, "user_id", "left").select("user_id", *cols, F.coalesce("y", F.lit(0.0)).alias("y"))


def categorised(taxonomy: DataFrame) -> DataFrame:
    return taxonomy.select("entity", F.floor(F.col("k_click") / 2).cast("int").alias("cat"))


def categories(named: DataFrame) -> list[int]:
    return [r[0] for r in named.select("cat").distinct().orderBy("cat").collect()]  # categories, not entities


def category_design(behavior: DataFrame, taxonomy: DataFrame, cut_us: int, history_us: int, response_us: int, cats: list[int] | None = None) -> DataFrame:
    """user_id, cat and the columns of ``linear_design`` from events of the category alone, for every user and category.

    An event belongs to the category of the entity it touches; the category of ads is the one clicked on. ``cats``: all categories, if known.
    """
    named = categorised(taxonomy)
    cats = categories(named) if cats is None else cats
    events = behavior.join(named, "entity")
    past = events.where((F.col("us") >= cut_us - history_us) & (F.col("us") < cut_us))
    aggs = []
    for f in FTYPES:
        aggs += [F.sum(F.when(F.col("ftype") == f, F.col("cnt").cast("double"))).alias(f"n_{f}"), F.max(F.when(F.col("ftype") == f, F.col("us"))).alias(f"l_{f}")]
    clicked = events.where((F.col("ftype") == "ad_click") & (F.col("us") >= cut_us) & (F.col("us") < cut_us + response_us)).select("user_id", "cat").distinct().withColumn("y", F.lit(1.0))
    grid = behavior.select("user_id").distinct().select("user_id", F.explode(F.array(*map(F.lit, cats))).alias("cat"))
    wide = grid.join(past.groupBy("user_id", "cat").agg(*aggs), ["user_id", "cat"], "left").join(clicked, ["user_id", "cat"], "left")
    cols = [F.coalesce(f"n_{f}", F.lit(0.0)).alias(f"n_{f}") for f in FTYPES]
    cols += [(F.coalesce(F.lit(cut_us) - F.col(f"l_{f}"), F.lit(history_us)) / F.lit(float(DAY))).alias(f"r_{f}") for f in FTYPES]
    return wide.select("user_id", "cat", *cols, F.coalesce("y", F.lit(0.0)).alias("y"))


NAMES = ["one", *[f"n_{f}" for f in FTYPES], *[f"r_{f}" for f in FTYPES], "y"]


def gram(design: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """a, b, s: sums of products of all pairs of columns, an intercept and y among them; 105 numbers, of each group ``by``, from one pass."""
    first, second = np.triu_indices(len(NAMES))
    kinds = {f.name: f.dataType.simpleString() for f in design.schema}
    columns = [*by, "p", "s"]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """The sums of a batch, by group and number of the pair: as expressions so many are neither compiled nor fast."""
        for b in frames:
            for key, g in b.groupby(list(by), dropna=False) if by else [((), b)]:
                x = np.c_[np.ones(len(g)), g[NAMES[1:]].to_numpy(np.float64)]
                yield pd.DataFrame({**dict(zip(by, key, strict=True)), "p": np.arange(len(first), dtype=np.int32), "s": (x.T @ x)[first, second]})[columns]

    parts = design.select(*by, *NAMES[1:]).mapInPandas(run, ", ".join([*(f"{c} {kinds[c]}" for c in by), "p int", "s double"]))
    names = [F.element_at(F.array(*(F.lit(NAMES[i]) for i in ends)), F.col("p") + 1) for ends in (first, second)]
    return parts.groupBy(*by, "p").agg(F.sum("s").alias("s")).select(*by, names[0].alias("a"), names[1].alias("b"), "s")


def fit_sign_constrained(cells: DataFrame, ad_view: str = "free") -> dict[str, float]:
    """Least squares with intensities >= 0 and recencies <= 0; those of ad views are free or reversed. Exact by an active set on the Gram matrix."""
    return solve_signed([tuple(r) for r in cells.select("a", "b", "s").collect()], ad_view)  # 105 numbers


def solve_signed(cells: list[tuple[str, str, float]], ad_view: str = "free") -> dict[str, float]:
    at, g = {n: i for i, n in enumerate(NAMES)}, np.zeros((14, 14))
    for a, b, s in cells:
        g[at[a], at[b]] = g[at[b], at[a]] = s
    sign = {"one": 0, **{f"n_{f}": 1 for f in FTYPES}, **{f"r_{f}": -1 for f in FTYPES}}
    for n in ("n_ad_view", "r_ad_view"):
        sign[n] = 0 if ad_view == "free" else -sign[n]
    coef = signed_least_squares(g[:13, :13], g[:13, 13], np.array([sign[n] for n in NAMES[:13]]))
    return dict(zip(NAMES[:13], coef.tolist(), strict=True))


def fit_by_category(design: DataFrame) -> dict[int, dict[str, float]]:
    """Coefficients of each category's model; 105 numbers a category reach the driver."""
    cells: dict[int, list] = {}
    for r in gram(design, ("cat",)).collect():
        cells.setdefault(r["cat"], []).append((r["a"], r["b"], r["s"]))
    return {c: solve_signed(x) for c, x in cells.items()}


def predict_by_category(design: DataFrame, coefs: dict[int, dict[str, float]]) -> DataFrame:
    """user_id, cat, y, score."""
    rows = [(c, *[coef[n] for n in NAMES[:13]]) for c, coef in sorted(coefs.items())]
    table = F.broadcast(design.sparkSession.createDataFrame(rows, "cat int, " + ", ".join(f"c_{n} double" for n in NAMES[:13])))  # a row a category
    score = F.col("c_one")
    for n in NAMES[1:13]:
        score = score + F.col(f"c_{n}") * F.col(n)
    return design.join(table, "cat").select("user_id", "cat", "y", score.alias("score"))


def linear_clickability(behavior: DataFrame, taxonomy: DataFrame, train_us: int, test_us: int) -> DataFrame:
    """user_id, cat, score at ``test_us``: long-term times short-term score, each fitted at ``train_us``, one model a category."""
    out, cats = None, categories(categorised(taxonomy))
    for plan in (plan_long, plan_short):
        coefs = fit_by_category(category_design(behavior, taxonomy, **plan(train_us), cats=cats))
        one = predict_by_category(category_design(behavior, taxonomy, **plan(test_us), cats=cats), coefs).select("user_id", "cat", F.greatest("score", F.lit(0.0)).alias("score"))
        out = one if out is None else out.join(one.withColumnRenamed("score", "other"), ["user_id", "cat"]).select("user_id", "cat", (F.col("score") * F.col("other")).alias("score"))
    return out


def signed_least_squares(a: np.ndarray, b: np.ndarray, sign: np.ndarray, ridge: float = 1e-9) -> np.ndarray:
    """Minimises x'Ax / 2 - b'x with sign[i] x[i] >= 0 where sign is not 0 (active set, as in non-negative least squares)."""
    s = np.where(sign == 0, 1, sign).astype(float)
    a = (a + ridge * np.trace(a) / len(a) * np.eye(len(a))) * np.outer(s, s)
    b = b * s
    free = sign == 0
    passive = free.copy()
    x = np.zeros(len(b))

    def solve(p: np.ndarray) -> np.ndarray:
        z = np.zeros(len(b))
        if p.any():
            z[p] = np.linalg.solve(a[np.ix_(p, p)], b[p])
        return z

    x = solve(passive)
    for _ in range(20 * len(b)):
        grad = b - a @ x
        grad[passive] = -np.inf
        k = int(grad.argmax())
        if grad[k] <= 1e-9 * max(1.0, np.abs(b).max()):
            break
        passive[k] = True
        z = solve(passive)
        while (z[passive & ~free] < 0).any():
            bad = passive & ~free & (z < 0)
            step = (x[bad] / np.maximum(x[bad] - z[bad], 1e-300)).min()
            x = x + step * (z - x)
            passive &= free | (x > 1e-14)
            x[~passive] = 0
            z = solve(passive)
        x = z
    return x * s


def predict_linear(design: DataFrame, coef: dict[str, float]) -> DataFrame:
    out = F.lit(coef["one"])
    for n, c in coef.items():
        if n != "one":
            out = out + F.lit(c) * F.col(n)
    return design.select("user_id", "y", out.alias("score"))


def clickability(long: DataFrame, short: DataFrame) -> DataFrame:
    """user_id, score: product of a long-term and a short-term model's scores, floored at 0."""
    a, b = long.select("user_id", F.col("score").alias("sl")), short.select("user_id", F.col("score").alias("ss"))
    return a.join(b, "user_id").select("user_id", (F.greatest("sl", F.lit(0.0)) * F.greatest("ss", F.lit(0.0))).alias("score"))


def gradient_step(x: DataFrame, y: DataFrame, w: DataFrame, u: DataFrame, rate: float) -> DataFrame:
    """One step of projected gradient ascent."""
    return gradient(x, y, w, u).select("k", "j", F.greatest(F.col("w") + F.lit(rate) * F.col("g"), F.lit(0.0)).alias("w"))


def newton_diagonal_step(x: DataFrame, y: DataFrame, w: DataFrame, u: DataFrame, keep: float = 0.0) -> DataFrame:
    """One projected Newton step with the diagonal of the Hessian, - sum of y x^2 / mu^2; a weight falls to ``keep`` of itself at most."""
    r = means(x, y, w).select("eid", "k", (F.col("y") / F.col("mu")).alias("r"), (F.col("y") / (F.col("mu") * F.col("mu"))).alias("h"))
    sums = r.join(x, "eid").groupBy("k", "j").agg(F.sum(F.col("r") * F.col("x")).alias("num"), F.sum(F.col("h") * F.col("x") * F.col("x")).alias("hess"))
    rows = w.join(sums, ["k", "j"]).join(u, "j")
    return rows.select("k", "j", F.greatest(F.col("w") + F.try_divide(F.col("num") - F.col("u_total"), "hess"), F.lit(keep) * F.col("w")).alias("w"))


def gradient_fit(x: DataFrame, y: DataFrame, w: DataFrame, u: DataFrame, steps: int, rate: float) -> DataFrame:
    """Projected gradient ascent, its weights written each step."""
    for _ in range(steps):
        w = kept(gradient_step(x, y, w, u, rate))
    return w


def newton_fit(x: DataFrame, y: DataFrame, w: DataFrame, u: DataFrame, steps: int, scales: tuple[float, ...] = (1.0,)) -> DataFrame:
    """Diagonal Newton steps, their weights written each step. No weight reaches 0, so the mean of an active pair stays above 0.

    Of the ``scales`` of a step each target takes the one of highest likelihood; with the whole step alone the likelihood may fall.
    """
    for _ in range(steps):
        full = newton_diagonal_step(x, y, w, u, keep=0.1)
        w = kept(full) if scales == (1.0,) else best_scale(x, y, w, full, u, scales)
    return w


def best_scale(x: DataFrame, y: DataFrame, w: DataFrame, full: DataFrame, u: DataFrame, scales: tuple[float, ...]) -> DataFrame:
    """k, j, w: for each target the weights between ``w`` and ``full`` of highest likelihood; each scale counts as a target of its own."""
    n = len(scales)
    own = F.col("k") * n + F.col("i")
    steps = F.posexplode(F.array(*map(F.lit, scales))).alias("i", "s")
    both = w.join(full.withColumnRenamed("w", "goal"), ["k", "j"], "left").select("k", "j", "w", F.coalesce("goal", F.lit(0.0)).alias("goal"), steps)
    tried = kept(both.select(own.alias("k"), "j", (F.col("w") + F.col("s") * (F.col("goal") - F.col("w"))).alias("w")))
    labels = y.select("eid", "k", "y", F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("i")).select("eid", own.alias("k"), "y")
    best = log_likelihood(x, labels, tried, u).groupBy(F.floor(F.col("k") / n).alias("t")).agg(F.max_by("k", "ll").alias("k"))
    return kept(tried.join(best, "k").select(F.col("t").cast("int").alias("k"), "j", "w"))


def log_link(design: DataFrame, columns: list[str], label: str, link: str = "log"):
    """Poisson regression with an exponential link by iteratively reweighted least squares; for small numbers of columns."""
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.regression import GeneralizedLinearRegression

    rows = VectorAssembler(inputCols=columns, outputCol="features").transform(design.select(*columns, label))
    return GeneralizedLinearRegression(family="poisson", link=link, labelCol=label, featuresCol="features", maxIter=25, regParam=0.01).fit(rows)


def random_scores(rows: DataFrame) -> DataFrame:
    """Scores from a hash of user, slide and category."""
    return rows.withColumn("score", unit_hash("user_id", "win", "cat"))


def population_scores(rows: DataFrame, ctr: DataFrame) -> DataFrame:
    """Each category's population CTR as every user's score: one point of a curve."""
    return rows.join(F.broadcast(ctr.select("cat", F.col("ctr").alias("score"))), "cat")


def plan_long(cut_us: int) -> dict:
    """Next day's clicks from a month of history."""
    return {"cut_us": cut_us, "history_us": 28 * DAY, "response_us": DAY}


def plan_short(cut_us: int) -> dict:
    """Next hour's clicks from a week of history."""
    return {"cut_us": cut_us, "history_us": 7 * DAY, "response_us": DAY // 24}


__all__ = ["WindowPlan"]
