"""Feature selection by frequency or information, dictionaries, and the index of features."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from clickbasin.sources.tables import LAYOUT


def entity_type(ftype: str = "ftype") -> Column:
    out = None
    for f, e in LAYOUT:
        out = F.when(F.col(ftype) == f, e) if out is None else out.when(F.col(ftype) == f, e)
    return out


def touch_counts(behavior: DataFrame, mode: str = "user") -> DataFrame:
    """etype, entity, touch: distinct users (``user``), occurrences (``event``) or a sketch's estimate of users (``approx``).

    A user has one vote however often it acts, which damps robots. Feature types that share a dictionary
    are counted together. Nothing is sorted: deduplication and counting are hash aggregates.
    """
    rows = behavior.select(entity_type().alias("etype"), "entity", "user_id", "cnt")
    if mode == "event":
        return rows.groupBy("etype", "entity").agg(F.sum("cnt").alias("touch"))
    if mode == "approx":
        return rows.groupBy("etype", "entity").agg(F.approx_count_distinct("user_id").alias("touch"))
    return rows.select("etype", "entity", "user_id").distinct().groupBy("etype", "entity").agg(F.count("*").alias("touch"))


def precut_touch(behavior: DataFrame, thresholds: dict[str, int], slack: float = 0.5) -> DataFrame:
    """Exact touches of those entities whose sketch estimate is not surely under the threshold: the long tail never meets the exact count."""
    likely = select_by_threshold(touch_counts(behavior, "approx"), {k: int(v * slack) for k, v in thresholds.items()}).select("etype", "entity")
    rows = behavior.select(entity_type().alias("etype"), "entity", "user_id").join(likely, ["etype", "entity"], "left_semi")
    return rows.distinct().groupBy("etype", "entity").agg(F.count("*").alias("touch"))


def select_by_threshold(touch: DataFrame, thresholds: dict[str, int]) -> DataFrame:
    keep = F.lit(False)
    for etype, least in sorted(thresholds.items()):
        keep = keep | ((F.col("etype") == etype) & (F.col("touch") >= least))
    return touch.where(keep)


def probe_threshold(touch: DataFrame, etype: str, wanted: int) -> DataFrame:
    """etype, wanted, theta, kept: the smallest threshold that keeps at most ``wanted`` entities, from the histogram of touches."""
    hist = touch.where(F.col("etype") == etype).groupBy("touch").agg(F.count("*").alias("n"))
    over = hist.withColumn("kept", F.sum("n").over(Window.orderBy(F.desc("touch"))))  # one row a distinct touch count
    return over.where(F.col("kept") <= wanted).agg(F.min("touch").alias("theta"), F.coalesce(F.max("kept"), F.lit(0)).alias("kept")).select(F.lit(etype).alias("etype"), F.lit(wanted).cast("bigint").alias("wanted"), "theta", "kept")


def select_top_n(touch: DataFrame, n: int) -> DataFrame:
    """The ``n`` most touched entities of each type, ties by entity."""
    w = Window.partitionBy("etype").orderBy(F.desc("touch"), "entity")
    return touch.withColumn("r", F.row_number().over(w)).where(F.col("r") <= n).drop("r")


def select_by_mi(behavior: DataFrame, targets: DataFrame, users: DataFrame, n: int) -> DataFrame:
    """etype, entity, mi: the ``n`` entities of each type that tell most about having a target, over presence per user.

    ``targets``: user_id of users with a target; ``users``: all users.
    """
    total = users.select("user_id").distinct().agg(F.count("*").alias("n_all"))
    positive = targets.select("user_id").distinct()
    has = behavior.select(entity_type().alias("etype"), "entity", "user_id").distinct().join(positive.withColumn("p", F.lit(1)), "user_id", "left")
    cells = has.groupBy("etype", "entity").agg(F.count("*").alias("n1"), F.count("p").alias("n11"))
    all_pos = positive.agg(F.count("*").alias("n_pos"))
    c = cells.join(F.broadcast(total)).join(F.broadcast(all_pos))

    def part(nxy: Column, nx: Column, ny: Column) -> Column:
        return F.when(nxy > 0, nxy / F.col("n_all") * F.log(nxy * F.col("n_all") / (nx * ny))).otherwise(F.lit(0.0))

    n1, n11, np_, na = F.col("n1"), F.col("n11"), F.col("n_pos"), F.col("n_all")
    mi = part(n11, n1, np_) + part(n1 - n11, n1, na - np_) + part(np_ - n11, na - n1, np_) + part(na - n1 - np_ + n11, na - n1, na - np_)
    scored = c.select("etype", "entity", F.round(mi, 9).alias("mi"))
    w = Window.partitionBy("etype").orderBy(F.desc("mi"), "entity")
    return scored.withColumn("r", F.row_number().over(w)).where(F.col("r") <= n).drop("r")


def build_dictionaries(selected: DataFrame, ranges: int = 64) -> DataFrame:
    """etype, entity, touch, eidx from 0 by falling touch, ties by entity.

    Ranks come in two steps, within a touch count and by the sizes of larger counts, so that no whole
    dictionary is sorted in one task.
    """
    sizes = selected.groupBy("etype", "touch").agg(F.count("*").alias("n"))
    before = sizes.withColumn("before", F.sum("n").over(Window.partitionBy("etype").orderBy(F.desc("touch"))) - F.col("n")).drop("n")
    own = F.row_number().over(Window.partitionBy("etype", "touch").orderBy("entity")) - 1
    return selected.withColumn("own", own).join(before, ["etype", "touch"]).select("etype", "entity", "touch", (F.col("own") + F.col("before")).cast("int").alias("eidx"))


def feature_index(dictionary: DataFrame) -> DataFrame:
    """ftype, entity, j: types in LAYOUT's order, each at the offset that the types before it take."""
    sizes = {r[0]: r[1] for r in dictionary.groupBy("etype").agg(F.count("*")).collect()}  # three rows
    offset, rows = 0, []
    for ftype, etype in LAYOUT:
        rows.append((ftype, etype, offset))
        offset += sizes.get(etype, 0)
    layout = dictionary.sparkSession.createDataFrame(rows, "ftype string, etype string, base int")
    return dictionary.join(F.broadcast(layout), "etype").select("ftype", "entity", (F.col("base") + F.col("eidx")).alias("j"))


def feature_dimension(dictionary: DataFrame) -> DataFrame:
    """m: features of an index over ``dictionary`` (ads twice, pages once, queries three times)."""
    times = F.when(F.col("etype") == "ad", 2).when(F.col("etype") == "page", 1).otherwise(3)
    return dictionary.agg(F.coalesce(F.sum(times), F.lit(0)).alias("m"))


def encode(behavior: DataFrame, index: DataFrame, broadcast_rows: int = 2_000_000) -> DataFrame:
    """Behaviour rows with j instead of names; entities without an index go. The index is broadcast while it is small."""
    small = index.limit(broadcast_rows + 1).count() <= broadcast_rows
    return behavior.join(F.broadcast(index) if small else index, ["ftype", "entity"]).drop("ftype", "entity")


def index_for(behavior: DataFrame, thresholds: dict[str, int]) -> DataFrame:
    return feature_index(build_dictionaries(select_by_threshold(touch_counts(behavior), thresholds)))
