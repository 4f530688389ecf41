"""Line dedup with overlapping three-line windows, in DataFrame functions only.

Lines are what newlines separate. Each run of three consecutive lines that are not all blank is a
window; windows are equal if two 64-bit hashes of their lines are. The first occurrence by (doc_id,
position) stays, and every line that a later occurrence covers goes, so overlapping later windows
merge into longer cuts. Texts of fewer than three lines, empty texts and nulls have no window and stay
as they are. Rows that repeat a doc_id are one document. A null doc_id takes no part. Further columns
stay, whatever their names. An empty table gives an empty result.

Frequent windows are pre-aggregated to their first place before anything is joined, and only
windows that occur twice meet the rows again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .textkit import fresh, read

SPAN = 3


def windows(docs: DataFrame) -> DataFrame:
    """doc_id, pos, h of every window; h holds two hashes."""
    cut = docs.where("doc_id is not null").select("doc_id", F.split("text", "\n").alias("ls"), F.size(F.split("text", "\n")).alias("n")).where(F.col("n") >= SPAN)

    def hashed(i: F.Column) -> F.Column:
        lines = [F.element_at("ls", i + k) for k in range(SPAN)]
        return F.when(F.length(F.trim(F.concat(*lines))) > 0, F.struct(F.xxhash64(*lines).alias("a"), F.xxhash64(F.lit("again"), *lines).alias("b")))

    spots = cut.select("doc_id", F.posexplode(F.transform(F.sequence(F.lit(1), F.col("n") - SPAN + 1), hashed)).alias("pos", "h"))
    return spots.where("h is not null").select("doc_id", "pos", F.col("h.a").alias("a"), F.col("h.b").alias("b"))


def cut_lines(docs: DataFrame) -> tuple[DataFrame, str, str]:
    """``docs`` with two further columns, whose names are returned too: its lines, and the positions that stay (null: all of them)."""
    lines, left, own, at = fresh(docs.columns, "lines", "left", "own", "at")
    spots = windows(docs.select("doc_id", "text"))
    again = spots.groupBy("a", "b").agg(F.min(F.struct("doc_id", "pos")).alias("first"), F.max(F.struct("doc_id", "pos")).alias("last")).where("first <> last").select("a", "b", "first")
    later = spots.join(again, ["a", "b"]).where(F.struct("doc_id", "pos") > F.col("first"))
    gone = later.groupBy(F.col("doc_id").alias(own)).agg(F.collect_set("pos").alias(at))
    rows = docs.withColumn(lines, F.split("text", "\n")).join(gone, F.col("doc_id") == F.col(own), "left")
    covered = F.flatten(F.transform(F.col(at), lambda p: F.array(*(p + F.lit(k) for k in range(SPAN)))))
    return rows.withColumn(left, F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), covered)).drop(own, at), lines, left


def _text(lines: str, left: str) -> F.Column:
    return F.when(F.col(left).isNull(), F.col("text")).otherwise(F.array_join(F.transform(F.col(left), lambda i: F.element_at(F.col(lines), i + 1)), "\n"))


def drop_lines(docs: DataFrame) -> DataFrame:
    cut, lines, left = cut_lines(docs)
    return cut.withColumn("text", _text(lines, left)).select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut, lines, left = cut_lines(read(spark, sf_dir, "documents").select("doc_id", "text"))
    n = F.when(F.col("text").isNull(), F.lit(0)).otherwise(F.size(lines))
    return cut.select(
        "doc_id", n.cast("bigint").alias("n_lines"), F.when(F.col(left).isNull(), F.lit(0)).otherwise(n - F.size(left)).cast("bigint").alias("n_removed"),
        F.md5(F.coalesce(_text(lines, left), F.lit("")).cast("binary")).alias("text_md5"),
    )


SQL = """
with d as (select doc_id, text, string_split(text, chr(10)) ls from documents),
p as (select doc_id, ls, unnest(generate_series(1, len(ls) - 2)) pos from d where len(ls) >= 3 and doc_id is not null),
w as (select doc_id, pos, ls[pos] || chr(10) || ls[pos + 1] || chr(10) || ls[pos + 2] s from p where length(trim(ls[pos] || ls[pos + 1] || ls[pos + 2])) > 0),
r as (select doc_id, pos, rank() over (partition by s order by doc_id, pos) k from w),
g as (select distinct doc_id, unnest([pos, pos + 1, pos + 2]) pos from r where k > 1),
l as (select doc_id, unnest(ls) line, unnest(generate_series(1, len(ls))) pos from d),
t as (select l.doc_id, count(*) n_lines, count(g.pos) n_removed, coalesce(string_agg(l.line, chr(10) order by l.pos) filter (g.pos is null), '') text
      from l left join g on g.doc_id = l.doc_id and g.pos = l.pos group by 1)
select d.doc_id, coalesce(n_lines, 0)::bigint n_lines, coalesce(n_removed, 0)::bigint n_removed, md5(coalesce(t.text, '')) text_md5
from d left join t on t.doc_id = d.doc_id
"""
