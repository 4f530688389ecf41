"""Shared pieces of the text operators: ASCII-lowered words, 64-bit hashes, shingles, session helpers.

A word is a maximal run outside ``\\x20\\x09-\\x0D`` after lower-casing A-Z. ``bytes.split`` and
``bytes.lower`` do exactly that on UTF-8, so no regular expression runs over the text.
"""

from __future__ import annotations

import gc
import tempfile
from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from py4j.protocol import Py4JJavaError
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType

_PRIME = np.uint64(0x9E3779B97F4A7C15)
_MULT = np.uint64(0xC2B2AE3D27D4EB4F)


def words(text: str | None) -> list[bytes]:
    """Words of a text, as UTF-8 bytes; a null text has none."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def word_hashes(ws: list[bytes]) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh3_64_intdigest, ws), np.uint64, len(ws))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit values."""
    x = (x ^ (x >> np.uint64(32))) * _MULT
    x = (x ^ (x >> np.uint64(29))) * _PRIME
    return x ^ (x >> np.uint64(32))


def five_grams(h: np.ndarray, width: int = 5) -> np.ndarray:
    """Hashes of all runs of ``width`` words, or of the one run if there are fewer words."""
    span = min(width, len(h))
    acc = np.full(len(h) - span + 1, span, np.uint64)
    for i in range(span):
        acc = (acc ^ (acc >> np.uint64(31))) * _PRIME + h[i : len(h) - span + 1 + i]
    return mix(acc)


def shingles_of(h: np.ndarray, width: int = 5) -> np.ndarray:
    """Sorted distinct hashes of ``width``-word shingles, given the words' hashes; fewer words are one shingle, no word gives none."""
    return np.unique(five_grams(h, width)) if len(h) else h


def shingle_set(text: str | None, width: int = 5) -> np.ndarray:
    return shingles_of(word_hashes(words(text)), width)


def signed(x: np.ndarray) -> np.ndarray:
    return x.astype(np.uint64, copy=False).view(np.int64)


def text_or_empty(column: pd.Series) -> list[str]:
    return [t if isinstance(t, str) else "" for t in column]


def small_batches(spark: SparkSession, size: int = 1 << 20) -> None:
    """Bounds what a Python worker gets at once: whole texts are long, so an Arrow batch ends at ``size`` bytes."""
    known = str(spark.conf.get("spark.sql.execution.arrow.maxBytesPerBatch", "64m")).lower().rstrip("b")
    if known.endswith(("m", "g")) or not known.isdigit() or int(known) > size:
        spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(size))


def small_splits(spark: SparkSession, size: int = 16 << 20) -> None:
    """Bounds what a task reads of files: a task that passes whole texts on holds a compressed column of what it reads and another of what it writes."""
    key = "spark.sql.files.maxPartitionBytes"
    if spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(spark.conf.get(key)) > size:
        spark.conf.set(key, str(size))


def shared_dir(spark: SparkSession) -> str:
    """The checkpoint folder: the one the cluster names. A temporary one is made only in local mode, where one machine does all."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not sc.master.startswith("local") or sc.master.startswith("local-cluster") and not named:
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="clickbasin-"))
    return sc.getCheckpointDir()


#: What a JVM calls the command that gives freed native memory back.
TRIM = "systemTrimNativeHeap"


def freed(spark: SparkSession) -> bool:
    """Lets the driver's JVM collect garbage and hand back what it has freed outside its heap; False if it cannot do the latter.

    Plans of many exchanges are compiled and run by hundreds of threads, and the C library keeps for each what it freed.
    """
    gc.collect()  # frames in reference cycles still hold their plans
    gateway = spark.sparkContext._gateway
    lang = gateway.jvm.java.lang
    lang.System.gc()
    given, kinds = gateway.new_array(lang.Object, 4), gateway.new_array(lang.Class, 4)
    for i, kind in enumerate(("javax.management.ObjectName", "java.lang.String", "[Ljava.lang.Object;", "[Ljava.lang.String;")):
        kinds[i] = lang.Class.forName(kind)
    given[0], given[1] = gateway.jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand"), TRIM
    try:  # the server's class is closed to calls from outside, its interface is not
        lang.Class.forName("javax.management.MBeanServer").getMethod("invoke", kinds).invoke(lang.management.ManagementFactory.getPlatformMBeanServer(), given)
    except Py4JJavaError:  # not Linux with glibc, or an older Java
        return False
    return True


def kept(df: DataFrame) -> DataFrame:
    """Writes ``df`` to the shared checkpoint folder, which cuts its lineage and survives lost executors.

    Before that the driver collects plans that nothing refers to any more, whereupon Spark removes the shuffle files and
    checkpoints of finished steps, so that only one step's need room at a time.
    """
    shared_dir(df.sparkSession)
    freed(df.sparkSession)
    return df.checkpoint(eager=True)


def observed(df: DataFrame, *measures: Column) -> tuple[DataFrame, dict]:
    """``kept(df)`` and the aggregates ``measures`` over its rows, gathered in the same run."""
    seen = Observation()
    return kept(df.observe(seen, *measures)), seen.get


def beside(rows: DataFrame, small: DataFrame, on: str | list[str] | Column, how: str = "inner", most: int = 12 << 20) -> DataFrame:
    """Joins ``rows`` with the distinct keys of ``small``, which is broadcast up to ``most`` bytes, so that long rows are not shuffled; beyond that both are."""
    width = sum((F.coalesce(F.size(f.name), F.lit(0)) * 8 + 16 if isinstance(f.dataType, ArrayType) else F.lit(32) for f in small.schema), F.lit(0))
    small, found = observed(small, F.sum(width.cast("bigint")).alias("bytes"))
    return rows.join(F.broadcast(small) if (found["bytes"] or 0) <= most else small, on, how)


#: Bits of a block of ``sifted``, bits a key sets and is given, and most blocks (16 MB in all).
BLOCK, PROBES, BITS_A_KEY, MOST_BLOCKS = 32768, 4, 12, 4096


def _spots(keys: list[str], blocks: int) -> tuple[Column, list[Column]]:
    """The block of a key and its bits there."""
    h = F.xxhash64(F.lit(PROBES), *keys)
    return F.pmod(F.xxhash64(*keys), F.lit(blocks)), [F.shiftrightunsigned(h, 15 * i).bitwiseAND(F.lit(BLOCK - 1)) for i in range(PROBES)]


def sifted(rows: DataFrame, keys: list[str], small: DataFrame, n: int, small_keys: list[str], name: str) -> DataFrame:
    """``rows`` with a boolean column ``name``, false only where none of the ``n`` rows of ``small`` has the same key.

    A blocked Bloom filter: its blocks are broadcast, at most MOST_BLOCKS of 4 KB whatever ``n`` is. With more keys than that fits,
    more rows are true by mistake, and none is lost.
    """
    blocks = min(MOST_BLOCKS, max(1, -(-n * BITS_A_KEY // BLOCK)))
    at, bits, held = fresh([*rows.columns, name], "block", "bits", "held")
    block, places = _spots(small_keys, blocks)
    made = small.select(block.alias(at), F.array(*places).alias(bits)).repartition(at).select(at, F.explode(bits).alias(bits))
    made = made.groupBy(at).agg(F.bitmap_construct_agg(bits).alias(held))
    block, places = _spots(keys, blocks)
    byte = lambda p: F.conv(F.hex(F.substr(F.col(held), (F.shiftright(p, 3) + 1).cast("int"), F.lit(1))), 16, 10).cast("bigint")
    every = [F.getbit(byte(p), p.bitwiseAND(F.lit(7)).cast("int")) == 1 for p in places]
    met = rows.withColumn(at, block).join(F.broadcast(made.withColumnRenamed(at, bits)), F.col(at) == F.col(bits), "left")
    return met.select(*rows.columns, F.coalesce(every[0] & every[1] & every[2] & every[3], F.lit(False)).alias(name))


def among(rows: DataFrame, small: DataFrame, on: list[str]) -> DataFrame:
    """Joins long ``rows`` with ``small`` on equal columns, at every size by a shuffle of only those rows that ``sifted`` lets through."""
    small, found = observed(small, F.count(F.lit(1)).alias("n"))
    (maybe,) = fresh(rows.columns, "maybe")
    return sifted(rows, on, small, found["n"] or 0, on, maybe).where(maybe).drop(maybe).join(small.hint("merge"), on)


def remainder(doc_id: str | Column, parts: int) -> Column:
    """crc32 of the id as text, modulo ``parts``."""
    c = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return F.crc32(c.cast("string").cast("binary")) % F.lit(parts)


def fresh(taken: list[str], *names: str) -> list[str]:
    """Column names like ``names`` that clash with none of ``taken``, whatever the case."""
    used, out = {t.lower() for t in taken}, []
    for n in names:
        while n.lower() in used:
            n += "_"
        used.add(n.lower())
        out.append(n)
    return out


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{table}.parquet")


Frames = Iterator[pd.DataFrame]
