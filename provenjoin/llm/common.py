"""Shared helpers: word rules, materialised tables, exact prefix sums, bitmaps, memory of worker processes."""

from __future__ import annotations

import ctypes
import gc
import math
import tempfile
import uuid
from collections.abc import Callable, Hashable

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: A word is a run of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. A temporary one only where driver and executors are one process."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isDefined():
            return held.get()
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        at = tempfile.mkdtemp(prefix="shared-")
        spark.sparkContext.setCheckpointDir(at)
    return at


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends here, and a
    lost executor costs no recomputation of what came before."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_at = path
    return out


def discard(df: DataFrame) -> None:
    """Delete a materialised table that no later plan reads."""
    path = getattr(df, "_written_at", None)
    if path:
        jvm, conf = df.sparkSession._jvm, df.sparkSession._jsc.hadoopConfiguration()
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(conf).delete(p, True)


def unused(taken: list[str], name: str) -> str:
    """``name``, with further underscores while a column has it (names differ by more than case)."""
    low = {c.lower() for c in taken}
    while name.lower() in low:
        name += "_"
    return name


def n_words(text: Column) -> Column:
    """Words of a text as long; null text has none."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def hex_order(*parts: Column) -> Column:
    """A pseudo-random 60-bit order key that any SQL engine with md5 can repeat."""
    text = F.concat_ws(":", *[F.coalesce(p.cast("string"), F.lit("null")) for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long")


def prefix_sum(df: DataFrame, group: list[str], order: str, ties: list[str], value: str, out: str, n_rows: int, per_bucket: int = 512) -> DataFrame:
    """Add ``out``: the sum of ``value`` over rows of the same group before this one.

    ``order`` must be spread evenly over [0, 2^60). Rows go to buckets by its leading
    bits, so no task ever holds a whole group, however large; bucket totals are
    summed in two levels, each over about the square root of the number of buckets.
    ``df`` is read twice and should be a materialised table.
    """
    bits = max(0, min(40, math.ceil(math.log2(max(1, n_rows) / per_bucket))))
    low = bits // 2
    df = df.withColumn("_b", F.shiftright(F.col(order), 60 - bits))
    total = df.groupBy(*group, "_b").agg(F.sum(value).alias("_v")).withColumn("_t", F.shiftright("_b", low))
    before = (W.unboundedPreceding, -1)
    zero = lambda c: F.coalesce(c, F.lit(0).cast("long"))
    top = total.groupBy(*group, "_t").agg(F.sum("_v").alias("_w"))
    top = top.select(*group, "_t", zero(F.sum("_w").over(W.partitionBy(*group).orderBy("_t").rowsBetween(*before))).alias("_top"))
    base = total.select(*group, "_t", "_b", zero(F.sum("_v").over(W.partitionBy(*group, "_t").orderBy("_b").rowsBetween(*before))).alias("_low"))
    base = base.join(top, [*group, "_t"]).select(*group, "_b", (F.col("_top") + F.col("_low")).alias("_base"))
    own = W.partitionBy(*group, "_b").orderBy(order, *ties).rowsBetween(*before)
    kept = [c for c in df.columns if c not in group and c != "_b"]
    return df.withColumn("_own", zero(F.sum(value).over(own))).join(base, [*group, "_b"]).select(*group, *kept, (F.col("_base") + F.col("_own")).alias(out))


def bitmap_of(df: DataFrame, col: str, bits: int) -> bytes:
    """Bits set at ``col mod bits``, as bytes on the driver: bits / 8 of them, whatever the rows."""
    at = F.pmod(F.col(col), F.lit(bits)) + 1
    rows = df.groupBy(F.bitmap_bucket_number(at).alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(at)).alias("m")).toLocalIterator()
    out = bytearray(max(4096, bits // 8))
    for r in rows:
        out[(r.b - 1) * 4096 : r.b * 4096] = r.m
    return bytes(out)


_kept: dict[Hashable, object] = {}


def kept(key: Hashable, make: Callable[[], object]) -> object:
    """What this worker process keeps from task to task. It keeps one thing: what it has under another key goes first,
    since Spark gives a worker that one operator used to the next one."""
    if key not in _kept:
        give_up()
        _kept[key] = make()
    return _kept[key]


def give_up() -> None:
    """Start or end of a task that keeps nothing: gives back what earlier tasks have kept here."""
    if _kept:
        _kept.clear()
        gc.collect()
    give_back()


def give_back() -> None:
    """Returns freed memory to the system: Arrow's pool and the C library hold on to that of past batches."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not glibc
        pass
