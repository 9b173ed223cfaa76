"""Equi and band joins on an integer key."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def key_join(left: DataFrame, right: DataFrame, lk: str, rk: str, band: int = 0, how: str = "inner") -> DataFrame:
    """Rows with |lk - rk| <= band. A band join meets in buckets of band + 1 keys: a right row goes to its
    bucket, a left row to its own and both neighbours, so no pair is met twice and no side is broadcast."""
    if band == 0:
        return left.join(right, F.col(lk) == F.col(rk), how)
    width = band + 1
    here = left.withColumn("_bucket", F.explode(F.transform(F.array(F.lit(-1), F.lit(0), F.lit(1)), lambda d: F.floor(F.col(lk) / width) + d)))
    there = right.withColumn("_home", F.floor(F.col(rk) / width))
    on = (F.col("_bucket") == F.col("_home")) & (F.abs(F.col(lk) - F.col(rk)) <= band)
    out = here.join(there, on, how)
    if how in ("left_semi", "left_anti"):
        raise ValueError("a bucketed band join repeats left rows; join distinct keys instead")
    return out.drop("_bucket", "_home")
