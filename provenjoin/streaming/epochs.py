"""Sealed epochs: one digest over the rows of each closed window of a stream.

The root of an epoch is a tree over its rows' digests in order of an integer id: rows of
``FANOUT`` consecutive ids make a node, nodes of ``FANOUT`` consecutive numbers make a
node above, and the root is the node over those. So no task gathers more than
``FANOUT`` digests below the root, and there one for FANOUT^2 ids, however many rows
an epoch has. In a stream a window is sealed when the watermark passes its end; late
rows are dropped by Spark's rule and belong to no seal. ``frontier`` seals logs that
never close.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from provenjoin.functions import canon

FANOUT = 1024


def row_digests(df: DataFrame, time: str, order: str, columns: list[str], how: str = "sha256") -> DataFrame:
    if not isinstance(df.schema[order].dataType, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        raise ValueError(f"{order} must be an integer column")
    text = F.concat(*[canon.attribute(F.col(c), df.schema[c].dataType) for c in columns])
    return df.select(F.col(time).alias("_ts"), F.col(order).cast("long").alias("_o"), canon.digest(text, how).alias("_d"))


def _sealed(rows: DataFrame, width: str, how: str, fanout: int) -> DataFrame:
    def up(level: DataFrame, number, count) -> DataFrame:
        digests = F.transform(F.array_sort(F.collect_list(F.struct("_o", "_d"))), lambda x: x["_d"])
        keys = ["w"] if number is None else ["w", number.alias("_up")]
        out = level.groupBy(*keys).agg(count.alias("_n"), canon.node(digests, how).alias("_d"))
        return out if number is None else out.select("w", F.col("_up").alias("_o"), "_n", "_d")

    level = rows.select(F.window("_ts", width).alias("w"), "_o", "_d")
    level = up(level, F.floor(F.col("_o") / fanout), F.count(F.lit(1)))
    level = up(level, F.floor(F.col("_o") / fanout), F.sum("_n"))
    out = up(level, None, F.sum("_n"))
    return out.select(F.col("w.start").alias("window_start"), F.col("_n").alias("n_rows"), F.col("_d").alias("root"))


def seal_epochs(df: DataFrame, time: str, width: str, order: str, columns: list[str], how: str = "sha256", fanout: int = FANOUT) -> DataFrame:
    """Batch form: window_start, n_rows, root."""
    return _sealed(row_digests(df, time, order, columns, how), width, how, fanout)


def stream_epochs(df: DataFrame, time: str, width: str, late: str, order: str, columns: list[str], how: str = "sha256", fanout: int = FANOUT) -> DataFrame:
    """Streaming form, for append mode: a row for each epoch once the watermark has closed it."""
    rows = row_digests(df.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, late), time, order, columns, how)
    return _sealed(rows, width, how, fanout)
