"""Global order without a window over all rows.

``ordered`` range-partitions, sorts each part, and writes part and place in the part, so
that sampled range bounds are never drawn twice; a row's position is its place plus the
sizes of the parts before. ``before`` and ``after`` give every row the nearest earlier or
later value in that order, from a window inside the part and one value a part from the
others. Tables of one row a part are the only ones broadcast; their size is the number of
partitions. Where the caller proves a bound on the rows (a signed size, say) that one task
can sort, one part is used, which needs no bounds, no writing and no values from others.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from provenjoin.sources.store import keep

_PLACE = (1 << 33) - 1
#: Rows that one task may sort by itself.
ONE_PART = 1 << 18


@dataclass(frozen=True)
class Ordered:
    """Rows in a fixed order: _part, _idx (from 0 within the part)."""

    rows: DataFrame
    single: bool

    def _nearest(self, cols: tuple[str, ...], suffix: str, forward: bool) -> Ordered:
        # a frame that runs to the end costs a pass for each row; looking back in falling order costs one pass
        df, turn, best = (self.rows, F.desc, F.min_by) if forward else (self.rows, F.asc, F.max_by)
        frame = (W.unboundedPreceding, -1)
        own = W.partitionBy("_part").orderBy(turn("_idx")).rowsBetween(*frame)
        out = df.select("*", *[F.last(c, ignorenulls=True).over(own).alias(c + suffix) for c in cols])
        if not self.single:
            over = W.orderBy(turn("_part")).rowsBetween(*frame)
            edge = df.groupBy("_part").agg(*[best(c, F.when(F.col(c).isNotNull(), F.col("_idx"))).alias(f"_{c}") for c in cols])
            edge = edge.select("_part", *[F.last(f"_{c}", ignorenulls=True).over(over).alias(f"_{c}") for c in cols])
            out = out.join(F.broadcast(edge), "_part").withColumns({c + suffix: F.coalesce(c + suffix, f"_{c}") for c in cols}).drop(*[f"_{c}" for c in cols])
        return Ordered(out, self.single)

    def before(self, *cols: str) -> Ordered:
        """Adds <col>_before: the last non-null value in earlier rows."""
        return self._nearest(cols, "_before", False)

    def after(self, *cols: str) -> Ordered:
        """Adds <col>_after: the first non-null value in later rows."""
        return self._nearest(cols, "_after", True)

    def running(self, col: str, out: str) -> Ordered:
        """Adds ``out``: the sum of ``col`` over this row and all earlier ones."""
        own = F.sum(col).over(W.partitionBy("_part").orderBy("_idx").rowsBetween(W.unboundedPreceding, 0))
        rows = self.rows.withColumn(out, own)
        if not self.single:
            sums = self.rows.groupBy("_part").agg(F.sum(col).alias("_s"))
            sums = sums.select("_part", F.coalesce(F.sum("_s").over(W.orderBy("_part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("_s"))
            rows = rows.join(F.broadcast(sums), "_part").withColumn(out, F.col(out) + F.col("_s")).drop("_s")
        return Ordered(rows, self.single)

    def positions(self, pos: str) -> DataFrame:
        """Rows with ``pos`` = 1 .. n, and _part."""
        if self.single:
            return self.rows.withColumn(pos, F.col("_idx") + 1).drop("_idx")
        sizes = self.rows.groupBy("_part").agg(F.count(F.lit(1)).alias("_n"))
        offsets = sizes.select("_part", F.coalesce(F.sum("_n").over(W.orderBy("_part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0).cast("long")).alias("_offset"))
        return self.rows.join(F.broadcast(offsets), "_part").withColumn(pos, F.col("_offset") + F.col("_idx") + 1).drop("_offset", "_idx")


def ordered(df: DataFrame, order: list[str | Column], name: str = "ordered", most: int | None = None) -> Ordered:
    """``df`` in the given order. ``most``: a bound on its rows, if one is known."""
    single = most is not None and most <= ONE_PART
    ranged = (df.repartition(1) if single else df.repartitionByRange(*order)).sortWithinPartitions(*order)
    ranged = ranged.withColumn("_at", F.monotonically_increasing_id())
    ranged = ranged.withColumns({"_part": F.shiftright("_at", 33).cast("int"), "_idx": F.col("_at").bitwiseAND(F.lit(_PLACE))}).drop("_at")
    return Ordered(ranged if single else keep(ranged, name), single)
