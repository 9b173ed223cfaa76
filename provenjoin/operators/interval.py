"""Joins of rows with the keys that their intervals reach over, and joins on any predicate, in tiles.

A predicate that compares a whole number of one side with one of the other has its runs cut in the order of that number,
so that a row meets only runs which hold a partner; whether it has one at all is told by the other side's extreme.

One side is cut to runs of TILE rows, and a row of the other side meets only the runs that it may have partners in. A
task holds one run and a share of the other side, so neither side is broadcast, the work is spread whatever the files'
sizes, and a row's partners come in the same order as the next row's, which packs the result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from provenjoin.operators.order import ordered

#: Rows of a run; the most shares of the other side; pairs of a run and a share, about.
TILE, SHARES, UNITS = 1 << 12, 32, 512
#: Comparisons by their names in Spark's parser, and what each is with its sides exchanged.
COMPARES = {"GreaterThan": ">", "GreaterThanOrEqual": ">=", "LessThan": "<", "LessThanOrEqual": "<="}
TURNED = {">": "<", ">=": "<=", "<": ">", "<=": ">="}


def met(r: DataFrame, s: DataFrame, at: str, n: int, sort: str, on: Column, how: str = "inner") -> DataFrame:
    """Rows of ``r`` with rows of ``s`` of the same _tile, where ``on`` holds. ``at``: a row number of r, ``n``: a bound
    on the rows of s, ``sort``: the order inside a run."""
    shares = max(1, min(SHARES, UNITS * TILE // max(1, n)))
    s = s.withColumn("_share", F.explode(F.sequence(F.lit(0), F.lit(shares - 1))))
    # the rows are few and their pairs many, so the number of tasks is given and not left to the bytes
    units = min(UNITS, shares * (1 + n // TILE))
    s = s.repartition(units, "_tile", "_share").sortWithinPartitions("_tile", "_share", sort)
    r = r.withColumn("_h", F.pmod(F.col(at), F.lit(shares)).cast("int")).withColumnRenamed("_tile", "_t").repartition(units, "_t", "_h")
    both = r.join(s.hint("merge"), (F.col("_t") == F.col("_tile")) & (F.col("_h") == F.col("_share")) & on, how)
    return both.drop("_t", "_h", "_tile", "_share")


def reach_join(r: DataFrame, s: DataFrame, reach: tuple[str, str], on: Column, at: str, n: int) -> DataFrame:
    """Rows of ``r`` and ``s`` where ``on`` holds, which is that k_s lies in the closed interval ``reach``: two
    expressions over r, "null" where it is unbounded."""
    s = ordered(s, ["k_s"], "runs", n).positions("_pos").drop("_part")
    s = s.withColumn("_tile", F.floor((F.col("_pos") - 1) / TILE)).drop("_pos")
    ends = s.groupBy("_tile").agg(F.min("k_s").alias("_low"), F.max("k_s").alias("_high"))
    from_, to = (F.lit(True) if x == "null" else F.expr(f"{end} {op} {x}") for x, end, op in zip(reach, ("_high", "_low"), (">=", "<="), strict=True))
    return met(r.join(F.broadcast(ends), from_ & to).drop("_low", "_high"), s, at, n, "k_s", on)


def any_join(r: DataFrame, s: DataFrame, on: Column, at: str, at_s: str, n: int, how: str = "inner") -> DataFrame:
    """Rows of ``r`` and ``s`` where ``on`` holds, whatever it is; ``left_semi``: a row of r once for each run that has a
    partner, found at the first. ``at``, ``at_s``: row numbers from 1, of s up to n."""
    s = s.withColumn("_tile", F.floor((F.col(at_s) - 1) / TILE))
    r = r.withColumn("_tile", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(max(0, n - 1) // TILE).cast("long"))))
    return met(r, s, at, n, at_s, on, how)


def compared(r: DataFrame, s: DataFrame, predicate: str) -> tuple[str, str, str] | None:
    """(expression over s, comparison, expression over r) if ``predicate`` is one comparison of whole numbers, each over
    one side's columns; otherwise None."""
    parse = r.sparkSession._jsparkSession.sessionState().sqlParser().parseExpression
    found = parse(predicate)
    op = COMPARES.get(found.getClass().getSimpleName())
    if op is None:
        return None
    left, right = found.left(), found.right()
    if not all(parse(x.sql()).equals(x) for x in (left, right)):
        return None

    def whole(side: DataFrame, x) -> bool:
        leaves = [x.collectLeaves().apply(i) for i in range(x.collectLeaves().size())]
        names = {leaf.name().lower() for leaf in leaves if leaf.getClass().getSimpleName() == "UnresolvedAttribute"}
        return names <= {c.lower() for c in side.columns} and isinstance(side.select(F.expr(x.sql())).schema[0].dataType, T.IntegralType)

    if whole(s, left) and whole(r, right):
        return left.sql(), op, right.sql()
    if whole(s, right) and whole(r, left):
        return right.sql(), TURNED[op], left.sql()
    return None


def predicate_join(r: DataFrame, s: DataFrame, predicate: str, at: str, at_s: str, n: int) -> DataFrame:
    """``any_join`` for a predicate given as text."""
    sides = compared(r, s, predicate)
    if sides is None:
        return any_join(r, s, F.expr(predicate), at, at_s, n)
    k_s, op, k_r = sides
    s = s.withColumn("_k_s", F.expr(k_s)).where("_k_s is not null")
    s = ordered(s, ["_k_s"], "runs", n).positions("_pos").withColumn("_tile", F.floor((F.col("_pos") - 1) / TILE)).drop("_pos", "_part")
    ends = s.groupBy(F.col("_tile").alias("_run")).agg(F.min("_k_s").alias("_low"), F.max("_k_s").alias("_high"))
    r = r.withColumn("_k_r", F.expr(k_r)).withColumn("_tile", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(max(0, n - 1) // TILE).cast("long"))))
    r = r.join(F.broadcast(ends), (F.col("_tile") == F.col("_run")) & F.expr(f"{'_high' if '>' in op else '_low'} {op} _k_r")).drop("_run", "_low", "_high")
    return met(r, s, at, n, "_k_s", F.expr(f"_k_s {op} _k_r")).drop("_k_r", "_k_s")


def having_partner(r: DataFrame, s: DataFrame, predicate: str, at: str, at_s: str, n: int) -> DataFrame:
    """Rows of ``r`` with a partner in ``s``: each once if its partner is told by the least or greatest of s, otherwise once
    for each run that has one."""
    sides = compared(r, s, predicate)
    if sides is None:
        return any_join(r, s, F.expr(predicate), at, at_s, n, "left_semi")
    k_s, op, k_r = sides
    end = s.agg((F.max if ">" in op else F.min)(F.expr(k_s)).alias("_end"))
    return r.withColumn("_k_r", F.expr(k_r)).join(F.broadcast(end), F.expr(f"_end {op} _k_r")).drop("_end", "_k_r")
