"""What a client checks, each as a table of one number that must be 0.

Nothing here reads a server's or owner's table: only a proof's sections and the fields of
signed headers.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from provenjoin.functions import canon
from provenjoin.operators.order import ordered
from provenjoin.owner.trees import height, leaf_digest


def count(df: DataFrame) -> DataFrame:
    return df.agg(F.count(F.lit(1)).alias("bad"))


def with_key(rows: DataFrame, key: str, place: str = "pos") -> DataFrame:
    """(place, k, row): the key comes from the row itself, never from the server."""
    if key == "pos":
        return rows.select(place, F.col(place).alias("k"), "row")
    return rows.select(place, "row", "row.*").select(place, F.expr(key).alias("k"), "row")


def leaves(rows: DataFrame, header: dict, place: str = "pos") -> DataFrame:
    """(idx, digest) of shown rows."""
    schema = rows.schema["row"].dataType
    if schema.simpleString() != header["schema"]:
        raise ValueError("the rows' schema is not the signed one")
    return with_key(rows, header["key"], place).select((F.col(place) - 1).alias("idx"), leaf_digest(schema, F.col("k"), header["hash"]).alias("digest"))


def root_rule(own: DataFrame, digests: DataFrame | None, header: dict) -> DataFrame:
    """Rebuilds the root from leaves and digests. On every level a node must have exactly the children that the
    signed size and fan-out give it, so neither places nor counts can be forged. Children of a node are at most fan-out."""
    n, f, how = header["n"], header["fanout"], header["hash"]
    given = lambda k: digests.where(F.col("level") == k).select("idx", "digest", F.lit(0).cast("long").alias("bad")) if digests is not None else None
    level = own.select("idx", "digest", F.lit(0).cast("long").alias("bad"))
    extra = given(0)
    level = level.unionByName(extra) if extra is not None else level
    if n == 0:
        return level.agg((F.count(F.lit(1)) + F.lit(int(header["root"] != canon.empty_root(how)))).alias("bad"))
    top = height(n, f)
    for k in range(top):
        size = -(-n // f**k)
        kids = F.array_sort(F.collect_list(F.struct("idx", "digest")))
        up = level.groupBy(F.floor(F.col("idx") / f).alias("idx")).agg(kids.alias("kids"), F.sum("bad").alias("below"))
        first = F.col("idx") * f
        due = F.sequence(first, F.greatest(first, F.least(first + f, F.lit(size)) - 1))
        fits = F.transform("kids", lambda c: c["idx"]) == due
        level = up.select("idx", canon.node(F.transform("kids", lambda c: c["digest"]), how).alias("digest"), (F.col("below") + (~fits).cast("long")).alias("bad"))
        extra = given(k + 1)
        level = level.unionByName(extra) if extra is not None else level
    return level.agg((F.coalesce(F.sum("bad"), F.lit(0)) + F.abs(F.count(F.lit(1)) - 1) + F.coalesce(F.sum(((F.col("digest") != header["root"]) | (F.col("idx") != 0)).cast("long")), F.lit(1))).alias("bad"))


def low(key: Column) -> Column:
    return F.struct(F.lit(1).alias("t"), key.alias("k"))


def infinite(kind, sign: int) -> Column:
    return F.struct(F.lit(1 + sign).alias("t"), F.lit(None).cast(kind).alias("k"))


def gaps(shown: DataFrame, n: int, band: int = 0) -> DataFrame:
    """(lo, hi): closed key intervals, widened by ``band``, in which rows may be hidden. shown: pos, k."""
    kind = shown.schema["k"].dataType
    minus, plus = infinite(kind, -1), infinite(kind, 1)
    at = ordered(shown.select("pos", "k"), ["pos"], "shown", n).before("pos").after("pos", "k").rows
    here = F.col("k") - band if band else F.col("k")
    there = F.col("k_after") + band if band else F.col("k_after")
    up = F.col("k") + band if band else F.col("k")
    inner = at.where("pos_after is not null and pos_after <> pos + 1").select(low(here).alias("lo"), low(there).alias("hi"))
    head = at.where("pos_before is null and pos <> 1").select(minus.alias("lo"), low(up).alias("hi"))
    tail = at.where(f"pos_after is null and pos <> {n}").select(low(here).alias("lo"), plus.alias("hi"))
    none = shown.agg(F.count(F.lit(1)).alias("c")).where(f"c = 0 and {n} > 0").select(minus.alias("lo"), plus.alias("hi"))
    return inner.unionByName(head).unionByName(tail).unionByName(none)


def closed_rule(hidden: DataFrame, asked: DataFrame, most: int | None = None) -> DataFrame:
    """No asked interval (lo, hi) meets a gap. Gaps lie in order and apart, so the last one that begins by an
    interval's end reaches furthest."""
    rows = hidden.select(F.col("lo").alias("at"), F.lit(0).alias("kind"), F.col("hi").alias("reach"), F.col("lo"))
    rows = rows.unionByName(asked.select(F.col("hi").alias("at"), F.lit(1).alias("kind"), F.lit(None).cast(hidden.schema["hi"].dataType).alias("reach"), "lo"))
    return count(open_intervals(rows, most))


def open_intervals(rows: DataFrame, most: int | None = None) -> DataFrame:
    at = ordered(rows, ["at", "kind"], "gaps", most).before("reach").rows
    return at.where("kind = 1 and reach_before >= lo")


def points(keys: DataFrame, col: str = "k") -> DataFrame:
    """Distinct keys as intervals."""
    keys = keys.select(F.col(col).alias("k")).where("k is not null").distinct()
    return keys.select(low(F.col("k")).alias("lo"), low(F.col("k")).alias("hi"))


def open_keys(hidden: DataFrame, keys: DataFrame, most: int | None = None) -> DataFrame:
    """(k): those of the keys that lie in a gap."""
    asked = points(keys)
    rows = hidden.select(F.col("lo").alias("at"), F.lit(0).alias("kind"), F.col("hi").alias("reach"), F.col("lo"))
    rows = rows.unionByName(asked.select(F.col("hi").alias("at"), F.lit(1).alias("kind"), F.lit(None).cast(hidden.schema["hi"].dataType).alias("reach"), "lo"))
    return open_intervals(rows, most).select(F.col("lo.k").alias("k"))


def disjoint_rule(a: DataFrame, b: DataFrame, most: int | None = None) -> DataFrame:
    """No gap of one side meets a gap of the other: of two that meet, the one that begins later sees the other's reach."""
    kind = a.schema["hi"].dataType
    none = F.lit(None).cast(kind)
    rows = a.select("lo", F.lit(0).alias("side"), F.col("hi").alias("of_a"), none.alias("of_b")).unionByName(b.select("lo", F.lit(1).alias("side"), none.alias("of_a"), F.col("hi").alias("of_b")))
    at = ordered(rows, ["lo", "side"], "gaps", most).before("of_a", "of_b").rows
    return count(at.where("(side = 0 and of_b_before >= lo) or (side = 1 and of_a_before >= lo)"))


def two_tree_rule(gaps_r: DataFrame, gaps_s: DataFrame, keys_r: DataFrame, keys_s: DataFrame, most: int | None = None) -> DataFrame:
    """Three rules of two trees in one order: no key (column k) that one side shows lies in a gap of the other, and no two gaps meet."""
    none = F.lit(None).cast(gaps_r.schema["hi"].dataType)
    gap = lambda g, side: g.select("lo", F.lit(0).alias("kind"), F.lit(side).alias("side"), (F.col("hi") if side == 0 else none).alias("of_r"), (none if side == 0 else F.col("hi")).alias("of_s"))
    point = lambda x, side: points(x).select("lo", F.lit(1).alias("kind"), F.lit(side).alias("side"), none.alias("of_r"), none.alias("of_s"))
    rows = gap(gaps_r, 0).unionByName(gap(gaps_s, 1)).unionByName(point(keys_r, 0)).unionByName(point(keys_s, 1))
    at = ordered(rows, ["lo", "kind", "side"], "gaps", most).before("of_r", "of_s").rows
    return count(at.where("(side = 0 and of_s_before >= lo) or (side = 1 and of_r_before >= lo)"))


def rank_rule(ranks: DataFrame, keys: DataFrame, most: int | None = None) -> DataFrame:
    """Ranks are a permutation of the rows with a key, in strictly rising order of (k, side, seq). keys: side, seq, k.

    One order by rank: ranks go up by one from 1, what they name rises strictly (so nothing comes twice), every
    name is known, and there are as many as rows with a key."""
    due = keys.where("k is not null")
    placed = ranks.join(due, ["side", "seq"], "left").select("rank", F.struct("k", "side", "seq").alias("at"), F.col("k").isNull().alias("unknown"))
    after = ordered(placed.withColumn("n", F.col("rank")), ["rank"], "ranks", most).before("at", "n").rows
    steps = F.col("rank") == F.coalesce(F.col("n_before"), F.lit(0)) + 1
    rises = F.col("at_before").isNull() | (F.col("at_before") < F.col("at"))
    wrong = count(after.where(F.col("unknown") | ~F.coalesce(steps & rises, F.lit(False))))
    sizes = ranks.agg(F.count(F.lit(1)).alias("bad")).unionByName(due.agg((-F.count(F.lit(1))).alias("bad"))).agg(F.abs(F.sum("bad")).alias("bad"))
    return wrong.unionByName(sizes).agg(F.sum("bad").alias("bad"))


def marked(rows: DataFrame, marks: DataFrame) -> DataFrame:
    """``rows`` (with seq) with mark, false where none came, and _marks, how many came. A mark that comes twice is
    gathered before the join, so it can't make two rows of one."""
    per = marks.groupBy("seq").agg(F.min("mark").alias("mark"), F.count(F.lit(1)).alias("_marks"))
    return rows.join(per, "seq", "left").withColumns({"mark": F.coalesce("mark", F.lit(False)), "_marks": F.coalesce("_marks", F.lit(0))})


def single_rule(rows: DataFrame, marks: DataFrame) -> DataFrame:
    """No row has two marks and no mark is of a row that isn't there. rows: from ``marked``."""
    own = rows.agg(F.sum("_marks").alias("bad")).unionByName(marks.agg((-F.count(F.lit(1))).alias("bad"))).agg(F.abs(F.coalesce(F.sum("bad"), F.lit(0))).alias("bad"))
    return count(rows.where("_marks > 1")).unionByName(own).agg(F.sum("bad").alias("bad"))


def key_rank_rule(ranks: DataFrame, keys: DataFrame, most: int | None = None) -> DataFrame:
    """Ranks (rank, k) of an input that the client made itself: its distinct keys (k), in order."""
    same = ranks.select("k").withColumn("a", F.lit(1)).join(keys.select("k").withColumn("b", F.lit(1)), "k", "full_outer")
    after = ordered(ranks.withColumn("n", F.col("rank")), ["rank"], "ranks", most).before("k", "n").rows
    fine = (F.col("rank") == F.coalesce(F.col("n_before"), F.lit(0)) + 1) & (F.col("k_before").isNull() | (F.col("k_before") < F.col("k")))
    return count(same.where("a is null or b is null")).unionByName(count(after.where(~F.coalesce(fine, F.lit(False))))).agg(F.sum("bad").alias("bad"))


def mark_rule(a: DataFrame, b: DataFrame, band: int = 0) -> DataFrame:
    """No key that both sides have (within ``band``) has an unmarked row on either side. Sides: k, mark."""
    per = lambda x, n: x.where("k is not null").groupBy("k").agg(F.min("mark").alias(n))
    if band == 0:
        both = per(a, "ma").join(per(b, "mb"), "k")
        return count(both.where("not ma or not mb"))
    from provenjoin.operators.band import key_join

    both = key_join(per(a, "ma"), per(b, "mb").withColumnRenamed("k", "k2"), "k", "k2", band)
    return count(both.where("not ma or not mb"))
