"""Which rows and digests a proof must show, as sets.

A cursor that walks a tree and never goes back shows: every row whose key has a partner,
and around every stretch of rows without one the row before and the row after, wherever a
target of the other side falls there. As a set this needs one merged order of the distinct
keys and each key's immediate neighbours. The digests are then the highest nodes below
which nothing is shown.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from provenjoin.operators.order import ordered
from provenjoin.owner.trees import Sealed, height, key_groups
from provenjoin.sources.store import keep


def bound(*sizes: int | None) -> int | None:
    """The sum of sizes, if all are known."""
    return None if None in sizes else sum(sizes)


def groups_of(tree: Sealed) -> DataFrame:
    """(key, first, last): stored with a tree, made anew for a sealed relation in key order."""
    return tree.groups if tree.groups is not None else key_groups(tree.rows)


def _positions(tree: Sealed, partners: DataFrame, edges: DataFrame, seed_first: bool) -> DataFrame:
    """Rows of partner keys, and single positions; each once, with is_partner."""
    own = tree.rows.select("pos", "key").join(partners.select("key"), "key", "left_semi").select("pos", F.lit(True).alias("is_partner"))
    out = own.unionByName(edges.where("pos is not null").select("pos", F.lit(False).alias("is_partner")))
    if seed_first and tree.n:
        first = tree.rows.sparkSession.range(1).select(F.lit(1).cast("long").alias("pos"), F.lit(False).alias("is_partner"))
        out = out.unionByName(first)
    return out.groupBy("pos").agg(F.max("is_partner").alias("is_partner"))


def shown_positions(tree: Sealed, targets: DataFrame, seed_first: bool = False, n_targets: int | None = None) -> DataFrame:
    """(pos, is_partner) of the rows of ``tree`` that targets (distinct, column key; at most n_targets) make a proof show."""
    merged = groups_of(tree).join(targets.select("key").withColumn("_t", F.lit(True)), "key", "full_outer")
    merged = merged.select("key", "first", "last", F.coalesce("_t", F.lit(False)).alias("target"))
    at = ordered(merged, ["key"], "keys", bound(tree.n, n_targets)).before("target").after("target").rows
    alone = at.where("first is not null and not target")
    edges = alone.where("target_before").select(F.col("first").alias("pos")).unionByName(alone.where("target_after").select(F.col("last").alias("pos")))
    return keep(_positions(tree, at.where("first is not null and target"), edges, seed_first), "shown")


def shown_in_both(r: Sealed, s: Sealed, start: str = "R") -> tuple[DataFrame, DataFrame]:
    """``shown_positions`` of both trees for each other's keys, from one merged order of their distinct keys."""
    side = lambda t, x: groups_of(t).select("key", F.col("first").alias(f"first_{x}"), F.col("last").alias(f"last_{x}"))
    merged = side(r, "r").join(side(s, "s"), "key", "full_outer")
    at = merged.withColumns({"in_r": F.col("first_r").isNotNull(), "in_s": F.col("first_s").isNotNull()})
    at = ordered(at, ["key"], "keys", bound(r.n, s.n))
    rows = keep(at.before("in_r", "in_s").after("in_r", "in_s").rows.drop("_part", "_idx"), "key-order")
    both, out = rows.where("in_r and in_s").select("key"), []
    for tree, own, other in ((r, "r", "s"), (s, "s", "r")):
        alone = rows.where(f"in_{own} and not in_{other}")
        edges = alone.where(f"in_{other}_before").select(F.col(f"first_{own}").alias("pos")).unionByName(alone.where(f"in_{other}_after").select(F.col(f"last_{own}").alias("pos")))
        out.append(keep(_positions(tree, both, edges, start == own.upper()), "shown"))
    return out[0], out[1]


def shown_for_intervals(tree: Sealed, spans: DataFrame, seed_first: bool = False, n_spans: int | None = None) -> DataFrame:
    """The same for targets that reach over closed intervals (lo, hi; null: unbounded)."""
    point = lambda c, t: F.struct(F.lit(t).alias("t"), F.col(c).alias("k"))
    end = lambda c, none: F.when(F.col(c).isNull(), F.struct(F.lit(none).alias("t"), F.lit(None).cast(tree.rows.schema["key"].dataType).alias("k"))).otherwise(point(c, 1))
    spans = spans.select("lo", "hi").distinct()
    no = F.lit(None).cast("long")
    events = spans.select(end("lo", 0).alias("at"), F.lit(0).alias("kind"), no.alias("first"), no.alias("last"), F.lit(1).alias("step"))
    events = events.unionByName(spans.select(end("hi", 2).alias("at"), F.lit(2).alias("kind"), no.alias("first"), no.alias("last"), F.lit(-1).alias("step")))
    events = events.groupBy("at", "kind", "first", "last").agg(F.sum("step").alias("step"))
    groups = groups_of(tree).select(point("key", 1).alias("at"), F.lit(1).alias("kind"), "first", "last", F.lit(0).cast("long").alias("step"))
    merged = events.unionByName(groups).withColumn("event", F.col("kind") != 1)
    at = ordered(merged, ["at", "kind"], "keys", bound(tree.n, n_spans, n_spans)).before("event").after("event").running("step", "open").rows.where("kind = 1")
    alone = at.where("open = 0")
    edges = alone.where("event_before").select(F.col("first").alias("pos")).unionByName(alone.where("event_after").select(F.col("last").alias("pos")))
    return keep(_positions(tree, at.where("open > 0").select(F.col("at.k").alias("key")), edges, seed_first), "shown")


def shown_in_band(tree: Sealed, other: DataFrame, band: int, seed_first: bool = False, n_other: int | None = None) -> DataFrame:
    """Two-tree form of a band join: all rows with a partner, and both ends of every stretch of partnerless rows
    that neither a partner nor a key of the other side interrupts."""
    spans = other.select((F.col("key") - band).alias("lo"), (F.col("key") + band).alias("hi"))
    partner = shown_for_intervals(tree, spans, n_spans=n_other).where("is_partner").select("pos")
    keys = tree.rows.select("pos", "key").join(partner, "pos", "left_semi").select("key").distinct().withColumn("_p", F.lit(True))
    merged = groups_of(tree).join(keys, "key", "left").join(other.select("key").distinct().withColumn("_t", F.lit(True)), "key", "full_outer")
    merged = merged.select("key", "first", "last", F.coalesce("_p", F.lit(False)).alias("partner"), (F.coalesce("_p", F.lit(False)) | F.coalesce("_t", F.lit(False))).alias("stop"))
    at = ordered(merged, ["key"], "keys", bound(tree.n, n_other)).before("stop").after("stop").rows
    alone = at.where("first is not null and not partner")
    edges = alone.where("coalesce(stop_before, true) or stop").select(F.col("first").alias("pos")).unionByName(alone.where("coalesce(stop_after, true) or stop").select(F.col("last").alias("pos")))
    return keep(_positions(tree, at.where("first is not null and partner"), edges, seed_first), "shown")


def digest_cover(tree: Sealed, shown: DataFrame) -> DataFrame:
    """(level, idx, digest): the maximal subtrees without a shown row."""
    f, top = tree.fanout, height(tree.n, tree.fanout)
    spark = tree.rows.sparkSession
    out = spark.createDataFrame([], "level int, idx long, digest string")
    if not tree.n:
        return out
    seen = shown.select((F.col("pos") - 1).alias("idx")).distinct()
    for k in range(top + 1):
        nodes = tree.rows.select((F.col("pos") - 1).alias("idx"), F.col("leaf").alias("digest")) if k == 0 else tree.nodes.where(F.col("level") == k).select("idx", "digest")
        above = seen.select(F.floor(F.col("idx") / f).alias("idx")).distinct()
        if k < top:
            nodes = nodes.withColumn("_up", F.floor(F.col("idx") / f)).join(above.withColumnRenamed("idx", "_up"), "_up", "left_semi")
        out = out.unionByName(nodes.join(seen, "idx", "left_anti").select(F.lit(k).alias("level"), "idx", "digest"))
        seen = above
    return out


def shown_rows(tree: Sealed, shown: DataFrame) -> DataFrame:
    return tree.rows.join(shown.select("pos"), "pos", "left_semi").select("pos", "row")


def distinct_keys(rows: DataFrame, key: Column | str = "key") -> DataFrame:
    key = F.expr(key) if isinstance(key, str) else key
    return rows.select(key.alias("key")).where("key is not null").distinct()
