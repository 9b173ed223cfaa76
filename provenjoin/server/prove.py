"""Proofs for ranges and binary joins: one-index, two-index and index-free merge, ship-all, probe loop, hash variant."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provenjoin.operators.band import key_join
from provenjoin.operators.interval import having_partner
from provenjoin.operators.order import ordered
from provenjoin.owner.trees import Sealed
from provenjoin.proof import Proof
from provenjoin.server import exposure as X


def keyed(sealed: Sealed, key: str) -> DataFrame:
    """(seq, k, row) of a sealed relation; key is an expression over its columns."""
    return sealed.rows.select(F.col("pos").alias("seq"), "row", "row.*").select("seq", F.expr(key).alias("k"), "row")


def within(col: str, key_range: tuple | None):
    if not key_range:
        return F.lit(True)
    lo, hi = key_range
    return (F.lit(True) if lo is None else F.col(col) >= lo) & (F.lit(True) if hi is None else F.col(col) <= hi)


def rank_list(rows: DataFrame, most: int | None = None) -> DataFrame:
    """(rank, seq): rows without a null key in key order, ties in fixed order. Only key and seq are sorted."""
    return ordered(rows.select("seq", "k").where("k is not null"), ["k", "seq"], "ranks", most).positions("rank").select("rank", "seq")


def combined_ranks(r: DataFrame, s: DataFrame, most: int | None = None) -> DataFrame:
    """(rank, side, seq) over both inputs; equal keys: R before S."""
    both = r.select("k", F.lit(0).alias("side"), "seq").unionByName(s.select("k", F.lit(1).alias("side"), "seq")).where("k is not null")
    return ordered(both, ["k", "side", "seq"], "ranks", most).positions("rank").select("rank", "side", "seq")


def marks(rows: DataFrame, others: DataFrame, band: int = 0) -> DataFrame:
    """(seq, mark): whether the row has a partner within ``band``."""
    hit = X.distinct_keys(rows, "k")
    if band:
        hit = key_join(hit, X.distinct_keys(others, "k").withColumnRenamed("key", "_o"), "key", "_o", band).select("key").distinct()
    else:
        hit = hit.join(X.distinct_keys(others, "k"), "key", "left_semi")
    hit = hit.select(F.col("key").alias("k"), F.lit(True).alias("mark"))
    return rows.select("seq", "k").join(hit, "k", "left").select("seq", F.coalesce("mark", F.lit(False)).alias("mark"))


def prove_range(tree: Sealed, lo, hi) -> Proof:
    kind = tree.rows.schema["key"].dataType
    spans = tree.rows.sparkSession.range(1).select(F.lit(lo).cast(kind).alias("lo"), F.lit(hi).cast(kind).alias("hi"))
    shown = X.shown_for_intervals(tree, spans, n_spans=1)
    return Proof("range", {"s": (tree.header, tree.signature)}, {"rows_s": X.shown_rows(tree, shown), "digests_s": X.digest_cover(tree, shown)}, {"key_range": (lo, hi)})


def prove_one_index(r: Sealed, r_key: str, tree_s: Sealed, band: int = 0, key_range: tuple | None = None, reach: tuple[str, str] | None = None, compress_r: bool = True) -> Proof:
    """R whole in its fixed order with its rank list; of S what R's keys (or, with ``reach``, intervals from R's columns) show."""
    rows = keyed(r, r_key)
    asked = rows.where(within("k", key_range))
    if reach:
        spans = asked.select("k", "row.*").select(F.expr(reach[0]).alias("lo"), F.expr(reach[1]).alias("hi")).where("k is not null")
        shown = X.shown_for_intervals(tree_s, spans, n_spans=r.n)
    elif band:
        spans = X.distinct_keys(asked, "k").select((F.col("key") - band).alias("lo"), (F.col("key") + band).alias("hi"))
        shown = X.shown_for_intervals(tree_s, spans, n_spans=r.n)
    else:
        shown = X.shown_positions(tree_s, X.distinct_keys(asked, "k"), n_targets=r.n)
    sections = {"rows_r": rows.select("seq", "row"), "ranks": rank_list(rows, r.n), "rows_s": X.shown_rows(tree_s, shown), "digests_s": X.digest_cover(tree_s, shown)}
    if compress_r and not reach:
        sections["marks_r"] = marks(asked, tree_s.rows.select(F.col("key").alias("k")), band)
    return Proof("one_index", {"r": (r.header, r.signature), "s": (tree_s.header, tree_s.signature)}, sections, {"r_key": r_key, "band": band, "key_range": key_range, "reach": reach})


def prove_two_index(tree_r: Sealed, tree_s: Sealed, band: int = 0, start: str = "R", key_range: tuple | None = None) -> Proof:
    """Of both trees what the other's keys show."""
    keys_r, keys_s = (X.distinct_keys(t.rows).where(within("key", key_range)) for t in (tree_r, tree_s))
    if band:
        shown_r, shown_s = X.shown_in_band(tree_r, keys_s, band, start == "R", tree_s.n), X.shown_in_band(tree_s, keys_r, band, start == "S", tree_r.n)
    elif key_range:
        # R is shown over the whole range, so its keys there are all of S's targets
        kind = tree_r.rows.schema["key"].dataType
        ends = tree_r.rows.sparkSession.range(1).select(*[F.lit(x).cast(kind).alias(n) for x, n in zip(key_range, ("lo", "hi"), strict=True)])
        shown_r, shown_s = X.shown_for_intervals(tree_r, ends, n_spans=1), X.shown_positions(tree_s, keys_r, n_targets=tree_r.n)
    else:
        shown_r, shown_s = X.shown_in_both(tree_r, tree_s, start)
    sections = {"rows_r": X.shown_rows(tree_r, shown_r), "digests_r": X.digest_cover(tree_r, shown_r), "rows_s": X.shown_rows(tree_s, shown_s), "digests_s": X.digest_cover(tree_s, shown_s)}
    return Proof("two_index", {"r": (tree_r.header, tree_r.signature), "s": (tree_s.header, tree_s.signature)}, sections, {"band": band, "key_range": key_range})


def prove_index_free(r: Sealed, r_key: str, s: Sealed, s_key: str, band: int = 0, ranks: bool = True) -> Proof:
    """Both relations whole with marks and the combined rank list (none for the hash variant)."""
    a, b = keyed(r, r_key), keyed(s, s_key)
    sections = {"rows_r": a.select("seq", "row"), "rows_s": b.select("seq", "row"), "marks_r": marks(a, b, band), "marks_s": marks(b, a, band)}
    if ranks:
        sections["ranks"] = combined_ranks(a, b, r.n + s.n)
    return Proof("index_free" if ranks else "hash", {"r": (r.header, r.signature), "s": (s.header, s.signature)}, sections, {"r_key": r_key, "s_key": s_key, "band": band})


def prove_theta(r: Sealed, s: Sealed, predicate: str) -> Proof:
    """Any predicate over the columns of both: whole relations and marks."""
    a = r.rows.select(F.col("pos").alias("seq"), "row", "row.*")
    b = s.rows.select(F.col("pos").alias("seq_s"), F.col("row").alias("row_s"), "row.*")
    hits_r = having_partner(a, b.drop("row_s"), predicate, "seq", "seq_s", s.n).select("seq").distinct().withColumn("_m", F.lit(True))
    hits_s = having_partner(b, a.drop("row"), predicate, "seq_s", "seq", r.n).select("seq_s").distinct().withColumn("_m", F.lit(True))
    marks_r = a.select("seq").join(hits_r, "seq", "left").select("seq", F.coalesce("_m", F.lit(False)).alias("mark"))
    marks_s = b.select("seq_s").join(hits_s, "seq_s", "left").select(F.col("seq_s").alias("seq"), F.coalesce("_m", F.lit(False)).alias("mark"))
    return Proof("theta", {"r": (r.header, r.signature), "s": (s.header, s.signature)}, {"rows_r": a.select("seq", "row"), "rows_s": b.select(F.col("seq_s").alias("seq"), F.col("row_s").alias("row")), "marks_r": marks_r, "marks_s": marks_s}, {"predicate": predicate})


def prove_ship_all(r: Sealed, r_key: str, s: Sealed, s_key: str) -> Proof:
    rows = {"rows_r": keyed(r, r_key).select("seq", "row"), "rows_s": keyed(s, s_key).select("seq", "row")}
    return Proof("ship_all", {"r": (r.header, r.signature), "s": (s.header, s.signature)}, rows, {"r_key": r_key, "s_key": s_key, "band": 0})


def prove_whole(s: Sealed) -> Proof:
    return Proof("whole", {"s": (s.header, s.signature)}, {"rows_s": s.rows.select(F.col("pos").alias("seq"), "row")})


def prove_ranked(tree_r: Sealed, tree_s: Sealed, ranges: dict[str, tuple], join: dict[str, str]) -> Proof:
    """Two range proofs, and ranks and marks that join what lies in the ranges on other attributes. ranges, join: by side."""
    sections, sides = {}, {}
    for x, tree in (("r", tree_r), ("s", tree_s)):
        p = prove_range(tree, *ranges[x]).sections
        sections |= {f"rows_{x}": p["rows_s"], f"digests_{x}": p["digests_s"]}
        inside = tree.rows.where(within("key", ranges[x]))
        sides[x] = inside.select(F.col("pos").alias("seq"), "row", "row.*").select("seq", F.expr(join[x]).alias("k"), "row")
    r, s = sides["r"], sides["s"]
    sections |= {"marks_r": marks(r, s), "marks_s": marks(s, r), "ranks": combined_ranks(r, s, tree_r.n + tree_s.n)}
    return Proof("ranked", {"r": (tree_r.header, tree_r.signature), "s": (tree_s.header, tree_s.signature)}, sections, {"ranges": ranges, "join": join})


def prove_probe_loop(r: Sealed, r_key: str, tree_s: Sealed) -> Proof:
    """One range proof a row of R, each complete: the boundary rows and digests repeat from round to round.

    Rounds with equal keys are equal, so each distinct key's proof is made once and then repeated by a join.
    """
    rows = keyed(r, r_key).where("k is not null")
    groups = X.groups_of(tree_s)
    targets = X.distinct_keys(rows, "k")
    # for every target: first and last position at its key, or where it would stand
    merged = groups.join(targets.withColumn("_t", F.lit(True)), "key", "full_outer")
    at = ordered(merged, ["key"], "keys", tree_s.n + r.n).before("last").after("first").rows.where("_t")
    lo = F.coalesce("last_before", F.lit(1).cast("long"))
    hi = F.coalesce("first_after", F.lit(tree_s.n).cast("long"))
    spans = X.keep(at.select("key", lo.alias("lo"), hi.alias("hi")), "rounds")
    rounds = rows.select("seq", F.col("k").alias("key")).join(spans, "key").select(F.col("seq").alias("round"), "lo", "hi")
    shown = rounds.select("round", F.explode(F.sequence("lo", "hi")).alias("pos")) if tree_s.n else rounds.select("round", F.lit(1).cast("long").alias("pos")).limit(0)
    shown_rows = shown.join(tree_s.rows.select("pos", "row"), "pos")
    f, top = tree_s.fanout, X.height(tree_s.n, tree_s.fanout)
    covers = None
    for k in range(top):
        size = -(-tree_s.n // f**k)
        a, z = F.floor((F.col("lo") - 1) / f**k), F.floor((F.col("hi") - 1) / f**k)
        up_a, up_z = F.floor(a / f) * f, F.least(F.floor(z / f) * f + f, F.lit(size)) - 1
        left = F.when(up_a < a, F.sequence(up_a, a - 1)).otherwise(F.array().cast("array<long>"))
        right = F.when(up_z > z, F.sequence(z + 1, up_z)).otherwise(F.array().cast("array<long>"))
        ids = rounds.select("round", F.explode(F.concat(left, right)).alias("idx")).withColumn("level", F.lit(k))
        nodes = tree_s.rows.select((F.col("pos") - 1).alias("idx"), F.col("leaf").alias("digest")) if k == 0 else tree_s.nodes.where(F.col("level") == k).select("idx", "digest")
        part = ids.join(nodes, "idx").select("round", "level", "idx", "digest")
        covers = part if covers is None else covers.unionByName(part)
    if covers is None:
        covers = tree_s.rows.sparkSession.createDataFrame([], "round long, level int, idx long, digest string")
    return Proof("probe_loop", {"r": (r.header, r.signature), "s": (tree_s.header, tree_s.signature)}, {"rows_r": keyed(r, r_key).select("seq", "row"), "rows_s": shown_rows.select("round", "pos", "row"), "digests_s": covers}, {"r_key": r_key, "band": 0})
