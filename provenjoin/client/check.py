"""Verification of ranges and binary joins. Every function takes a proof, a public key and the client's own question, and returns a Verdict."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provenjoin.client import rules as C
from provenjoin.client.question import Question
from provenjoin.client.verdict import Verdict, judge
from provenjoin.functions.signing import PublicKey
from provenjoin.operators.band import key_join
from provenjoin.operators.interval import having_partner, predicate_join, reach_join
from provenjoin.proof import Proof


def side_columns(r: DataFrame, s: DataFrame) -> list:
    """S's columns from row_s; a name that is taken gets suffixes until it is free."""
    names, out = set(r.schema["row"].dataType.names), []
    for c in s.schema["row"].dataType.names:
        free = c
        while free in names:
            free += "_s"
        names.add(free)
        out.append(F.col(f"row_s.`{c}`").alias(free))
    return out


def joined(r: DataFrame, s: DataFrame, band: int = 0) -> DataFrame:
    """The client's own join of verified rows: k, row on both sides."""
    cols = side_columns(r, s)
    a, b = r.select("k", "row"), s.select(F.col("k").alias("k_s"), F.col("row").alias("row_s"))
    return key_join(a, b, "k", "k_s", band).select("row.*", *cols)


def check_range(proof: Proof, key: PublicKey, question: Question) -> Verdict:
    ok = question.answered_by(proof, key)
    if not all(ok.values()):
        return judge(ok, {})
    rules, rows = range_rules(proof, "s", question.key_range)
    return judge(ok, rules, rows.select("row.*"))


def range_rules(proof: Proof, side: str, limits: tuple) -> tuple[dict, DataFrame]:
    """What must hold of a range proof, and its rows in the range (pos, k, row)."""
    h = proof.headers[side][0]
    rows = C.with_key(proof.sections[f"rows_{side}"], h["key"])
    rules = {f"root_{side}": C.root_rule(C.leaves(proof.sections[f"rows_{side}"], h), proof.sections[f"digests_{side}"], h), f"boundaries_{side}": C.closed_rule(C.gaps(rows, h["n"]), interval(rows, *limits), h["n"] + 2)}
    return rules, in_range(rows, limits)


def in_range(df: DataFrame, key_range: tuple | None) -> DataFrame:
    if not key_range:
        return df
    lo, hi = key_range
    df = df.where(F.col("k") >= lo) if lo is not None else df
    return df.where(F.col("k") <= hi) if hi is not None else df


def reached(spans: tuple[str, str], rows: DataFrame, kind) -> DataFrame:
    """(lo, hi): intervals of keys of type ``kind`` that rows (k, row) reach over, by two expressions; null: unbounded."""
    ends = rows.where("k is not null").select("row.*").select(F.expr(spans[0]).cast(kind).alias("a"), F.expr(spans[1]).cast(kind).alias("z"))
    return ends.select(F.when(F.col("a").isNull(), C.infinite(kind, -1)).otherwise(C.low(F.col("a"))).alias("lo"), F.when(F.col("z").isNull(), C.infinite(kind, 1)).otherwise(C.low(F.col("z"))).alias("hi"))


def within_reach(spans: tuple[str, str]):
    """The join condition of k_s with the columns of the reaching row."""
    low, high = (F.lit(True) if x == "null" else F.expr(f"k_s {op} {x}") for x, op in zip(spans, (">=", "<="), strict=True))
    return low & high


def check_one_index(proof: Proof, key: PublicKey, question: Question) -> Verdict:
    ok = question.answered_by(proof, key)
    if not all(ok.values()):
        return judge(ok, {})
    (hr, _), (hs, _), band = proof.headers["r"], proof.headers["s"], question.band
    r, s = C.with_key(proof.sections["rows_r"], question.key("r"), "seq"), C.with_key(proof.sections["rows_s"], hs["key"])
    rules = {
        "seal_r": C.root_rule(C.leaves(proof.sections["rows_r"], hr, "seq"), None, hr),
        "ranks": C.rank_rule(proof.sections["ranks"].withColumn("side", F.lit(0)), r.select(F.lit(0).alias("side"), "seq", "k"), hr["n"]),
        "root_s": C.root_rule(C.leaves(proof.sections["rows_s"], hs), proof.sections["digests_s"], hs),
    }
    if "marks_r" in proof.sections:
        r = C.marked(r, proof.sections["marks_r"])
        rules["marks_once"] = C.single_rule(r, proof.sections["marks_r"])
    asked = in_range(r, question.key_range)
    if question.reach:
        spans = reached(question.reach, asked, s.schema["k"].dataType)
        cols = side_columns(r, s)
        b = s.select(F.col("k").alias("k_s"), F.col("row").alias("row_s"))
        a = asked.select(F.col("seq").alias("_at"), "row", "row.*")
        result = reach_join(a, b, question.reach, within_reach(question.reach), "_at", hs["n"]).select("row.*", *cols)
    else:
        # full rows are kept only where marked, keys everywhere
        spans, result = C.points(asked), joined(asked.where("mark") if "marks_r" in proof.sections else asked, s, band)
    rules["boundaries"] = C.closed_rule(C.gaps(s, hs["n"], band), spans, hs["n"] + hr["n"] + 1)
    if "marks_r" in proof.sections and not question.reach:
        rules["marks_r"] = C.mark_rule(asked.select("k", "mark"), s.select("k", F.lit(True).alias("mark")), band)
    return judge(ok, rules, result)


def check_two_index(proof: Proof, key: PublicKey, question: Question) -> Verdict:
    ok = question.answered_by(proof, key)
    if not all(ok.values()):
        return judge(ok, {})
    (hr, _), (hs, _) = proof.headers["r"], proof.headers["s"]
    band, limits = question.band, question.key_range
    r, s = C.with_key(proof.sections["rows_r"], hr["key"]), C.with_key(proof.sections["rows_s"], hs["key"])
    gaps_r, gaps_s = C.gaps(r, hr["n"], band), C.gaps(s, hs["n"])
    asked_r, asked_s, both = in_range(r, limits), in_range(s, limits), hr["n"] + hs["n"] + 2
    rules = {
        "root_r": C.root_rule(C.leaves(proof.sections["rows_r"], hr), proof.sections["digests_r"], hr),
        "root_s": C.root_rule(C.leaves(proof.sections["rows_s"], hs), proof.sections["digests_s"], hs),
    }
    if limits:
        # nothing of R is hidden in the range, so what S hides there has no partner
        rules |= {"boundaries_s": C.closed_rule(C.gaps(s, hs["n"], band) if band else gaps_s, C.points(asked_r), both), "hidden": C.closed_rule(gaps_r, interval(r, *limits), both)}
    elif band:
        rules |= {"boundaries_s": C.closed_rule(C.gaps(s, hs["n"], band), C.points(r), both), "boundaries_r": C.closed_rule(gaps_r, C.points(s), both), "hidden": C.disjoint_rule(gaps_r, gaps_s, both)}
    else:
        rules["boundaries"] = C.two_tree_rule(gaps_r, gaps_s, r, s, 2 * both)
    return judge(ok, rules, joined(asked_r, asked_s, band))


def interval(rows: DataFrame, lo, hi) -> DataFrame:
    """One closed interval of the rows' key type; None: unbounded."""
    kind = rows.schema["k"].dataType
    return rows.sparkSession.range(1).select((C.infinite(kind, -1) if lo is None else C.low(F.lit(lo).cast(kind))).alias("lo"), (C.infinite(kind, 1) if hi is None else C.low(F.lit(hi).cast(kind))).alias("hi"))


def check_index_free(proof: Proof, key: PublicKey, question: Question) -> Verdict:
    """Also the hash variant, which has no ranks."""
    ok = question.answered_by(proof, key)
    if not all(ok.values()):
        return judge(ok, {})
    (hr, _), (hs, _) = proof.headers["r"], proof.headers["s"]
    r, s = (C.marked(C.with_key(proof.sections[f"rows_{x}"], question.key(x), "seq"), proof.sections[f"marks_{x}"]) for x in ("r", "s"))
    rules = {
        "seal_r": C.root_rule(C.leaves(proof.sections["rows_r"], hr, "seq"), None, hr),
        "seal_s": C.root_rule(C.leaves(proof.sections["rows_s"], hs, "seq"), None, hs),
        "marks_once_r": C.single_rule(r, proof.sections["marks_r"]),
        "marks_once_s": C.single_rule(s, proof.sections["marks_s"]),
        "marks": C.mark_rule(r, s, question.band),
    }
    if question.method != "hash":
        both = r.select(F.lit(0).alias("side"), "seq", "k").unionByName(s.select(F.lit(1).alias("side"), "seq", "k"))
        rules["ranks"] = C.rank_rule(proof.sections["ranks"], both, hr["n"] + hs["n"])
    # full rows are kept only where marked, keys everywhere
    return judge(ok, rules, joined(r.where("mark"), s.where("mark"), question.band))


def check_theta(proof: Proof, key: PublicKey, question: Question) -> Verdict:
    """Marked rows are compared with marked ones for the result, unmarked ones with all of the other side for the rule,
    up to a first partner or by its extreme."""
    ok = question.answered_by(proof, key)
    if not all(ok.values()):
        return judge(ok, {})
    (hr, _), (hs, _), p = proof.headers["r"], proof.headers["s"], question.predicate
    held = {x: C.marked(proof.sections[f"rows_{x}"].select("seq", "row"), proof.sections[f"marks_{x}"]) for x in ("r", "s")}
    r = held["r"].select(F.col("seq").alias("_at"), "row", F.col("mark").alias("_m_r"), "row.*")
    s = held["s"].select(F.col("seq").alias("_at_s"), F.col("row").alias("row_s"), F.col("mark").alias("_m_s"), "row.*")
    cols = side_columns(proof.sections["rows_r"], proof.sections["rows_s"])
    lost = having_partner(r.where("not _m_r"), s, p, "_at", "_at_s", hs["n"]).select(F.lit(1).alias("x"))
    lost = lost.unionByName(having_partner(s.where("not _m_s"), r, p, "_at_s", "_at", hr["n"]).select(F.lit(1).alias("x")))
    rules = {
        "seal_r": C.root_rule(C.leaves(proof.sections["rows_r"], hr, "seq"), None, hr),
        "seal_s": C.root_rule(C.leaves(proof.sections["rows_s"], hs, "seq"), None, hs),
        "marks_once_r": C.single_rule(held["r"], proof.sections["marks_r"]),
        "marks_once_s": C.single_rule(held["s"], proof.sections["marks_s"]),
        "marks": C.count(lost),
    }
    return judge(ok, rules, predicate_join(r.where("_m_r"), s.where("_m_s"), p, "_at", "_at_s", hs["n"]).select("row.*", *cols))


def check_ship_all(proof: Proof, key: PublicKey, question: Question, hint: str | None = None) -> Verdict:
    ok = question.answered_by(proof, key)
    if not all(ok.values()):
        return judge(ok, {})
    (hr, _), (hs, _) = proof.headers["r"], proof.headers["s"]
    r, s = (C.with_key(proof.sections[f"rows_{x}"], question.key(x), "seq") for x in ("r", "s"))
    rules = {"seal_r": C.root_rule(C.leaves(proof.sections["rows_r"], hr, "seq"), None, hr), "seal_s": C.root_rule(C.leaves(proof.sections["rows_s"], hs, "seq"), None, hs)}
    return judge(ok, rules, joined(r, s.hint(hint) if hint else s, question.band))


def check_whole(proof: Proof, key: PublicKey, question: Question) -> Verdict:
    """One relation, shipped whole."""
    ok = question.answered_by(proof, key)
    if not all(ok.values()):
        return judge(ok, {})
    h, rows = proof.headers["s"][0], proof.sections["rows_s"]
    return judge(ok, {"seal_s": C.root_rule(C.leaves(rows, h, "seq"), None, h)}, rows.select("row.*"))


def check_probe_loop(proof: Proof, key: PublicKey, question: Question) -> Verdict:
    """Every round's root is rebuilt, and its rows must enclose the round's key."""
    ok = question.answered_by(proof, key)
    if not all(ok.values()):
        return judge(ok, {})
    (hr, _), (hs, _) = proof.headers["r"], proof.headers["s"]
    r = C.with_key(proof.sections["rows_r"], question.key("r"), "seq")
    s = proof.sections["rows_s"].select("round", "pos", "row", "row.*").select("round", "pos", F.expr(hs["key"]).alias("k"), "row")
    own = s.join(r.select(F.col("seq").alias("round"), F.col("k").alias("target")), "round")
    per = own.groupBy("round", "target").agg(F.min("pos").alias("a"), F.max("pos").alias("z"), F.count_distinct("pos").alias("n"), F.count(F.lit(1)).alias("m"), F.min(F.struct("pos", "k"))["k"].alias("lo"), F.max(F.struct("pos", "k"))["k"].alias("hi"))
    enclosed = (F.col("n") == F.col("z") - F.col("a") + 1) & (F.col("m") == F.col("n")) & ((F.col("a") == 1) | (F.col("lo") < F.col("target"))) & ((F.col("z") == hs["n"]) | (F.col("hi") > F.col("target")))
    missing = r.where("k is not null").select(F.col("seq").alias("round")).join(per.where(enclosed).select("round"), "round", "left_anti") if hs["n"] else r.limit(0)
    rules = {"seal_r": C.root_rule(C.leaves(proof.sections["rows_r"], hr, "seq"), None, hr), "roots": roots_by_round(proof, hs), "boundaries": C.count(missing)}
    cols = side_columns(r, s)
    b = s.select("round", F.col("k").alias("k_s"), F.col("row").alias("row_s"))
    result = r.select(F.col("seq").alias("round"), "k", "row").join(b, "round").where("k = k_s").select("row.*", *cols)
    return judge(ok, rules, result)


def check_ranked(proof: Proof, key: PublicKey, question: Question) -> Verdict:
    """Selections on both inputs by range proofs, joined on other attributes by the server's ranks and marks over the two ranges."""
    ok = question.answered_by(proof, key)
    if not all(ok.values()):
        return judge(ok, {})
    rules, sides = {}, {}
    for i, x in enumerate(("r", "s")):
        found, rows = range_rules(proof, x, question.ranges[x])
        own = C.with_key(rows.select("pos", "row"), question.join[x]).withColumnRenamed("pos", "seq")
        sides[x] = C.marked(own, proof.sections[f"marks_{x}"]).withColumn("side", F.lit(i))
        rules |= found | {f"marks_once_{x}": C.single_rule(sides[x], proof.sections[f"marks_{x}"])}
    r, s = sides["r"], sides["s"]
    rules["marks"] = C.mark_rule(r, s)
    rules["ranks"] = C.rank_rule(proof.sections["ranks"], r.select("side", "seq", "k").unionByName(s.select("side", "seq", "k")), sum(h["n"] for h, _ in proof.headers.values()))
    return judge(ok, rules, joined(r.where("mark"), s.where("mark")))


def roots_by_round(proof: Proof, h: dict) -> DataFrame:
    from provenjoin.functions import canon
    from provenjoin.owner.trees import height, leaf_digest

    n, f, how = h["n"], h["fanout"], h["hash"]
    rows, digests = proof.sections["rows_s"], proof.sections["digests_s"]
    keyed = rows.select("round", "pos", "row", "row.*").select("round", "pos", F.expr(h["key"]).alias("k"), "row")
    level = keyed.select("round", (F.col("pos") - 1).alias("idx"), leaf_digest(rows.schema["row"].dataType, F.col("k"), how).alias("digest"), F.lit(0).cast("long").alias("bad"))
    given = lambda k: digests.where(F.col("level") == k).select("round", "idx", "digest", F.lit(0).cast("long").alias("bad"))
    level = level.unionByName(given(0))
    for k in range(height(n, f)):
        size = -(-n // f**k)
        kids = F.array_sort(F.collect_list(F.struct("idx", "digest")))
        up = level.groupBy("round", F.floor(F.col("idx") / f).alias("idx")).agg(kids.alias("kids"), F.sum("bad").alias("below"))
        first = F.col("idx") * f
        fits = F.transform("kids", lambda c: c["idx"]) == F.sequence(first, F.greatest(first, F.least(first + f, F.lit(size)) - 1))
        level = up.select("round", "idx", canon.node(F.transform("kids", lambda c: c["digest"]), how).alias("digest"), (F.col("below") + (~fits).cast("long")).alias("bad")).unionByName(given(k + 1))
    return C.count(level.where((F.col("bad") > 0) | (F.col("idx") != 0) | (F.col("digest") != h["root"])))


CHECKS = {"range": check_range, "one_index": check_one_index, "two_index": check_two_index, "index_free": check_index_free, "hash": check_index_free, "theta": check_theta, "ship_all": check_ship_all, "probe_loop": check_probe_loop, "ranked": check_ranked, "whole": check_whole}


def check(proof: Proof, key: PublicKey, question: Question) -> Verdict:
    """The check is of the method that was asked for, whatever the proof says it is."""
    return CHECKS[question.method](proof, key, question)
