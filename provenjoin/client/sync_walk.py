"""Verification of the synchronised walk."""

from __future__ import annotations

from pyspark.sql import functions as F

from provenjoin.client import rules as C
from provenjoin.client.check import side_columns
from provenjoin.client.question import Question
from provenjoin.client.verdict import Verdict, judge
from provenjoin.functions.signing import PublicKey
from provenjoin.proof import Proof


def check_sync(proof: Proof, key: PublicKey, question: Question) -> Verdict:
    """Every key of S is closed and absent in one tree, or closed in all; then no result is lost. The question's
    sides are s and 0, 1, ... in any order of the trees."""
    ok = question.answered_by(proof, key)
    if not all(ok.values()):
        return judge(ok, {})
    m, hs = len(question.sides) - 1, proof.headers["s"][0]
    s = C.marked(C.with_key(proof.sections["rows_s"], question.key("s"), "seq"), proof.sections["marks_s"])
    rules = {"seal_s": C.root_rule(C.leaves(proof.sections["rows_s"], hs, "seq"), None, hs), "marks_once": C.single_rule(s, proof.sections["marks_s"]), "ranks": C.rank_rule(proof.sections["ranks"].withColumn("side", F.lit(0)), s.select(F.lit(0).alias("side"), "seq", "k"), hs["n"])}
    state = s.select("k").where("k is not null").distinct()
    result, full = s.where("mark").select("k", "row"), s.select("k", "mark").where("k is not null").groupBy("k").agg(F.min("mark").alias("mark"))
    for i in range(m):
        h = proof.headers[str(i)][0]
        t = C.with_key(proof.sections[f"rows_{i}"], h["key"])
        rules[f"root_{i}"] = C.root_rule(C.leaves(proof.sections[f"rows_{i}"], h), proof.sections[f"digests_{i}"], h)
        opened = C.open_keys(C.gaps(t, h["n"]), state.select("k"), h["n"] + hs["n"] + 1).withColumn(f"open_{i}", F.lit(True))
        there = t.select("k").where("k is not null").distinct()
        state = state.join(opened, "k", "left").join(there.withColumn(f"in_{i}", F.lit(True)), "k", "left")
        full = full.join(there, "k", "left_semi")
        cols = side_columns(result, t)
        both = result.join(t.select(F.col("k").alias("k_t"), F.col("row").alias("row_s")), F.col("k") == F.col("k_t"))
        result = both.select("k", F.struct("row.*", *cols).alias("row"))
    lost = " or ".join(f"(open_{i} is null and in_{i} is null)" for i in range(m))
    shut = " and ".join(f"open_{i} is null" for i in range(m))
    rules["closed"] = C.count(state.where(f"not ({lost} or ({shut}))"))
    rules["marks_s"] = C.count(full.where("not mark"))
    return judge(ok, rules, result.select("row.*"))
