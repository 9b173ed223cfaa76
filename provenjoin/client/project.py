"""Verification of a projected join: attribute roots first, then trees and boundaries as for the two-index merge."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from provenjoin.client import rules as C
from provenjoin.client.check import joined, reached, side_columns, within_reach
from provenjoin.client.question import Question
from provenjoin.client.verdict import Verdict, judge
from provenjoin.functions import canon
from provenjoin.functions.attributes import hidden_parts, subtree
from provenjoin.functions.signing import PublicKey
from provenjoin.operators.interval import reach_join
from provenjoin.owner.trees import leaf_digest
from provenjoin.proof import Proof

HELD = T.StructType([T.StructField("k", T.LongType()), T.StructField("attributes", T.StringType(), False)])


def attribute_root(schema: T.StructType, names: list[str], how: str):
    ids = {i for i, f in enumerate(schema) if f.name in names}
    known = {p: F.get(F.col("hashes"), i) for i, p in enumerate(hidden_parts(len(schema), ids))}
    return subtree(0, len(schema), lambda i: canon.attribute(F.col(f"kept.`{schema[i].name}`"), schema[i].dataType), how, known)


def rebuilt(rows: DataFrame, schema: T.StructType, keep: list[str], key: list[str], key_text: str, how: str) -> DataFrame:
    """(pos, k, row, is_partner): the key from the kept attributes, the row's digest from them and the hashes."""
    root = F.when(F.col("is_partner"), attribute_root(schema, [*keep, *key], how)).otherwise(attribute_root(schema, key, how))
    return rows.select("pos", "is_partner", F.col("kept").alias("row"), root.alias("attributes"), "kept.*").select("pos", "is_partner", F.expr(key_text).cast("long").alias("k"), "row", "attributes")


def projected_sides(proof: Proof, question: Question) -> tuple[dict, dict]:
    """Rules of both roots, and both sides' rows. Names and types of the attributes are those of the signed header."""
    sides, rules = {}, {}
    for x in ("r", "s"):
        h = proof.headers[x][0]
        schema = T.StructType.fromJson(json.loads(h["attributes"]))
        keep, key_columns = list(question.kept[x]), list(question.kept[f"{x}_key"])
        due = [f.name for f in schema if f.name in (*keep, *key_columns)]
        kept = proof.sections[f"rows_{x}"].schema["kept"].dataType
        if [(f.name, f.dataType) for f in kept] != [(f.name, f.dataType) for f in schema if f.name in due]:
            rules[f"attributes_{x}"] = proof.sections[f"rows_{x}"].sparkSession.sql("select 1L as bad")
            continue
        rows = rebuilt(proof.sections[f"rows_{x}"], schema, keep, key_columns, question.key(x), h["hash"])
        held = rows.select("pos", F.struct("k", "attributes").alias("row"), "k")
        own = held.select((F.col("pos") - 1).alias("idx"), leaf_digest(HELD, F.col("k"), h["hash"]).alias("digest"))
        rules[f"root_{x}"] = C.root_rule(own, proof.sections[f"digests_{x}"], h)
        sides[x] = rows
    return rules, sides


def check_projected(proof: Proof, key: PublicKey, question: Question) -> Verdict:
    ok = question.answered_by(proof, key)
    if not all(ok.values()):
        return judge(ok, {})
    rules, sides = projected_sides(proof, question)
    if len(sides) < 2:
        return judge(ok, rules)
    r, s, n_r, n_s = sides["r"], sides["s"], proof.headers["r"][0]["n"], proof.headers["s"][0]["n"]
    rules["boundaries"] = C.two_tree_rule(C.gaps(r.select("pos", "k"), n_r), C.gaps(s.select("pos", "k"), n_s), r, s, 2 * (n_r + n_s + 2))
    # a row that joins must have come with its attributes
    pairs = r.select("k", F.col("is_partner").alias("a")).join(s.select("k", F.col("is_partner").alias("b")), "k")
    rules["attributes"] = C.count(pairs.where("not a or not b"))
    return judge(ok, rules, joined(r, s).select(*question.kept["r"], *question.kept["s"]))


def check_theta_projected(proof: Proof, key: PublicKey, question: Question) -> Verdict:
    """A theta join whose partners of a key of R are an interval of S's keys (``reach`` over R's key attributes).
    R is shown whole; rows without a partner have their key attributes only."""
    ok = question.answered_by(proof, key)
    if not all(ok.values()):
        return judge(ok, {})
    rules, sides = projected_sides(proof, question)
    if len(sides) < 2:
        return judge(ok, rules)
    r, s, n_r, n_s = sides["r"], sides["s"], proof.headers["r"][0]["n"], proof.headers["s"][0]["n"]
    kind, most = s.schema["k"].dataType, n_r + n_s + 1
    spans = reached(question.reach, r, kind)
    rules["whole"] = C.count(r).select(F.abs(F.col("bad") - n_r).alias("bad"))
    rules["boundaries"] = C.closed_rule(C.gaps(s.select("pos", "k"), n_s), spans, most)
    # no row without its attributes has a partner
    rules["attributes_r"] = C.closed_rule(C.points(s), reached(question.reach, r.where("not is_partner"), kind), most)
    rules["attributes_s"] = C.closed_rule(C.points(s.where("not is_partner")), spans, most)
    a = r.where("is_partner").select(F.col("pos").alias("_at"), F.struct(*[F.col(f"row.`{c}`") for c in question.kept["r"]]).alias("row"), F.col("row").alias("_all")).select("_at", "row", "_all.*")
    b = s.where("is_partner").select(F.col("k").alias("k_s"), F.struct(*[F.col(f"row.`{c}`") for c in question.kept["s"]]).alias("row_s"))
    return judge(ok, rules, reach_join(a, b, question.reach, within_reach(question.reach), "_at", n_s).select("row.*", *side_columns(a, b.withColumnRenamed("row_s", "row"))))
