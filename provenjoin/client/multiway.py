"""Verification of multi-way plans, and of demand-driven joins under a pulled-up selection."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provenjoin.client import rules as C
from provenjoin.client.check import joined, range_rules, side_columns
from provenjoin.client.question import Question
from provenjoin.client.verdict import Verdict, judge
from provenjoin.functions.signing import PublicKey
from provenjoin.proof import Proof
from provenjoin.sources.store import keep


def _split(s: DataFrame, hidden: DataFrame, most: int) -> tuple[DataFrame, DataFrame]:
    """S rows whose key is closed in R, and those that were handed on unprobed."""
    unprobed = C.open_keys(hidden, s, most)
    return s.join(unprobed, "k", "left_anti"), s.join(unprobed, "k", "left_semi").select("k", "row")


def first_operator(proof: Proof, key: PublicKey, question: Question) -> tuple[dict, dict, DataFrame | None, DataFrame | None]:
    """Signatures, rules, the partial result (columns of R, then of S), and the S rows handed on (k, row)."""
    ok = question.answered_by(proof, key)
    if not all(ok.values()):
        return ok, {}, None, None
    p, (hr, _), (hs, _) = proof.sections, proof.headers["r"], proof.headers["s"]
    most = hr["n"] + hs["n"] + 2
    if question.method == "two_index_on_demand":
        r, s = C.with_key(p["rows_r"], hr["key"]), C.with_key(p["rows_s"], hs["key"])
        gaps_r, gaps_s = C.gaps(r, hr["n"]), C.gaps(s, hs["n"])
        rules = {"root_r": C.root_rule(C.leaves(p["rows_r"], hr), p["digests_r"], hr), "root_s": C.root_rule(C.leaves(p["rows_s"], hs), p["digests_s"], hs), "boundaries": C.two_tree_rule(gaps_r, gaps_s, r, s.limit(0), 2 * most)}
        probed, handed = _split(s, gaps_r, most)
        return ok, rules, joined(r, probed), handed
    if question.method == "one_index_on_demand":
        r, s = C.with_key(p["rows_r"], hr["key"]), C.with_key(p["rows_s"], question.key("s"), "seq")
        rules = {"root_r": C.root_rule(C.leaves(p["rows_r"], hr), p["digests_r"], hr), "seal_s": C.root_rule(C.leaves(p["rows_s"], hs, "seq"), None, hs), "ranks": C.rank_rule(p["ranks"].withColumn("side", F.lit(0)), s.select(F.lit(0).alias("side"), "seq", "k"), hs["n"])}
        probed, handed = _split(s, C.gaps(r, hr["n"]), most)
        return ok, rules, joined(r, probed), handed
    if question.method == "index_free_on_demand":
        r, s = (C.marked(C.with_key(p[f"rows_{x}"], question.key(x), "seq"), p[f"marks_{x}"]) for x in ("r", "s"))
        both = r.select(F.lit(0).alias("side"), "seq", "k").unionByName(s.select(F.lit(1).alias("side"), "seq", "k"))
        # a marked S row needs all its R partners marked; an unmarked one with a partner is handed on
        rules = {
            "seal_r": C.root_rule(C.leaves(p["rows_r"], hr, "seq"), None, hr),
            "seal_s": C.root_rule(C.leaves(p["rows_s"], hs, "seq"), None, hs),
            "ranks": C.rank_rule(p["ranks"], both, most),
            "marks_once_r": C.single_rule(r, p["marks_r"]),
            "marks_once_s": C.single_rule(s, p["marks_s"]),
            "marks": C.count(s.where("mark").select("k").distinct().join(r.where("not mark").select("k").distinct(), "k")),
        }
        handed = s.where("not mark").join(r.select("k").distinct(), "k", "left_semi").select("k", "row")
        return ok, rules, joined(r.where("mark"), s.where("mark")), handed
    raise ValueError(question.method)


def left_side(partial: DataFrame, attribute: str) -> DataFrame:
    """(k, row) of what is joined so far; attribute: an expression over its columns."""
    return partial.select(F.expr(attribute).alias("k"), F.struct(*[F.col(f"`{c}`") for c in partial.columns]).alias("row"))


def extended(left: DataFrame, t: DataFrame) -> DataFrame:
    """Joined rows with the columns of one more relation."""
    cols = side_columns(left, t)
    return left.join(t.select(F.col("k").alias("k_t"), F.col("row").alias("row_s")), F.col("k") == F.col("k_t")).select("row.*", *cols)


def shown_rows(proof: Proof, question: Question) -> DataFrame:
    """(k, row, and mark where there are marks) that a further operator's proof shows of its relation."""
    p = proof.sections
    if question.method == "last_one_index":
        return C.with_key(p["rows_t"], proof.headers["t"][0]["key"])
    return C.marked(C.with_key(p["rows_t"], question.key("t"), "seq"), p["marks_t"])


def next_rules(proof: Proof, question: Question, t: DataFrame, keys: DataFrame) -> dict[str, DataFrame]:
    """What must hold of a further operator that is asked for ``keys`` (k, distinct); t: its shown rows. Its other
    input is what the client made, so only that input's ranks come."""
    p, h = proof.sections, proof.headers["t"][0]
    ranks = {"ranks": C.key_rank_rule(p["ranks"], keys)}
    if question.method == "last_one_index":
        return ranks | {"root": C.root_rule(C.leaves(p["rows_t"], h), p["digests_t"], h), "boundaries": C.closed_rule(C.gaps(t, h["n"]), C.points(keys))}
    of_t = C.rank_rule(p["ranks_t"].withColumn("side", F.lit(0)), t.select(F.lit(0).alias("side"), "seq", "k"), h["n"])
    return ranks | {"seal": C.root_rule(C.leaves(p["rows_t"], h, "seq"), None, h), "ranks_t": of_t, "marks_once": C.single_rule(t, p["marks_t"]), "marks": C.count(t.where("not mark").select("k").distinct().join(keys, "k"))}


def check_plan(first: Proof, others: list[Proof], key: PublicKey, question: Question, further: list[tuple[str, Question]], condition: str | None = None) -> Verdict:
    """A left-deep plan of any length: the first operator, then one proof for each further relation.

    question: of the first operator; further: for each of the others the attribute over what is joined so far, and
    its question. The first of them settles the rows of S that were handed on, so its attribute must be S's.
    condition: what closes a cycle of join conditions, applied as a selection on top. Each intermediate result is
    written once and takes part in the next operator's rules; nothing is released before all rules of all operators hold.
    """
    ok, rules, partial, handed = first_operator(first, key, question)
    sides = ["t" if i == 1 else f"t{i}" for i in range(1, len(further) + 1)]
    ok["operators"] = len(others) == len(further)
    for side, proof, (_, asked) in zip(sides, others, further, strict=False):
        ok |= {f"{k}_{side}" if not k.startswith("signature") else f"signature_{side}": v for k, v in asked.answered_by(proof, key).items()}
    if not all(ok.values()):
        return judge(ok, {})
    loose = handed.select("row.*")
    for i, (side, proof, (attribute, asked)) in enumerate(zip(sides, others, further, strict=True)):
        left, t = left_side(partial, attribute), shown_rows(proof, asked)
        keys = left.select("k").where("k is not null").distinct()
        if i == 0:
            waiting = loose.select(F.expr(attribute).alias("k")).where("k is not null").distinct()
            keys = keys.unionByName(waiting).distinct()
            rules["handed"] = C.count(t.select("k").where("k is not null").distinct().join(waiting, "k"))
        # the input of the next operator is asked for by several rules
        keys = keep(keys, "inputs")
        rules |= {f"{k}_{side}": v for k, v in next_rules(proof, asked, t, keys).items()}
        partial = extended(left, t.where("mark") if "mark" in t.columns else t)
        if i + 1 < len(further):
            partial = keep(partial, "joined")
    return judge(ok, rules, partial.where(condition) if condition else partial, handed)


def check_with_selection(proof: Proof, key: PublicKey, question: Question, selection: str) -> Verdict:
    """A demand-driven join under a selection on S that the client applies: what was not probed must fail it."""
    ok, rules, partial, handed = first_operator(proof, key, question)
    if not all(ok.values()):
        return judge(ok, {})
    rules["handed"] = C.count(handed.select("row.*").where(selection))
    return judge(ok, rules, partial.where(selection), handed)


def check_pushed(selected: Proof, last: Proof, key: PublicKey, chosen: Question, attribute: str, question: Question) -> Verdict:
    """A selection pushed below the join: a range proof (``chosen``), whose rows are the unindexed input of a join
    with one more relation. ``attribute``: an expression over the selected rows."""
    ok = {f"{k}_selected": v for k, v in chosen.answered_by(selected, key).items()} | question.answered_by(last, key)
    if not all(ok.values()):
        return judge(ok, {})
    rules, rows = range_rules(selected, "s", chosen.key_range)
    left = left_side(rows.select("row.*"), attribute)
    keys, t = left.select("k").where("k is not null").distinct(), shown_rows(last, question)
    rules |= next_rules(last, question, t, keys)
    return judge(ok, rules, joined(left, t.where("mark") if "mark" in t.columns else t))
