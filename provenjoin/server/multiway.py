"""Joins of three and more relations: a left-deep plan, its first operator run only as far as the second needs.

R joins S on one attribute, S joins T on another. Rows of S without a partner in T are
undemanded: the first operator need not probe R for them. Those it shows without probing
are handed on, and the second operator proves that T has no partner for them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provenjoin.client import multiway as client
from provenjoin.client import rules as C
from provenjoin.client.question import Asked, Question
from provenjoin.functions.signing import PublicKey
from provenjoin.operators.order import ordered
from provenjoin.owner.trees import Sealed
from provenjoin.proof import Proof
from provenjoin.server import exposure as X
from provenjoin.server.prove import combined_ranks, keyed, marks, rank_list
from provenjoin.sources.store import keep


def demanded(s: Sealed, s_b: str, t: Sealed, t_b: str) -> DataFrame:
    """(pos) of S rows with a partner in T."""
    rows = s.rows.select("pos", "row.*").select("pos", F.expr(s_b).alias("b"))
    keys = t.rows.select("row.*").select(F.expr(t_b).alias("b")).where("b is not null").distinct()
    return keep(rows.join(keys, "b", "left_semi").select("pos"), "demanded")


def stretch_ends(tree: Sealed, shown_keys: DataFrame, n_keys: int | None = None) -> DataFrame:
    """(pos) of the first and last row of every stretch of keys with no shown key of the other tree inside."""
    merged = X.groups_of(tree).join(shown_keys.select("key").distinct().withColumn("_o", F.lit(True)), "key", "full_outer")
    at = merged.select("key", "first", "last", F.coalesce("_o", F.lit(False)).alias("other"))
    at = ordered(at, ["key"], "keys", X.bound(tree.n, n_keys)).before("other").after("other").rows.where("first is not null and not other")
    return at.where("coalesce(other_before, true)").select(F.col("first").alias("pos")).unionByName(at.where("coalesce(other_after, true)").select(F.col("last").alias("pos")))


def two_index_on_demand(tree_r: Sealed, tree_s: Sealed, wanted: DataFrame) -> Proof:
    """wanted: positions of the S rows that later operators or selections can use."""
    keys = tree_s.rows.join(wanted, "pos", "left_semi").select("key").distinct()
    shown_r = X.shown_positions(tree_r, keys, n_targets=tree_s.n)
    rows_r = tree_r.rows.join(shown_r.select("pos"), "pos", "left_semi").select("pos", F.col("key").alias("k"))
    hidden = C.gaps(rows_r, tree_r.n)
    unprobed = C.open_keys(hidden, tree_s.rows.select(F.col("key").alias("k")), tree_r.n + tree_s.n)
    shown_keys = rows_r.select(F.col("k").alias("key")).distinct()
    own = tree_s.rows.select("pos", "key")
    shown_s = own.join(unprobed.withColumnRenamed("k", "key"), "key", "left_semi").select("pos").unionByName(own.join(shown_keys, "key", "left_semi").select("pos")).unionByName(stretch_ends(tree_s, shown_keys, tree_r.n))
    shown_s = keep(shown_s.distinct(), "shown")
    sections = {"rows_r": X.shown_rows(tree_r, shown_r), "digests_r": X.digest_cover(tree_r, shown_r), "rows_s": X.shown_rows(tree_s, shown_s), "digests_s": X.digest_cover(tree_s, shown_s)}
    return Proof("two_index_on_demand", {"r": (tree_r.header, tree_r.signature), "s": (tree_s.header, tree_s.signature)}, sections)


def one_index_on_demand(s: Sealed, s_key: str, tree_r: Sealed, wanted: DataFrame) -> Proof:
    """S whole, R's tree probed for wanted rows only."""
    rows = keyed(s, s_key)
    keys = X.distinct_keys(rows.join(wanted.select(F.col("pos").alias("seq")), "seq", "left_semi"), "k")
    shown = X.shown_positions(tree_r, keys, n_targets=s.n)
    sections = {"rows_s": rows.select("seq", "row"), "ranks": rank_list(rows, s.n), "rows_r": X.shown_rows(tree_r, shown), "digests_r": X.digest_cover(tree_r, shown)}
    return Proof("one_index_on_demand", {"s": (s.header, s.signature), "r": (tree_r.header, tree_r.signature)}, sections, {"s_key": s_key})


def index_free_on_demand(r: Sealed, r_key: str, s: Sealed, s_key: str, wanted: DataFrame) -> Proof:
    """Marks only for pairs that T can use."""
    a, b = keyed(r, r_key), keyed(s, s_key)
    useful = b.join(wanted.select(F.col("pos").alias("seq")), "seq", "left_semi")
    marks_s = b.select("seq").join(marks(useful, a).where("mark"), "seq", "left").select("seq", F.coalesce("mark", F.lit(False)).alias("mark"))
    sections = {"rows_r": a.select("seq", "row"), "rows_s": b.select("seq", "row"), "marks_r": marks(a, useful), "marks_s": marks_s, "ranks": combined_ranks(a, b, r.n + s.n)}
    return Proof("index_free_on_demand", {"r": (r.header, r.signature), "s": (s.header, s.signature)}, sections, {"r_key": r_key, "s_key": s_key})


def key_ranks(keys: DataFrame, most: int | None = None) -> DataFrame:
    """(rank, k) of distinct keys of an input that the client makes itself."""
    return ordered(keys.select(F.col("key").alias("k")), ["k"], "ranks", most).positions("rank").select("rank", "k")


def last_one_index(keys: DataFrame, tree_t: Sealed, n_keys: int | None = None) -> Proof:
    """A further operator over a tree; its other input is what is joined so far, which the client has: only ranks of it
    are sent. keys: column key, distinct."""
    shown = X.shown_positions(tree_t, keys, n_targets=n_keys)
    return Proof("last_one_index", {"t": (tree_t.header, tree_t.signature)}, {"rows_t": X.shown_rows(tree_t, shown), "digests_t": X.digest_cover(tree_t, shown), "ranks": key_ranks(keys, n_keys)})


def last_index_free(keys: DataFrame, t: Sealed, t_key: str, n_keys: int | None = None) -> Proof:
    """The same over a sealed relation: whole, with its rank list and marks."""
    rows = keyed(t, t_key)
    hit = keys.select(F.col("key").alias("k"), F.lit(True).alias("mark"))
    marked = rows.join(hit, "k", "left").select("seq", F.coalesce("mark", F.lit(False)).alias("mark"))
    return Proof("last_index_free", {"t": (t.header, t.signature)}, {"rows_t": rows.select("seq", "row"), "marks_t": marked, "ranks": key_ranks(keys, n_keys), "ranks_t": rank_list(rows, t.n)}, {"t_key": t_key})


def of_own(proof: Proof, **keys: str) -> Question:
    """The question that a server's own proof answers; a client makes its question by itself."""
    return Question(proof.method, {x: Asked(h["relation"], keys.get(x) or proof.terms.get(f"{x}_key") or h["key"]) for x, (h, _) in proof.headers.items()})


def prove_others(first: Proof, others: list[tuple[str, Sealed, str]], key: PublicKey) -> list[Proof]:
    """One proof for each further relation of a left-deep plan; first: the first operator's proof as sent.

    others: (attribute over what is joined so far, a tree or a sealed relation, its attribute). The server asks each
    relation for the keys that the client will have by then, so intermediate results need not be sent.
    """
    _, _, partial, handed = client.first_operator(first, key, of_own(first))
    loose, out = handed.select("row.*"), []
    for i, (attribute, relation, own) in enumerate(others):
        keys = partial.select(F.expr(attribute).alias("key"))
        if i == 0:
            keys = keys.unionByName(loose.select(F.expr(attribute).alias("key")))
        keys = keep(keys.where("key is not null").distinct(), "inputs")
        out.append((last_one_index(keys, relation) if relation.is_tree else last_index_free(keys, relation, own)).sent())
        if i + 1 < len(others):
            t = client.shown_rows(out[-1], of_own(out[-1], t=own))
            partial = keep(client.extended(client.left_side(partial, attribute), t.where("mark") if "mark" in t.columns else t), "joined")
    return out
