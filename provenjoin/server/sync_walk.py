"""Synchronised walk: S against several trees on the same attribute, without intermediate results.

Between two neighbouring keys of the second tree no row of it exists. Once a key of S in
such a stretch has found a partner in the first tree, all further keys of S in the stretch
are known to be lost and are not looked up at all.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provenjoin.operators.order import ordered
from provenjoin.owner.trees import Sealed
from provenjoin.proof import Proof
from provenjoin.server import exposure as X
from provenjoin.server.prove import keyed, rank_list
from provenjoin.sources.store import keep


def lookups(keys: DataFrame, trees: list[Sealed], n_keys: int | None = None) -> list[DataFrame]:
    """For each tree, the keys (column key) that are looked up in it. The trees take turns in the given order:
    the keys still alive after one go on to the next, less those that a later tree's empty stretch makes needless."""
    out, alive = [], keys.select("key")
    for i, tree in enumerate(trees):
        own = X.distinct_keys(tree.rows)
        if i + 1 < len(trees):
            nxt = X.distinct_keys(trees[i + 1].rows)
            merged = alive.withColumn("_s", F.lit(True)).join(nxt.withColumn("_n", F.lit(True)), "key", "full_outer").join(own.withColumn("_h", F.lit(True)), "key", "left")
            merged = merged.select("key", F.coalesce("_s", F.lit(False)).alias("in_s"), F.when(F.col("_n"), F.col("key")).alias("bound"), F.when(F.col("_s") & F.col("_h"), F.col("key")).alias("hit"))
            at = ordered(merged, ["key"], "keys", X.bound(n_keys, trees[i + 1].n)).before("bound", "hit").rows
            skipped = F.col("bound").isNull() & F.col("hit_before").isNotNull() & (F.col("bound_before").isNull() | (F.col("hit_before") >= F.col("bound_before")))
            alive = X.keep(at.where(F.col("in_s") & ~skipped).select("key"), "alive")
        out.append(alive)
        alive = alive.join(own, "key", "left_semi")
    return out


ORDERS = ("fixed", "selective_first", "round_robin", "dynamic")
#: Stretches of S's keys whose order of trees is chosen by itself under the dynamic order.
STRETCHES = 64


def turns(keys: DataFrame, trees: list[Sealed], order: str, n_keys: int | None) -> DataFrame:
    """(key, turn): the tree in which a key is looked up first; the others follow in the given order.

    round_robin deals stretches of keys in turn; dynamic gives each stretch the tree that has fewest of its keys."""
    m = len(trees)
    at = ordered(keys.select("key"), ["key"], "keys", n_keys).positions("rank").select("key", "rank")
    n = at.agg(F.count(F.lit(1)).alias("n"))
    at = keep(at.join(F.broadcast(n)).select("key", F.floor((F.col("rank") - 1) * STRETCHES / F.col("n")).alias("stretch")), "stretches")
    if order == "round_robin":
        return at.select("key", (F.col("stretch") % m).alias("turn"))
    # one row a stretch and tree: at most STRETCHES * m
    hits = None
    for i, t in enumerate(trees):
        own = at.join(X.distinct_keys(t.rows), "key", "left_semi").groupBy("stretch").agg(F.count(F.lit(1)).alias("n")).select("stretch", F.lit(i).alias("i"), "n")
        hits = own if hits is None else hits.unionByName(own)
    every = keys.sparkSession.range(STRETCHES).select(F.col("id").alias("stretch"), F.explode(F.array(*[F.lit(i) for i in range(m)])).alias("i"))
    best = every.join(hits, ["stretch", "i"], "left").groupBy("stretch").agg(F.min(F.struct(F.coalesce("n", F.lit(0)).alias("n"), "i"))["i"].cast("long").alias("turn"))
    return at.join(F.broadcast(best), "stretch").select("key", "turn")


def all_lookups(keys: DataFrame, trees: list[Sealed], order: str = "fixed", n_keys: int | None = None) -> list[DataFrame]:
    """``lookups`` under an order of the trees: 'fixed' as given, 'selective_first' the smallest first, or turns by key."""
    if order not in ORDERS:
        raise ValueError(order)
    m = len(trees)
    if order in ("fixed", "selective_first") or m == 1:
        line = sorted(range(m), key=lambda i: trees[i].n) if order == "selective_first" else list(range(m))
        found = lookups(keys, [trees[i] for i in line], n_keys)
        return [found[line.index(i)] for i in range(m)]
    dealt = keep(turns(keys, trees, order, n_keys), "turns")
    out: list[DataFrame | None] = [None] * m
    for first in range(m):
        line = [(first + i) % m for i in range(m)] if order == "round_robin" else [first, *(i for i in range(m) if i != first)]
        for i, found in zip(line, lookups(dealt.where(F.col("turn") == first).select("key"), [trees[i] for i in line], n_keys), strict=True):
            out[i] = found if out[i] is None else out[i].unionByName(found)
    return out


def prove_sync(s: Sealed, s_key: str, trees: list[Sealed], order: str = "fixed") -> Proof:
    """order: one of ORDERS. Whatever it is, the client's rule is the same: it changes only what is looked up."""
    rows = keyed(s, s_key)
    targets = all_lookups(X.distinct_keys(rows, "k"), trees, order, s.n)
    everywhere = X.distinct_keys(rows, "k")
    for t in trees:
        everywhere = everywhere.join(X.distinct_keys(t.rows), "key", "left_semi")
    marks = rows.join(everywhere.select(F.col("key").alias("k"), F.lit(True).alias("mark")), "k", "left").select("seq", F.coalesce("mark", F.lit(False)).alias("mark"))
    sections, headers = {"rows_s": rows.select("seq", "row"), "ranks": rank_list(rows, s.n), "marks_s": marks}, {"s": (s.header, s.signature)}
    for i, (tree, keys) in enumerate(zip(trees, targets, strict=True)):
        shown = X.shown_positions(tree, keys, n_targets=s.n)
        sections |= {f"rows_{i}": X.shown_rows(tree, shown), f"digests_{i}": X.digest_cover(tree, shown)}
        headers[str(i)] = (tree.header, tree.signature)
    return Proof("sync", headers, sections, {"s_key": s_key})
