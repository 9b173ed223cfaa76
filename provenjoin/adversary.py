"""Forged proofs, each one change away from an honest one. For tests and the attack report only."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from provenjoin.client.check import check
from provenjoin.client.multiway import check_plan, check_with_selection, first_operator
from provenjoin.client.project import check_projected
from provenjoin.client.question import Asked, Question
from provenjoin.client.sync_walk import check_sync
from provenjoin.functions.signing import make_signer
from provenjoin.owner.trees import append_above, build_key_tree, seal_relation
from provenjoin.proof import Proof
from provenjoin.server import multiway as M
from provenjoin.server import prove as P
from provenjoin.server.project import attribute_tree, prove_projected
from provenjoin.server.sync_walk import prove_sync


def altered(rows: DataFrame, place: str, at: int, column: str, value) -> DataFrame:
    return rows.withColumn("row", F.when(F.col(place) == at, F.col("row").withField(column, F.lit(value).cast(rows.schema["row"].dataType[column].dataType))).otherwise(F.col("row")))


def without(rows: DataFrame, place: str, at: int) -> DataFrame:
    return rows.where(F.col(place) != at)


def hidden_row(proof: Proof, leaves: DataFrame, at: int, side: str = "s") -> Proof:
    """A shown row replaced by its own digest: the root still holds."""
    leaf = leaves.where(F.col("pos") == at).select(F.lit(0).alias("level"), (F.col("pos") - 1).alias("idx"), F.col("leaf").alias("digest"))
    return proof.replaced(**{f"rows_{side}": without(proof.sections[f"rows_{side}"], "pos", at), f"digests_{side}": proof.sections[f"digests_{side}"].unionByName(leaf)})


def swapped(ranks: DataFrame, a: int, b: int) -> DataFrame:
    return ranks.withColumn("rank", F.when(F.col("rank") == a, b).when(F.col("rank") == b, a).otherwise(F.col("rank")).cast("long"))


def flipped(marks: DataFrame, at: int, to: bool) -> DataFrame:
    return marks.withColumn("mark", F.when(F.col("seq") == at, F.lit(to)).otherwise(F.col("mark")))


def twice(rows: DataFrame, condition: str) -> DataFrame:
    return rows.unionByName(rows.where(condition))


def claiming(proof: Proof, method: str | None = None, **terms) -> Proof:
    """The same sections, said to answer another question."""
    return Proof(method or proof.method, proof.headers, proof.sections, {**proof.terms, **terms})


R_KEYS, S_KEYS, T_KEYS = [30, 110, 110, 115, 160, 170], [10 * i for i in range(1, 16)], [30, 110, 150, 400]


def _table(spark: SparkSession, name: str, keys: list[int]) -> DataFrame:
    return spark.createDataFrame([(i + 1, k, f"{name}{i + 1}", f"{name}-{k}") for i, k in enumerate(keys)], f"{name}_id long, {name}_key long, {name}_x string, {name}_y string")


def attacks(fanout: int = 3) -> list[tuple[str, bool]]:
    """(attack, rejected) over small relations, so that every one of them is a change at a place that is known. The
    verdicts are small jobs and run side by side."""
    made: list[tuple[str, Callable[[], bool]]] = []
    add = lambda name, found: made.append((name, found))
    spark, signer = SparkSession.active(), make_signer()
    key = signer.public
    tables = {x: _table(spark, x, k) for x, k in (("r", R_KEYS), ("s", S_KEYS), ("t", T_KEYS))}
    seal = {x: seal_relation(df, x, [f"{x}_id"], signer, fanout) for x, df in tables.items()}
    tree = {x: build_key_tree(df, x, f"{x}_key", signer, fanout) for x, df in tables.items()}
    r, s = Asked("r", "r_key"), Asked("s", "s_key")
    ask = lambda method, **how: Question(method, {"r": r, "s": s}, **how)
    rejected = lambda proof, question, k=key: not check(proof, k, question).accepted

    one, q_one = P.prove_one_index(seal["r"], "r_key", tree["s"]).sent(), ask("one_index")
    two, q_two = P.prove_two_index(tree["r"], tree["s"]).sent(), ask("two_index")
    free, q_free = P.prove_index_free(seal["r"], "r_key", seal["s"], "s_key").sent(), ask("index_free")
    p, f = one.sections, free.sections
    add("honest", lambda: any(rejected(x, q) for x, q in ((one, q_one), (two, q_two), (free, q_free))))
    add("row altered", lambda: rejected(one.replaced(rows_s=altered(p["rows_s"], "pos", 3, "s_x", "nobody")), q_one))
    add("row forged", lambda: rejected(one.replaced(rows_s=p["rows_s"].unionByName(altered(p["rows_s"].where("pos = 3"), "pos", 3, "s_id", 99))), q_one))
    add("row dropped", lambda: rejected(one.replaced(rows_r=without(p["rows_r"], "seq", 5)), q_one))
    add("row repeated", lambda: rejected(one.replaced(rows_s=twice(p["rows_s"], "pos = 3")), q_one))
    add("digest for a row", lambda: rejected(hidden_row(one, tree["s"].rows, 3), q_one))
    add("boundary dropped", lambda: rejected(hidden_row(one, tree["s"].rows, 15), q_one))
    other = {4: 5, 5: 4}
    moved = F.when((F.col("level") == 0) & F.col("idx").isin(*other), F.lit(9) - F.col("idx")).otherwise(F.col("idx"))
    add("digest moved", lambda: rejected(one.replaced(digests_s=p["digests_s"].withColumn("idx", moved)), q_one))
    add("rank swapped", lambda: rejected(one.replaced(ranks=swapped(p["ranks"], 2, 5)), q_one))
    add("rank repeated", lambda: rejected(free.replaced(ranks=twice(f["ranks"], "rank = 2")), q_free))
    add("rank missing", lambda: rejected(free.replaced(ranks=f["ranks"].where("rank <> 21")), q_free))
    add("ranks left out", lambda: rejected(Proof("index_free", free.headers, {k: v for k, v in f.items() if k != "ranks"}, free.terms), q_free))
    add("mark cleared", lambda: rejected(free.replaced(marks_s=flipped(f["marks_s"], 11, False)), q_free))
    add("mark repeated", lambda: rejected(free.replaced(marks_s=twice(f["marks_s"], "seq = 11")), q_free))
    add("mark set needlessly", lambda: rejected(free.replaced(marks_s=flipped(f["marks_s"], 1, True)), q_free))
    add("tie hidden on one's own side", lambda: rejected(hidden_row(two, tree["r"].rows, 3, "r"), q_two))
    add("other key signs", lambda: rejected(one, q_one, make_signer(99, 1024).public))
    newer = append_above(tree["s"], tables["s"].where("s_id = 1").withColumn("s_key", F.lit(200).cast("long")), signer)
    add("older version", lambda: rejected(two, q_two.at_least(s=newer.header["version"])))
    add("tree of another relation", lambda: rejected(P.prove_two_index(tree["r"], tree["t"]).sent(), q_two))
    by_id = build_key_tree(tables["s"], "s", "s_id", signer, fanout)
    add("tree on another attribute", lambda: rejected(P.prove_two_index(tree["r"], by_id).sent(), q_two))
    narrow = P.prove_one_index(seal["r"], "r_key", tree["s"], key_range=(30, 30)).sent()
    add("question narrowed", lambda: rejected(narrow, q_one) and rejected(claiming(narrow, key_range=None), q_one))
    hashed = claiming(P.prove_index_free(seal["r"], "r_key", seal["s"], "s_key", ranks=False).sent())
    add("answer to another method", lambda: rejected(hashed, q_free) and rejected(claiming(hashed, "index_free"), q_free))
    wide, slim = "s_key > r_key + 25", "s_key > r_key + 25 and r_id < 3"
    theta = P.prove_theta(seal["r"], seal["s"], slim).sent()
    add("predicate narrowed", lambda: rejected(theta, ask("theta", predicate=wide)) and rejected(claiming(theta, predicate=wide), ask("theta", predicate=wide)))

    q_sync = Question("sync", {"s": s, "0": r, "1": Asked("t", "t_key")})
    walk = prove_sync(seal["s"], "s_key", [tree["r"], tree["t"]]).sent()
    less = prove_sync(seal["s"], "s_key", [tree["r"]]).sent()
    add("tree left out", lambda: not check_sync(less, key, q_sync).accepted)
    at = tree["t"].rows.where("key = 110").first().pos
    gone = tree["t"].rows.where(F.col("pos") == at).select(F.lit(0).alias("level"), (F.col("pos") - 1).alias("idx"), F.col("leaf").alias("digest"))
    skipped = walk.replaced(rows_1=without(walk.sections["rows_1"], "pos", at), digests_1=walk.sections["digests_1"].unionByName(gone))
    add("skipped key has a partner", lambda: not check_sync(skipped, key, q_sync).accepted)

    # R joins S, S joins T on the key of S; one wanted row of S is not probed
    first_q, last_q = ask("two_index_on_demand"), Question("last_one_index", {"t": Asked("t", "t_key")})
    lazy = M.two_index_on_demand(tree["r"], tree["s"], tree["s"].rows.where("key = 30").select("pos")).sent()
    _, _, partial, handed = first_operator(lazy, key, first_q)
    keys = partial.select(F.col("s_key").alias("key")).unionByName(handed.select(F.col("row.s_key").alias("key"))).distinct()
    last = M.last_one_index(keys, tree["t"]).sent()
    add("handed-on row unproven", lambda: not check_plan(lazy, [last], key, first_q, [("s_key", last_q)]).accepted)
    add("selection drops a row", lambda: not check_with_selection(lazy, key, first_q, "s_key <= 110").accepted)

    kept = {"r": ("r_x",), "s": ("s_x",), "r_key": ("r_key",), "s_key": ("s_key",)}
    sides = [attribute_tree(tables[x], x, f"{x}_key", signer, fanout) for x in "rs"]
    cut, q_cut = prove_projected(*sides, kept).sent(), ask("projected", kept=kept)
    rows = cut.sections["rows_r"]
    fails = lambda **x: not check_projected(cut.replaced(**x), key, q_cut).accepted
    add("attribute altered", lambda: fails(rows_r=rows.withColumn("kept", F.col("kept").withField("r_x", F.lit("else")))))
    add("attribute hash altered", lambda: fails(rows_r=rows.withColumn("hashes", F.transform("hashes", lambda h: F.concat(F.lit("0"), F.substring(h, 2, 63))))))
    renamed = prove_projected(*sides, {**kept, "r": ("r_y",)}).sent()
    named = renamed.sections["rows_r"].withColumn("kept", F.struct(F.col("kept.r_key").alias("r_key"), F.col("kept.r_y").alias("r_x")))
    add("attribute names swapped", lambda: not check_projected(claiming(renamed.replaced(rows_r=named), kept=kept), key, q_cut).accepted and check_projected(cut, key, q_cut).accepted)
    with ThreadPoolExecutor(6) as pool:
        return list(zip([name for name, _ in made], pool.map(lambda x: x[1](), made), strict=True))
