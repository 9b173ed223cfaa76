"""Worked examples, differential tests of all methods, and forged proofs."""

import random
from collections import Counter
from concurrent.futures import ThreadPoolExecutor

import pytest
from pyspark.sql import functions as F

from provenjoin.adversary import altered, flipped, hidden_row, swapped, without
from provenjoin.client import check as K
from provenjoin.client.multiway import check_plan, check_pushed, check_with_selection, first_operator
from provenjoin.client.project import check_projected, check_theta_projected
from provenjoin.client.question import KINDS, Asked, Question
from provenjoin.client.sync_walk import check_sync
from provenjoin.client.verdict import Rejected
from provenjoin.functions.signing import make_signer
from provenjoin.owner.trees import append_above, build_key_tree, seal_relation
from provenjoin.plans.query import Query
from provenjoin.measures import exponent, floor_bytes, overhead, proof_work, timed
from provenjoin.proof import Proof, measured_size, proof_counts, proof_size
from provenjoin.server import multiway as M
from provenjoin.server import prove as P
from provenjoin.server.project import attribute_tree, prove_projected, prove_theta_projected
from provenjoin.server.sync_walk import ORDERS, lookups, prove_sync
from provenjoin.sources.verified import register_verified
from tests.reference_walk import two_index

SIGNER = make_signer(3, 1024)
KEY = SIGNER.public


def table(spark, name, keys, extra=None):
    """name_id (from 1), name_key, name_x."""
    rows = [(i + 1, k, (extra[i] if extra else f"{name}{i + 1}")) for i, k in enumerate(keys)]
    return spark.createDataFrame(rows, f"{name}_id long, {name}_key long, {name}_x string")


def tree(spark, name, keys, fanout=3, extra=None):
    return build_key_tree(table(spark, name, keys, extra), name, f"{name}_key", SIGNER, fanout)


def seal(spark, name, keys, fanout=3, extra=None):
    return seal_relation(table(spark, name, keys, extra), name, [f"{name}_id"], SIGNER, fanout)


def places(proof, side):
    return sorted(r.pos for r in proof.sections[f"rows_{side}"].collect())


def digests(proof, side):
    return sorted((r.level, r.idx) for r in proof.sections[f"digests_{side}"].collect())


def ask(method, r="r", s="s", **how):
    """The client's question for tables r and s of this file."""
    sides = {"r": Asked(r, f"{r}_key"), "s": Asked(s, f"{s}_key"), "t": Asked("t", "t_key")}
    return Question(method, {x: sides[x] for x in KINDS[method]}, **how)


def judged(proof, r="r", s="s", key=KEY, **how):
    """The verdict on an honest server's proof for the question that the caller states."""
    return K.check(proof, key, ask(proof.method, r, s, **how))


def together(check, of):
    """Several small checks side by side."""
    with ThreadPoolExecutor(4) as pool:
        return list(pool.map(check, of))


S15, R6 = [10 * i for i in range(1, 16)], [30, 110, 110, 115, 160, 170]


@pytest.fixture(scope="module")
def fifteen(spark):
    return {"r": seal(spark, "r", R6), "tr": tree(spark, "r", R6), "ts": tree(spark, "s", S15), "s": seal(spark, "s", S15)}


def test_running_example(spark):
    purchases = seal(spark, "p", [1, 3, 2, 1, 2])
    customers = seal(spark, "c", [1, 2, 3, 4, 5])
    proof = P.prove_index_free(purchases, "p_key", customers, "c_key")
    ranks = [(r.seq if r.side == 0 else -r.seq) for r in proof.sections["ranks"].orderBy("rank").collect()]
    assert ranks == [1, 4, -1, 3, 5, -2, 2, -3, -4, -5]
    assert [r.seq for r in P.rank_list(P.keyed(purchases, "p_key")).orderBy("rank").collect()] == [1, 4, 3, 5, 2]
    assert [r.mark for r in proof.sections["marks_r"].orderBy("seq").collect()] == [True] * 5
    assert [r.mark for r in proof.sections["marks_s"].orderBy("seq").collect()] == [True, True, True, False, False]
    t = tree(spark, "c", [1, 2, 3, 4, 5])
    one = P.prove_one_index(purchases, "p_key", t)
    assert places(one, "s") == [1, 2, 3, 4] and digests(one, "s") == [(0, 4)]
    probe = P.prove_probe_loop(purchases, "p_key", t)
    assert probe.sections["rows_s"].count() == 13 and probe.sections["rows_r"].count() == 5
    want = {(i + 1, k) for i, k in enumerate([1, 3, 2, 1, 2])}
    for p in (proof, one, probe):
        assert {(r.p_id, r.c_id) for r in judged(p, "p", "c").result().collect()} == want


def test_fifteen_rows_one_index(fifteen):
    proof = P.prove_one_index(fifteen["r"], "r_key", fifteen["ts"])
    assert places(proof, "s") == [2, 3, 4, 10, 11, 12, 15]
    assert digests(proof, "s") == [(0, 0), (0, 4), (0, 5), (0, 12), (0, 13), (1, 2)]
    assert {(r.r_id, r.s_id) for r in judged(proof).result().collect()} == {(1, 3), (2, 11), (3, 11)}


def test_fifteen_rows_two_index(fifteen):
    proof = P.prove_two_index(fifteen["tr"], fifteen["ts"])
    assert places(proof, "r") == [1, 2, 3, 4, 5] and digests(proof, "r") == [(0, 5)]
    assert places(proof, "s") == [2, 3, 4, 10, 11, 12, 15] and digests(proof, "s") == [(0, 0), (0, 4), (0, 5), (0, 12), (0, 13), (1, 2)]
    assert {(r.r_id, r.s_id) for r in judged(proof).result().collect()} == {(1, 3), (2, 11), (3, 11)}
    counts = proof_counts(proof)
    assert proof_size(counts, proof.headers, 32, 32) == 12 * 32 + 7 * 32 + 2 * 132


def test_demand_driven_example(spark):
    r, s = tree(spark, "r", [10, 15, 15, 40, 50, 60, 70, 80, 90]), tree(spark, "s", [15, 50, 55, 65, 75])
    wanted = spark.createDataFrame([(2,)], "pos long")
    proof = M.two_index_on_demand(r, s, wanted)
    assert places(proof, "r") == [4, 5, 6] and digests(proof, "r") == [(1, 0), (1, 2)]
    assert places(proof, "s") == [1, 2, 3, 4, 5]
    ok, rules, partial, handed = first_operator(proof, KEY, ask(proof.method))
    assert all(ok.values()) and not any(x.first().bad for x in rules.values())
    assert [(x.r_id, x.s_id) for x in partial.collect()] == [(5, 2)]
    assert sorted(x.row.s_id for x in handed.collect()) == [1, 4, 5]


def test_range_of_the_running_example(spark):
    t = tree(spark, "q", [20, 50, 80, 200, 500])
    proof = P.prove_range(t, 101, None)
    assert sorted(r.q_id for r in judged(proof, s="q", key_range=(101, None)).result().collect()) == [4, 5]
    p = proof.sections["rows_s"]
    for forged in (
        proof.replaced(rows_s=altered(p, "pos", 5, "q_x", "zz")),
        proof.replaced(rows_s=p.unionByName(altered(altered(p.where("pos = 5"), "pos", 5, "q_id", 6), "pos", 5, "q_key", 300))),
        hidden_row(proof, t.rows, 5),
        proof.replaced(rows_s=without(p, "pos", 5)),
    ):
        assert not judged(forged, s="q", key_range=(101, None)).accepted
    assert not judged(proof, s="q", key_range=(100, None)).accepted and not judged(proof, key_range=(101, None)).accepted
    for lo, hi, want in ((None, None, 5), (600, None, 0), (None, 10, 0), (50, 80, 2), (51, 79, 0)):
        assert judged(P.prove_range(t, lo, hi), s="q", key_range=(lo, hi)).result().count() == want


CASES = [([], []), ([], [1, 2]), ([3], []), ([5], [5]), ([5] * 4, [5] * 7), ([1, 2, 3], [7, 8, 9]), ([7, 8, 9], [1, 2, 3]), ([1, 3, 5, 7], [2, 4, 6, 8]), ([-4, -4, 0, 9, 9], [-4, 1, 9, 9, 9, 10])]
rng = random.Random(8)
CASES += [([rng.randint(0, 14) for _ in range(rng.randint(1, 15))], [rng.randint(0, 14) for _ in range(rng.randint(1, 15))]) for _ in range(4)]


@pytest.mark.parametrize("case", [1, 4, 9])
def test_all_methods_agree(spark, case):
    rk, sk = CASES[case]
    want = Counter((i + 1, j + 1) for i, a in enumerate(rk) for j, b in enumerate(sk) if a == b)
    r, s, tr, ts = seal(spark, "r", rk), seal(spark, "s", sk), tree(spark, "r", rk, 2 + case % 3), tree(spark, "s", sk, 2 + case % 3)
    proofs = {"one": P.prove_one_index(r, "r_key", ts), "two": P.prove_two_index(tr, ts), "two, S first": P.prove_two_index(tr, ts, start="S"), "free": P.prove_index_free(r, "r_key", s, "s_key"), "hash": P.prove_index_free(r, "r_key", s, "s_key", ranks=False), "ship": P.prove_ship_all(r, "r_key", s, "s_key"), "probe": P.prove_probe_loop(r, "r_key", ts)}

    def answer(name):
        verdict = judged(proofs[name])
        assert verdict.accepted, (name, verdict.failed)
        return Counter((x.r_id, x.s_id) for x in verdict.result().collect())

    assert all(x == want for x in together(answer, proofs))
    a, b = two_index(rk, sk)
    if rk:
        assert places(proofs["two"], "r") == sorted(i + 1 for i in a) and places(proofs["two"], "s") == sorted(i + 1 for i in b)
        assert places(proofs["one"], "s") == places(proofs["two"], "s")


@pytest.mark.parametrize("case,band", [(7, 1), (9, 3)])
def test_band_methods_agree(spark, case, band):
    rk, sk = CASES[case]
    want = Counter((i + 1, j + 1) for i, a in enumerate(rk) for j, b in enumerate(sk) if abs(a - b) <= band)
    r, s, tr, ts = seal(spark, "r", rk), seal(spark, "s", sk), tree(spark, "r", rk), tree(spark, "s", sk)
    for name, proof in {"one": P.prove_one_index(r, "r_key", ts, band), "two": P.prove_two_index(tr, ts, band), "free": P.prove_index_free(r, "r_key", s, "s_key", band)}.items():
        verdict = judged(proof, band=band)
        assert verdict.accepted, (name, verdict.failed)
        assert Counter((x.r_id, x.s_id) for x in verdict.result().collect()) == want, name
        assert not judged(proof, band=band + 1).accepted, name


def test_a_band_of_zero_is_an_equi_join(spark, fifteen):
    """The band's set rule with band 0 shows what the equi join's does."""
    from provenjoin.server import exposure as X

    for tree_, other in ((fifteen["tr"], fifteen["ts"]), (fifteen["ts"], fifteen["tr"])):
        keys = X.distinct_keys(other.rows)
        equi = {(x.pos, x.is_partner) for x in X.shown_positions(tree_, keys, True).collect()}
        assert {(x.pos, x.is_partner) for x in X.shown_for_intervals(tree_, keys.select(F.col("key").alias("lo"), F.col("key").alias("hi")), True).collect()} == equi
        assert {x.pos for x in X.shown_in_band(tree_, keys, 0, True).where("is_partner").collect()} == {p for p, partner in equi if partner}


def test_key_range(fifteen):
    for limits in ((None, 114), (200, 300), (110, 110)):
        want = {(i + 1, j + 1) for i, a in enumerate(R6) for j, b in enumerate(S15) if a == b and (limits[0] is None or a >= limits[0]) and a <= limits[1]}
        for proof in (P.prove_one_index(fifteen["r"], "r_key", fifteen["ts"], key_range=limits), P.prove_two_index(fifteen["tr"], fifteen["ts"], key_range=limits)):
            verdict = judged(proof, key_range=limits)
            assert verdict.accepted, (limits, proof.method, verdict.failed)
            assert {(x.r_id, x.s_id) for x in verdict.result().collect()} == want
    proof = P.prove_one_index(fifteen["r"], "r_key", fifteen["ts"], key_range=(None, 115))
    assert places(proof, "s") == [2, 3, 4, 10, 11, 12]


def test_forged_two_index(spark, fifteen):
    proof = P.prove_two_index(fifteen["tr"], fifteen["ts"]).sent()
    tr, ts = fifteen["tr"].rows, fifteen["ts"].rows
    p = proof.sections
    moved = p["digests_s"].withColumn("idx", F.when((F.col("level") == 0) & (F.col("idx") == 4), 5).when((F.col("level") == 0) & (F.col("idx") == 5), 4).otherwise(F.col("idx")).cast("long"))
    forged = {
        "tie hidden on R": hidden_row(proof, tr, 3, "r"),
        "partner hidden": hidden_row(proof, ts, 11),
        "left boundary hidden": hidden_row(proof, ts, 10),
        "right boundary hidden": hidden_row(proof, ts, 12),
        "last row hidden": hidden_row(proof, ts, 15),
        "digest moved": proof.replaced(digests_s=moved),
        "tail cut": proof.replaced(digests_r=p["digests_r"].limit(0)),
        "value altered": proof.replaced(rows_r=altered(p["rows_r"], "pos", 2, "r_x", "other")),
        "position shifted": proof.replaced(rows_s=p["rows_s"].withColumn("pos", F.col("pos") + (F.col("pos") == 15).cast("long"))),
        "nothing": proof.replaced(**{k: v.limit(0) for k, v in p.items()}),
        "row twice": proof.replaced(rows_s=p["rows_s"].unionByName(p["rows_s"].where("pos = 3"))),
    }
    for name, x in forged.items():
        verdict = K.check(x, KEY, ask("two_index"))
        assert not verdict.accepted, name
        with pytest.raises(Rejected):
            verdict.result()
    assert "signature_r" in judged(Proof(proof.method, proof.headers | {"r": proof.headers["s"]}, p, proof.terms)).failed
    newer = append_above(fifteen["ts"], table(spark, "s", [200]), SIGNER)
    assert newer.n == 16 and newer.header["version"] == 2
    assert K.check(proof, KEY, ask("two_index").at_least(s=2)).failed == ["signature_s"]
    spliced = Proof(proof.method, proof.headers | {"s": (newer.header, newer.signature)}, p, proof.terms)
    assert "root_s" in judged(spliced).failed
    # rows of another shape than the signed one, and sections that are missing
    shaped = proof.replaced(rows_s=p["rows_s"].withColumn("row", F.col("row").withField("s_id", F.col("row.s_id").cast("int"))))
    assert judged(shaped).failed == ["signature_s"]
    assert judged(Proof("two_index", proof.headers, {k: v for k, v in p.items() if k != "digests_s"}, proof.terms)).failed == ["sections"]


def test_forged_index_free(spark, fifteen):
    proof = P.prove_index_free(fifteen["r"], "r_key", fifteen["s"], "s_key").sent()
    p = proof.sections
    for name, x in {
        "ranks swapped": proof.replaced(ranks=swapped(p["ranks"], 3, 9)),
        "rank repeated": proof.replaced(ranks=p["ranks"].unionByName(p["ranks"].where("rank = 2"))),
        "rank missing": proof.replaced(ranks=p["ranks"].where("rank <> 21")),
        "mark cleared": proof.replaced(marks_s=flipped(p["marks_s"], 11, False)),
        "mark cleared on a tie": proof.replaced(marks_r=flipped(p["marks_r"], 3, False)),
        "rows lost": proof.replaced(rows_s=without(p["rows_s"], "seq", 15)),
        "no ranks": Proof(proof.method, proof.headers, {k: v for k, v in p.items() if k != "ranks"}, proof.terms),
    }.items():
        assert not judged(x).accepted, name
    assert judged(proof.replaced(marks_s=flipped(p["marks_s"], 1, True))).accepted
    for extra in (p["marks_s"].where("seq = 11"), p["marks_s"].where("seq = 11").withColumn("seq", F.lit(99).cast("long"))):
        doubled = proof.replaced(marks_s=p["marks_s"].unionByName(extra))
        assert judged(doubled).failed == ["marks_once_s"]
        bare = P.prove_index_free(fifteen["r"], "r_key", fifteen["s"], "s_key", ranks=False).sent()
        assert judged(bare.replaced(marks_s=bare.sections["marks_s"].unionByName(extra))).failed == ["marks_once_s"]


def test_the_client_asks(spark, fifteen):
    """What a server says it was asked changes nothing: a narrower answer is no answer."""
    one, wide = lambda **how: P.prove_one_index(fifteen["r"], "r_key", fifteen["ts"], **how).sent(), ask("one_index")
    narrow = one(key_range=(30, 30))
    assert K.check(narrow, KEY, ask("one_index", key_range=(30, 30))).result().count() == 1
    assert K.check(narrow, KEY, wide).failed == ["terms"]
    silent = Proof("one_index", narrow.headers, narrow.sections, {})
    assert K.check(silent, KEY, wide).failed == ["boundaries"]
    # a proof of another method is not judged by that method's rules
    assert "method" in K.check(P.prove_ship_all(fifteen["r"], "r_key", fifteen["s"], "s_key"), KEY, ask("index_free")).failed
    swapped_sides = P.prove_two_index(fifteen["ts"], fifteen["tr"]).sent()
    assert set(K.check(swapped_sides, KEY, ask("two_index")).failed) == {"signature_r", "signature_s"}
    for bad in ("s_key > r_key + 25 and r_id < 3", "false"):
        theta = P.prove_theta(fifteen["r"], fifteen["s"], bad)
        assert "marks" in K.check(Proof("theta", theta.headers, theta.sections, {}), KEY, ask("theta", predicate="s_key > r_key + 25")).failed


def test_every_attack_is_rejected(spark):
    from provenjoin.adversary import attacks
    from provenjoin.queries import _ATTACKS, _HARMLESS

    found = dict(attacks())
    assert sorted(found) == sorted(_ATTACKS)
    assert {k for k, bad in found.items() if not bad} == set(_HARMLESS)


THREE = {"r": [1, 2, 2, 3, 5, 8, 8], "s": [(2, 10), (2, 11), (3, 10), (4, 12), (8, 13), (9, 10), (5, 14)], "t": [10, 10, 13, 15]}


def three(spark):
    s = spark.createDataFrame([(i + 1, a, b) for i, (a, b) in enumerate(THREE["s"])], "s_id long, s_a long, s_b long")
    return {"r": seal(spark, "r", THREE["r"]), "tr": tree(spark, "r", THREE["r"]), "s": seal_relation(s, "s", ["s_id"], SIGNER, 3), "ts": build_key_tree(s, "s", "s_a", SIGNER, 3), "t": seal(spark, "t", THREE["t"]), "tt": tree(spark, "t", THREE["t"])}


def asked_three(method):
    return Question(method, {"r": Asked("r", "r_key"), "s": Asked("s", "s_a")})


def test_three_way_plans_and_forgeries(spark):
    x = three(spark)
    want = Counter((i + 1, j + 1, k + 1) for i, a in enumerate(THREE["r"]) for j, (sa, sb) in enumerate(THREE["s"]) for k, b in enumerate(THREE["t"]) if a == sa and sb == b)
    in_seal, in_tree = M.demanded(x["s"], "s_b", x["t"], "t_key"), M.demanded(x["ts"], "s_b", x["t"], "t_key")
    firsts = {"two": M.two_index_on_demand(x["tr"], x["ts"], in_tree), "one": M.one_index_on_demand(x["s"], "s_a", x["tr"], in_seal), "free": M.index_free_on_demand(x["r"], "r_key", x["s"], "s_a", in_seal)}
    for name, first in firsts.items():
        first, asks = first.sent(), asked_three(first.method)
        _, _, partial, handed = first_operator(first, KEY, asks)
        keys = partial.select(F.col("s_b").alias("key")).unionByName(handed.select(F.col("row.s_b").alias("key"))).distinct()
        for last in (M.last_one_index(keys, x["tt"]), M.last_index_free(keys, x["t"], "t_key")):
            last = last.sent()
            verdict = check_plan(first, [last], KEY, asks, [("s_b", ask(last.method))])
            assert verdict.accepted, (name, last.method, verdict.failed)
            assert Counter((r.r_id, r.s_id, r.t_id) for r in verdict.result().collect()) == want
        # a wanted row that is not probed is handed on, and then T has a partner for it
        lazy = {"two": lambda w: M.two_index_on_demand(x["tr"], x["ts"], w), "one": lambda w: M.one_index_on_demand(x["s"], "s_a", x["tr"], w), "free": lambda w: M.index_free_on_demand(x["r"], "r_key", x["s"], "s_a", w)}[name]
        skipping = lazy(spark.createDataFrame([(2,)], "pos long")).sent()
        _, _, partial, handed = first_operator(skipping, KEY, asks)
        keys = partial.select(F.col("s_b").alias("key")).unionByName(handed.select(F.col("row.s_b").alias("key"))).distinct()
        assert check_plan(skipping, [M.last_one_index(keys, x["tt"]).sent()], KEY, asks, [("s_b", ask("last_one_index"))]).failed == ["handed"], name
    # ranks of what is joined so far
    keys = keys.select("key").distinct()
    for last in (M.last_one_index(keys, x["tt"]).sent(), M.last_index_free(keys, x["t"], "t_key").sent()):
        true = last.sections["ranks"]
        forged = [swapped(true, 1, 2), true.where("rank > 1"), true.unionByName(true.where("rank = 1"))]
        assert all("ranks_t" in x.failed for x in together(lambda x, last=last: check_plan(skipping, [last.replaced(ranks=x)], KEY, asks, [("s_b", ask(last.method))]), forged))


def test_plans_of_four_relations_with_a_cycle(spark):
    x, u = three(spark), [7, 8, 8, 30]
    more = spark.createDataFrame([(i + 1, k, e) for i, (k, e) in enumerate(zip(u, [1, 2, 9, 4], strict=True))], "u_id long, u_key long, u_x long")
    tu = build_key_tree(more, "u", "u_key", SIGNER, 3)
    attribute, cycle = "t_key - s_a", "u_x >= r_key"
    want = Counter(
        (i + 1, j + 1, k + 1, m + 1)
        for i, a in enumerate(THREE["r"]) for j, (sa, sb) in enumerate(THREE["s"]) for k, b in enumerate(THREE["t"]) for m, c in enumerate(u)
        if a == sa and sb == b and c == b - sa and [1, 2, 9, 4][m] >= a
    )
    assert want
    # a sealed relation, then a tree
    first = M.index_free_on_demand(x["r"], "r_key", x["s"], "s_a", M.demanded(x["s"], "s_b", x["t"], "t_key")).sent()
    steps = [("s_b", x["t"], "t_key"), (attribute, tu, "u_key")]
    proofs = M.prove_others(first, steps, KEY)
    asks, further = asked_three(first.method), [("s_b", ask("last_index_free")), (attribute, Question("last_one_index", {"t": Asked("u", "u_key")}))]
    verdict = check_plan(first, proofs, KEY, asks, further, cycle)
    assert verdict.accepted, verdict.failed
    assert Counter((r.r_id, r.s_id, r.t_id, r.u_id) for r in verdict.result().collect()) == want
    # the last relation withholds a partner, is another relation than expected, is joined on another attribute, or is left out
    lost = proofs[1].replaced(rows_t=without(proofs[1].sections["rows_t"], "pos", 2))
    assert "root_t2" in check_plan(first, [proofs[0], lost], KEY, asks, further, cycle).failed
    for other in (Asked("t", "u_key"), Asked("u", "u_id"), Asked("u", "u_key", 2)):
        assert check_plan(first, proofs, KEY, asks, [further[0], (attribute, Question("last_one_index", {"t": other}))], cycle).failed == ["signature_t2"]
    assert check_plan(first, proofs[:1], KEY, asks, further, cycle).failed == ["operators"]
    # a mark that comes twice
    marks = proofs[0].sections["marks_t"]
    doubled = proofs[0].replaced(marks_t=marks.unionByName(marks.where("mark")))
    assert check_plan(first, [doubled, proofs[1]], KEY, asks, further, cycle).failed == ["marks_once_t"]


def test_selection_over_a_demand_driven_join(spark):
    x = three(spark)
    wanted = x["ts"].rows.select("pos", "row.*").where("s_b <= 10").select("pos")
    proof = M.two_index_on_demand(x["tr"], x["ts"], wanted).sent()
    got = check_with_selection(proof, KEY, asked_three(proof.method), "s_b <= 10").result()
    assert Counter((r.r_id, r.s_id) for r in got.collect()) == Counter((i + 1, j + 1) for i, a in enumerate(THREE["r"]) for j, (sa, sb) in enumerate(THREE["s"]) if a == sa and sb <= 10)
    assert not check_with_selection(proof, KEY, asked_three(proof.method), "s_b <= 11 or s_b = 14").accepted
    # the selection pushed down instead: a range proof is the join's unindexed input
    by_b = build_key_tree(x["s"].rows.select("row.*"), "s", "s_b", SIGNER, 3)
    selected, chosen = P.prove_range(by_b, None, 10).sent(), Question("range", {"s": Asked("s", "s_b")}, key_range=(None, 10))
    keys = by_b.rows.where("key <= 10").select(F.col("row.s_a").alias("key")).distinct()
    last, on = M.last_one_index(keys, x["tr"]).sent(), Question("last_one_index", {"t": Asked("r", "r_key")})
    pushed = check_pushed(selected, last, KEY, chosen, "s_a", on)
    assert Counter((r.r_id, r.s_id) for r in pushed.result().collect()) == Counter((r.r_id, r.s_id) for r in got.collect())
    assert not check_pushed(selected, M.last_one_index(keys.where("key > 2"), x["tr"]).sent(), KEY, chosen, "s_a", on).accepted
    # both pushed down
    how = {"ranges": {"r": (2, 8), "s": (None, 10)}, "join": {"r": "r_key", "s": "s_a"}}
    ranked, sides = P.prove_ranked(x["tr"], by_b, **how).sent(), {"r": Asked("r", "r_key"), "s": Asked("s", "s_b")}
    both = K.check(ranked, KEY, Question("ranked", sides, **how))
    assert Counter((r.r_id, r.s_id) for r in both.result().collect()) == Counter((r.r_id, r.s_id) for r in got.collect() if 2 <= r.r_key <= 8)
    assert not K.check(ranked, KEY, Question("ranked", sides, ranges={**how["ranges"], "s": (None, 11)}, join=how["join"])).accepted
    joins = ranked.sections["marks_s"].where("mark").first().seq
    assert "marks" in K.check(ranked.replaced(marks_s=flipped(ranked.sections["marks_s"], joins, False)), KEY, Question("ranked", sides, **how)).failed


def test_sync_walk(spark):
    for seed in range(2):
        g = random.Random(seed)
        s, r, t = ([g.randint(0, 25) for _ in range(n)] for n in (14, 10, 6))
        seals, trees = seal(spark, "s", s), [tree(spark, "r", r), tree(spark, "t", t)]
        want = Counter((i + 1, j + 1, k + 1) for i, a in enumerate(s) for j, b in enumerate(r) for k, c in enumerate(t) if a == b == c)
        asks = Question("sync", {"s": Asked("s", "s_key"), "0": Asked("r", "r_key"), "1": Asked("t", "t_key")})

        def walked(order):
            verdict = check_sync(prove_sync(seals, "s_key", trees, order).sent(), KEY, asks)
            assert verdict.accepted, verdict.failed
            return Counter((x.s_id, x.r_id, x.t_id) for x in verdict.result().collect())

        assert all(x == want for x in together(walked, ORDERS if seed else ORDERS[:1]))
        looked = [sorted(x.key for x in d.collect()) for d in lookups(spark.createDataFrame([(k,) for k in sorted(set(s))], "key long"), trees)]
        kept, skip = [], None
        for k in sorted(set(s)):
            nxt = min((c for c in t if c > k), default=None)
            if k not in t and skip is not None and (skip[0] is None or k < skip[0]):
                continue
            kept.append(k)
            if k in r:
                skip = (nxt,)
            elif k in t:
                skip = None
        assert looked[0] == kept and looked[1] == [k for k in kept if k in r]
        hit = next((k for k in s if k in r and k in t), None)
        if hit is not None:
            at = trees[1].rows.where(F.col("key") == hit).first().pos
            forged = prove_sync(seals, "s_key", trees).sent()
            leaf = trees[1].rows.where(F.col("pos") == at).select(F.lit(0).alias("level"), (F.col("pos") - 1).alias("idx"), F.col("leaf").alias("digest"))
            forged = forged.replaced(rows_1=without(forged.sections["rows_1"], "pos", at), digests_1=forged.sections["digests_1"].unionByName(leaf))
            assert not check_sync(forged, KEY, asks).accepted


def test_theta(spark, fifteen):
    want = {(i + 1, j + 1) for i, a in enumerate(R6) for j, b in enumerate(S15) if b > a + 25}
    wide, reach = "s_key > r_key + 25", ("r_key + 26", "null")
    for proof, how in ((P.prove_theta(fifteen["r"], fifteen["s"], wide), {"predicate": wide}), (P.prove_one_index(fifteen["r"], "r_key", fifteen["ts"], reach=reach), {"reach": reach})):
        verdict = judged(proof, **how)
        assert verdict.accepted, verdict.failed
        assert {(x.r_id, x.s_id) for x in verdict.result().collect()} == want
    bad = P.prove_theta(fifteen["r"], fifteen["s"], wide).sent()
    assert not judged(bad.replaced(marks_s=flipped(bad.sections["marks_s"], 15, False)), predicate=wide).accepted
    again = bad.sections["marks_r"].unionByName(bad.sections["marks_r"].where("mark"))
    assert judged(bad.replaced(marks_r=again), predicate=wide).failed == ["marks_once_r"]


def test_theta_with_key_only_rows(spark):
    """Rows without a partner are told by their key; ranges of S that nothing reaches by digests."""
    r, s = table(spark, "r", [5, 60, 62, 300, 300]), table(spark, "s", S15)
    sides = attribute_tree(r, "r", "r_key", SIGNER, 3), attribute_tree(s, "s", "s_key", SIGNER, 3)
    kept = {"r": ("r_id", "r_x"), "s": ("s_id",), "r_key": ("r_key",), "s_key": ("s_key",)}
    for reach, near in (((("r_key - 15"), "r_key - 4"), lambda a, b: a - 15 <= b <= a - 4), (("null", "r_key - 50"), lambda a, b: b <= a - 50), (("r_key * 2", "null"), lambda a, b: b >= 2 * a)):
        want = Counter((i + 1, j + 1) for i, a in enumerate([5, 60, 62, 300, 300]) for j, b in enumerate(S15) if near(a, b))
        proof, asks = prove_theta_projected(*sides, reach, kept).sent(), ask("theta_projected", reach=reach, kept=kept)
        verdict = check_theta_projected(proof, KEY, asks)
        assert verdict.accepted, (reach, verdict.failed)
        assert Counter((x.r_id, x.s_id) for x in verdict.result().collect()) == want
        rows = proof.sections["rows_r"]
        assert rows.where("not is_partner and kept.r_x is not null").count() == 0
        partner = rows.where("is_partner").agg(F.min("pos")).first()[0]
        # a partner that comes by its key only, and another reach than was asked for
        shown = spark.createDataFrame([(x.pos, x.is_partner and x.pos != partner) for x in rows.select("pos", "is_partner").collect()], "pos long, is_partner boolean")
        from provenjoin.server.project import project

        schema = sides[0][1].schema["full"].dataType
        less = project(sides[0][0], sides[0][1], shown, schema, list(kept["r"]), ["r_key"], "sha256")
        assert check_theta_projected(proof.replaced(rows_r=less), KEY, asks).failed == ["attributes_r"]
        assert "terms" in check_theta_projected(proof, KEY, ask("theta_projected", reach=("null", "null"), kept=kept)).failed
    assert places(prove_theta_projected(*sides, ("r_key - 15", "r_key - 4"), kept), "s") == [1, 4, 5, 6, 15]


def test_projection(spark):
    r = spark.createDataFrame([(i, k, f"n{i}", i * 1.5, f"x{i}") for i, k in enumerate(R6)], "r_id long, r_key long, r_name string, r_money double, r_other string")
    s = table(spark, "s", S15)
    sides = attribute_tree(r, "r", "r_key", SIGNER, 3), attribute_tree(s, "s", "s_key", SIGNER, 3)
    kept = {"r": ("r_name",), "s": ("s_x",), "r_key": ("r_key",), "s_key": ("s_key",)}
    proof, asks = prove_projected(*sides, kept).sent(), ask("projected", kept=kept)
    assert set(proof.sections["rows_r"].select("kept.*").columns) == {"r_name", "r_key"}
    verdict = check_projected(proof, KEY, asks)
    assert verdict.accepted, verdict.failed
    assert sorted((x.r_name, x.s_x) for x in verdict.result().collect()) == [("n0", "s3"), ("n1", "s11"), ("n2", "s11")]
    rows = proof.sections["rows_r"]
    for x in (rows.withColumn("hashes", F.transform("hashes", lambda h: F.concat(F.lit("0"), F.substring(h, 2, 63)))), rows.withColumn("kept", F.col("kept").withField("r_name", F.lit("else")))):
        assert not check_projected(proof.replaced(rows_r=x), KEY, asks).accepted
    # another attribute under the asked one's name
    other = prove_projected(*sides, {**kept, "r": ("r_other",)}).sent()
    named = other.sections["rows_r"].withColumn("kept", F.struct(F.col("kept.r_key"), F.col("kept.r_other").alias("r_name")))
    renamed = Proof("projected", other.headers, {**other.sections, "rows_r": named}, proof.terms)
    assert check_projected(renamed, KEY, asks).failed


def test_kinds_of_keys(spark):
    """Strings, doubles with -0.0 and NaN, nulls, dates."""
    df = spark.createDataFrame([(1, "b", -0.0), (2, None, float("nan")), (3, "a", 0.0), (4, "b", None), (5, "", 2.5)], "id long, name string, x double")
    t = build_key_tree(df, "d", "name", SIGNER, 2)
    assert t.n == 4 and t.header["null_keys"] == 1
    assert sorted(r.id for r in K.check(P.prove_range(t, "b", "b"), KEY, Question("range", {"s": Asked("d", "name")}, key_range=("b", "b"))).result().collect()) == [1, 4]
    other = build_key_tree(spark.createDataFrame([("b",), ("c",), (None,)], "other string"), "o", "other", SIGNER, 2)
    assert sorted(r.id for r in K.check(P.prove_two_index(t, other), KEY, Question("two_index", {"r": Asked("d", "name"), "s": Asked("o", "other")})).result().collect()) == [1, 4]
    dates = df.select("id", F.date_add(F.lit("2024-01-01").cast("date"), F.col("id").cast("int")).alias("d"))
    assert K.check(P.prove_range(build_key_tree(dates, "t", "d", SIGNER, 2), None, None), KEY, Question("range", {"s": Asked("t", "d")}, key_range=(None, None))).result().count() == 5
    same = seal_relation(df.select("id", (F.col("x") * -1).alias("x")).select("id", (-F.col("x")).alias("x")), "d", ["id"], SIGNER)
    assert same.header["root"] == seal_relation(df.select("id", "x"), "d", ["id"], SIGNER).header["root"]


def test_ranged_order_equals_single_order(spark, fifteen, monkeypatch):
    """The path for tables beyond one task gives the same proofs."""
    from provenjoin.operators import order

    monkeypatch.setattr(order, "ONE_PART", -1)
    proof = P.prove_two_index(fifteen["tr"], fifteen["ts"])
    assert places(proof, "r") == [1, 2, 3, 4, 5] and places(proof, "s") == [2, 3, 4, 10, 11, 12, 15]
    assert judged(proof).accepted
    band = P.prove_one_index(fifteen["r"], "r_key", fifteen["ts"], 10)
    assert judged(band, band=10).accepted
    free = P.prove_index_free(fifteen["r"], "r_key", fifteen["s"], "s_key").sent()
    assert judged(free).accepted and not judged(free.replaced(ranks=swapped(free.sections["ranks"], 3, 9))).accepted
    assert not judged(hidden_row(proof, fifteen["ts"].rows, 11)).accepted


def test_hash_is_a_parameter(spark):
    t = build_key_tree(table(spark, "s", S15), "s", "s_key", SIGNER, 3, how="sha1")
    assert len(t.header["root"]) == 40 and judged(P.prove_range(t, 30, 60), key_range=(30, 60)).accepted


def test_proof_folder_and_view(spark, fifteen, tmp_path):
    P.prove_one_index(fifteen["r"], "r_key", fifteen["ts"]).write(f"{tmp_path}/p")
    register_verified(spark, f"{tmp_path}/p", KEY, ask("one_index"), "answers")
    assert spark.sql("SELECT count(*) AS n FROM answers WHERE s_id = 11").first().n == 2
    for key, asks in ((make_signer(4, 1024).public, ask("one_index")), (KEY, ask("two_index")), (KEY, ask("one_index", key_range=(None, 100))), (KEY, ask("one_index").at_least(r=2))):
        with pytest.raises(Rejected):
            register_verified(spark, f"{tmp_path}/p", key, asks, "others")
    P.prove_one_index(fifteen["r"], "r_key", fifteen["ts"], key_range=(30, 30)).write(f"{tmp_path}/narrow")
    with pytest.raises(Rejected):
        register_verified(spark, f"{tmp_path}/narrow", KEY, ask("one_index"), "others")


def test_query_builder(fifteen):
    everything = Query((fifteen["r"], fifteen["tr"])).join((fifteen["s"], fifteen["ts"]), on=("r_key", "s_key"))
    assert set(everything.methods()) == {"two_index", "one_index", "probe_loop", "index_free", "hash", "ship_all"}
    costs = everything.methods()
    assert everything.chosen() == min(costs, key=lambda k: (costs[k], k)) and everything.expecting((0.0, 0.0), (4096, 4096)).methods()["two_index"] < 0.9 * costs["ship_all"] * 32
    for q in (Query((fifteen["tr"],)).join((fifteen["ts"],), on=("r_key", "s_key")), Query((fifteen["r"],)).join((fifteen["ts"],), on=("r_key", "s_key")).using("one_index"), *(everything.using(m) for m in everything.methods())):
        verdict, rows = q.where("r_id > 1").select("r_id", "s_id").answer(KEY)
        assert verdict.accepted and sorted(map(tuple, rows.collect())) == [(2, 11), (3, 11)] and f"* {q.chosen()}" in q.explain()
    with pytest.raises(ValueError):
        Query((fifteen["tr"],)).join((fifteen["ts"],), on=("r_key", "s_key")).using("index_free").prove()


def test_costs(spark, fifteen):
    """Counts by hand over the fifteen rows, fan-out 3: two hashes a shown row and one a node above."""
    one = P.prove_one_index(fifteen["r"], "r_key", fifteen["ts"]).sent()
    work = proof_work(one, ask("one_index"))
    assert work == {"hashes": 2 * (6 + 7) + 3 + 7, "signatures": 2, "keys_ordered": 6, "rows_full": 3 + 7, "rows_key_only": 3, "nodes_visited": 7, "rows_sorted": 6}
    two = P.prove_two_index(fifteen["tr"], fifteen["ts"]).sent()
    assert proof_work(two, ask("two_index"))["hashes"] == 2 * (5 + 7) + 3 + 7
    rows = sum(8 + 8 + len(f"{x}{i}") for x, at in (("r", places(two, "r")), ("s", places(two, "s"))) for i in at)
    assert measured_size(two) == rows + 7 * 32 + 2 * 132
    r, s = table(spark, "r", R6), table(spark, "s", S15)
    assert floor_bytes(r, s, "r_key", "s_key", (100, 10)) == 320 and overhead(two, 320) == measured_size(two) / 320
    seconds, proof, verdict = timed(lambda: P.prove_two_index(fifteen["tr"], fifteen["ts"]), ask("two_index"), KEY)
    assert verdict.accepted and seconds["result_rows"] == 3 and 0 < seconds["server_share"] < 1 and verdict.costs["signatures"] == 2 and verdict.costs["seconds"] > 0
    assert exponent({32: 64, 64: 128, 128: 256}) == pytest.approx(1) and exponent({1: 5, 2: 5}) == 0


def test_synthetic_relations(spark):
    from provenjoin.sources.workloads import synthetic, synthetic_three

    x = synthetic(spark, 2000, 1000, 64)
    s = x["s"].agg(F.count_distinct("a1").alias("d"), F.min("a1").alias("lo"), F.max("a1").alias("hi"), F.avg("a2").alias("m"), F.stddev("a2").alias("sd")).first()
    assert (s.d, s.lo, s.hi) == (1000, 10_000, 10**7) and abs(s.m - 7e6) < 2e5 and abs(s.sd - 1e6) < 1e5
    assert x["r"].join(x["s"], "a1", "left_anti").count() == 0 and x["r"].selectExpr("max(length(pad)) + 24").first()[0] == 64
    assert sorted(x["r"].collect()) == sorted(x["r"].repartition(3).collect())
    y = synthetic_three(spark, 500, 800)
    assert y["s"].join(y["r"], "a1", "left_anti").count() == 0 and y["s"].join(y["t"], "b1", "left_anti").count() == 0 and y["t"].count() == 500


def test_client_imports_nothing_from_the_server():
    import pathlib

    import provenjoin.client as client

    for f in pathlib.Path(client.__file__).parent.glob("*.py"):
        assert "provenjoin.server" not in f.read_text(), f


def test_streams(spark, fifteen, tmp_path):
    from provenjoin.streaming.epochs import seal_epochs, stream_epochs
    from provenjoin.streaming.hash_stream import HashStream

    proof = P.prove_index_free(fifteen["r"], "r_key", fifteen["s"], "s_key", ranks=False).sent()
    rows = proof.sections["rows_s"].join(proof.sections["marks_s"], "seq")
    for good in (True, False):
        path = str(tmp_path / f"s{good}")
        (rows if good else rows.where("seq <> 11")).repartition(3).write.parquet(path)
        stream = HashStream(spark, proof, KEY, ask("hash"), path)
        stream.run()
        verdict = stream.finish()
        assert verdict.accepted == good
        if good:
            assert sorted((x.r_id, x.s_id) for x in verdict.result().collect()) == [(1, 3), (2, 11), (3, 11)]
    # a row of S, or a mark of R, that comes twice; and another question
    path = str(tmp_path / "twice")
    rows.unionByName(rows.where("seq = 11")).repartition(3).write.parquet(path)
    marks = proof.sections["marks_r"]
    for p, asks, at, failed in ((proof, ask("hash"), path, "seal_s"), (proof.replaced(marks_r=marks.unionByName(marks.where("seq = 2"))), ask("hash"), str(tmp_path / "sTrue"), "marks_once"), (proof, ask("hash", s="t"), str(tmp_path / "sTrue"), "signature_s")):
        stream = HashStream(spark, p, KEY, asks, at)
        stream.run()
        assert failed in stream.finish().failed
    events = spark.range(60).select(F.col("id").alias("event_id"), (F.lit("2024-01-01").cast("timestamp") + F.make_interval(mins=F.col("id").cast("int"))).alias("ts"))
    path = str(tmp_path / "events")
    events.coalesce(1).write.parquet(path)
    q = stream_epochs(spark.readStream.schema(events.schema).parquet(path), "ts", "10 minutes", "1 minute", "event_id", ["event_id"]).writeStream.format("memory").queryName("epochs").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    closed = {tuple(r) for r in spark.table("epochs").collect()}
    batch = {tuple(r) for r in seal_epochs(events, "ts", "10 minutes", "event_id", ["event_id"]).collect()}
    assert len(closed) >= 4 and closed <= batch and len(batch) == 6
    few = {tuple(r)[:2] for r in seal_epochs(events, "ts", "10 minutes", "event_id", ["event_id"], fanout=2).collect()}
    assert few == {x[:2] for x in batch}


def test_growing_logs(spark, tmp_path):
    """The frontier's root is the one of the whole relation sealed anew, at every length."""
    from provenjoin.streaming.frontier import appended, root_of, seal_logs

    df = spark.range(1, 48).select(F.when(F.col("id") % 3 == 0, "a").otherwise("b").alias("log"), "id", (F.col("id") * 1.5).alias("x"))
    path = tmp_path / "log"
    for lo, hi in ((1, 20), (20, 33), (30, 48)):
        df.where(f"id >= {lo} and id < {hi}").coalesce(1).write.mode("append").parquet(str(path))
    stream = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(str(path))
    q = seal_logs(stream, "log", "id", fanout=3).writeStream.format("memory").queryName("logs").outputMode("update").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    last = {r.log: r for r in spark.table("logs").orderBy("n", "n_late").collect()}
    for log in ("a", "b"):
        rows = df.where(F.col("log") == log)
        want = seal_relation(rows, log, ["id"], SIGNER, 3).header
        late = rows.where("id >= 30 and id < 33").count()
        assert (last[log].n, last[log].root, last[log].n_late) == (want["n"], want["root"], late)
    levels = []
    for i in range(1, 200):
        appended(levels, f"{i:064x}", 3, "sha256")
        assert all(len(x) < 3 for x in levels) and len(root_of(levels, i, 3, "sha256")) == 64


def test_functions_for_sql(spark, fifteen):
    from provenjoin.functions.sql import register

    register(spark)
    proof = P.prove_two_index(fifteen["tr"], fifteen["ts"])
    spark.createDataFrame([(proof.manifest(),)], "manifest string").createOrReplaceTempView("manifests")
    for key, good in ((KEY, True), (make_signer(4, 1024).public, False)):
        found = spark.sql(f"SELECT h.* FROM manifests, LATERAL proof_headers(manifest, '{key.n}') h").collect()
        assert [(r.side, r.relation, r.key, r.n, r.signed) for r in sorted(found, key=lambda r: r.side)] == [("r", "r", "r_key", 6, good), ("s", "s", "s_key", 15, good)]
    top = fifteen["ts"].nodes.where("level = 2").orderBy("idx")
    top.createOrReplaceTempView("top")
    root = spark.sql("SELECT node_digest(transform(array_sort(collect_list(struct(idx, digest))), x -> x.digest)) AS d, proof_bytes(12, 32, 0, 9, 7, 2) AS n FROM top").first()
    assert root.d == fifteen["ts"].header["root"] and root.n == 12 * 32 + 2 + 7 * 32 + 264


def test_report_tables():
    from provenjoin.experiments import orders, table

    rows = [{"x": 1, "query": "FK", "method": m, "bytes": b} for m, b in (("a", 3), ("b", 2), ("c (estimate)", 9))]
    assert orders(rows, "x", "bytes") == "* FK, x 1: b < a"
    assert table(rows, "x").splitlines()[2] == "| 1 | FK | a | 3 |"
