"""Cases in which a query once wrote or returned more than its job."""

import os

import duckdb

from provenjoin import queries as Q
from provenjoin.client import check as K
from provenjoin.measures import proof_work
from provenjoin.sources.store import _FREED, shared_dir
from provenjoin.sources.workloads import Owner


def kept_names(spark):
    at = shared_dir(spark).removeprefix("file:")
    return {x.rsplit("-", 1)[0] for x in os.listdir(at)}, set(os.listdir(at))


def test_costs_are_counted_without_sending(spark, small):
    """the work of five methods wrote each one's full rows and digests, and left them and what led there."""
    o = Owner(spark, small)
    for m in Q.MERGES:
        Q.publications(o, m, *Q.EQ1)
    before = kept_names(spark)[1]
    got = {m: Q.work(o, m, Q.EQ1) for m in Q.MERGES}
    assert kept_names(spark)[1] == before and spark.conf.get(_FREED) == "false"
    for m in Q.MERGES:
        assert got[m] == proof_work(Q.METHODS[m](o, *Q.EQ1), Q.asking(m, Q.EQ1))


def test_cover_of_a_tree_of_four_levels(spark):
    """beyond 16^3 customers the cover has digests above the levels that the query's SQL lists."""
    import pandas as pd

    tables = {"customer": pd.DataFrame({"c_custkey": range(15_000)}), "events": pd.DataFrame({"event_id": range(300), "user_id": [5 * i for i in range(300)]})}
    o = Owner(spark, "", given={k: spark.createDataFrame(v) for k, v in tables.items()})
    db = duckdb.connect()
    for k, v in tables.items():
        db.register(k, v)
    got = sorted(tuple(r) for r in Q.cover_fk3(o).collect())
    assert got == sorted(db.sql(Q.ORACLES["cover_fk3"]).fetchall()) and {x for x, _ in got} == {0, 1, 2}
    proof = Q.covering(o)
    assert {r.level for r in proof.sections["digests_s"].collect()} == {0, 1, 2, 3}
    question = Q.Question("one_index", {"r": Q.Asked("events", "user_id"), "s": Q.Asked("customer", Q.C_KEY)})
    assert K.check(proof, Q.public_key(), question).result().count() == 300


def test_theta_joins_in_tiles(spark, monkeypatch):
    """F2 to F4: theta results came from nested loops over a side held whole, in as few tasks as its files had parts."""
    from pyspark.sql import functions as F

    from provenjoin.client.check import within_reach
    from provenjoin.operators import interval

    monkeypatch.setattr(interval, "TILE", 3)
    keys_r, keys_s = [None, -4, 0, 0, 3, 5, 9, 9, 12, 20], [-9, -1, 0, 0, 2, 2, 2, 4, 7, 7, 9, 15, 30]
    r = spark.createDataFrame([(i + 1, k) for i, k in enumerate(keys_r)], "at long, k long").where("k is not null")
    s = spark.createDataFrame([(i + 1, k) for i, k in enumerate(keys_s)], "at_s long, k_s long")
    for reach, fits in ((("k - 1", "k + 2"), lambda a, b: a - 1 <= b <= a + 2), (("k + 1", "null"), lambda a, b: b > a), (("null", "k"), lambda a, b: b <= a), (("null", "null"), lambda a, b: True)):
        want = sorted((i + 1, j + 1) for i, a in enumerate(keys_r) for j, b in enumerate(keys_s) if a is not None and fits(a, b))
        near = within_reach(reach)
        assert sorted(tuple(x) for x in interval.reach_join(r, s, reach, near, "at", len(keys_s)).select("at", "at_s").collect()) == want
        assert sorted(tuple(x) for x in interval.any_join(r, s, near, "at", "at_s", len(keys_s)).select("at", "at_s").collect()) == want
        assert {x.at for x in interval.any_join(r, s, near, "at", "at_s", len(keys_s), "left_semi").collect()} == {i for i, _ in want}
        assert interval.reach_join(r.limit(0), s, reach, near, "at", len(keys_s)).count() == interval.any_join(r, s.limit(0), F.lit(True), "at", "at_s", 0).count() == 0


def test_theta_query_has_no_nested_loop(spark, small):
    found = Q.QUERIES["theta_index_free"](spark, small)
    plan = found._jdf.queryExecution().toString()
    assert "NestedLoop" not in plan and "CartesianProduct" not in plan
    db = duckdb.connect()
    for t in ("customer", "supplier"):
        db.execute(f"create view {t} as select * from '{small}/{t}.parquet'")
    want = sorted(db.sql(Q.THETA_SQL).fetchall())
    for name in ("theta_index_free", "theta_trees", "theta_projected"):
        assert sorted(tuple(x) for x in Q.QUERIES[name](spark, small).collect()) == want


def test_comparisons_meet_only_runs_with_partners(spark, monkeypatch):
    """a theta join compared every pair of rows, three times over, whatever its predicate."""
    from provenjoin.operators import interval

    monkeypatch.setattr(interval, "TILE", 3)
    keys_r, keys_s = [None, -4, 0, 0, 3, 5, 9, 9, 12, 20], [None, -9, -1, 0, 0, 2, 2, 2, 4, 7, 7, 9, 15, 30]
    r = spark.createDataFrame([(i + 1, k) for i, k in enumerate(keys_r)], "at long, k long")
    s = spark.createDataFrame([(i + 1, k) for i, k in enumerate(keys_s)], "at_s long, k_s int")
    cases = {"2 * k_s > 3 * k": lambda a, b: 2 * b > 3 * a, "k + 1 >= k_s": lambda a, b: a + 1 >= b, "k < k_s": lambda a, b: a < b, "cast(round(k_s * 100) as bigint) <= k": lambda a, b: 100 * b <= a, "k_s > 100 + k": lambda a, b: b > 100 + a}
    other = {"k_s > k and k_s < k + 5": lambda a, b: a < b < a + 5, "k_s > k + 0.5D": lambda a, b: b > a + 0.5, "k_s - k > 1": lambda a, b: b - a > 1}
    n, m = len(keys_s), len(keys_r)
    for p, fits in (cases | other).items():
        want = sorted((i + 1, j + 1) for i, a in enumerate(keys_r) for j, b in enumerate(keys_s) if a is not None and b is not None and fits(a, b))
        found, has_r, has_s = interval.predicate_join(r, s, p, "at", "at_s", n), interval.having_partner(r, s, p, "at", "at_s", n), interval.having_partner(s, r, p, "at_s", "at", m)
        assert found.columns == ["at", "k", "at_s", "k_s"] and sorted(tuple(x) for x in found.select("at", "at_s").collect()) == want
        assert {x.at for x in has_r.collect()} == {i for i, _ in want} and {x.at_s for x in has_s.collect()} == {j for _, j in want}
        assert (interval.compared(r, s, p) is not None) == (p in cases) and ("_share" in has_r._jdf.queryExecution().toString()) == (p in other)
        assert interval.predicate_join(r, s.limit(0), p, "at", "at_s", 0).count() == interval.having_partner(r, s.limit(0), p, "at", "at_s", 0).count() == 0
