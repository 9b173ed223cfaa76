"""The set rule against a sequential walk, and shapes of trees, without Spark."""

import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from provenjoin.functions.signing import PublicKey, make_signer
from provenjoin.owner.trees import height
from provenjoin.plans import planner
from provenjoin.functions.attributes import hidden_parts, middle
from tests.reference_walk import one_index, shown_by_rule, two_index

keys = st.lists(st.integers(-6, 12), max_size=12)


@settings(max_examples=2000, deadline=None)
@given(keys, keys)
def test_one_index_walk_is_the_set_rule(r, s):
    assert one_index(r, s) == shown_by_rule(sorted(s), set(r))


@settings(max_examples=2000, deadline=None)
@given(keys, keys)
def test_two_index_walk_is_the_set_rule(r, s):
    a, b = two_index(r, s)
    if r:
        assert a == shown_by_rule(sorted(r), set(s), seed=True)
        assert b == shown_by_rule(sorted(s), set(r)) == one_index(r, s)


@given(st.integers(0, 5000), st.integers(2, 20))
def test_height(n, f):
    h = height(n, f)
    assert f**h >= n and (n <= 1 or f ** (h - 1) < n)


def test_signatures():
    signer = make_signer(1, 1024)
    header = {"relation": "r", "root": "ab", "n": 3}
    for how in ("sha256", "sha1"):
        s = signer.sign(header, how)
        assert signer.public.accepts(header, s, how)
        assert not signer.public.accepts(header | {"n": 4}, s, how)
        assert not signer.public.accepts(header, "zz", how) and not signer.public.accepts(header, "0", how)
        assert not make_signer(2, 1024).public.accepts(header, s, how)
    assert signer.public.bytes == 128 and isinstance(signer.public, PublicKey)


@given(st.integers(1, 17), st.data())
def test_hidden_attributes_cover_what_is_not_kept(n, data):
    kept = set(data.draw(st.lists(st.integers(0, n - 1))))
    parts = hidden_parts(n, kept)
    assert sorted(i for a, z in parts for i in range(a, z)) == sorted(set(range(n)) - kept)
    assert n == 1 or 0 < middle(0, n) < n


def test_planner_follows_selectivity():
    big, small = planner.Side(10**6, 128), planner.Side(10**4, 128)
    costs = planner.binary_costs(big, small)
    assert costs["two_index"] <= costs["one_index"] <= costs["index_free"] * 1.1 and costs["probe_loop"] > 10 * costs["ship_all"]
    few = planner.selection_costs(planner.Side(10**6, 128, 1, 0.001), planner.Side(10**6, 128, 1, 0.001))
    assert planner.cheapest(few) == "c"
    most = planner.selection_costs(planner.Side(10**3, 128, 1, 0.9), planner.Side(10**6, 128, 0.001, 0.9))
    assert planner.cheapest(most) in ("a", "a_demand", "b1") and most["c"] > 5 * most["a"]
    assert planner.three_way_orders({"r": 1000, "s": 10, "t": 10**6}, {("r", "s"): 0.001, ("s", "t"): 1e-6})[2] in ("r", "t")


@pytest.mark.parametrize("width,gigabytes", [(32, 8.9), (64, 9.0), (128, 9.2), (256, 9.6), (512, 10.3)])
def test_probe_loop_estimate_is_near_the_published_size(width, gigabytes):
    n = 10**6
    size = planner.probe_loop(planner.Side(n, width), planner.Side(n, width), 146, 20, hits=1)
    assert abs(size / 1e9 - gigabytes) / gigabytes < 0.15


def test_estimates_fall_with_matches():
    random.seed(1)
    for _ in range(50):
        n, m = random.randint(100, 10**6), random.randint(100, 10**6)
        lo, hi = sorted((random.random(), random.random()))
        a = planner.two_index(planner.Side(n, 128, lo), planner.Side(m, 128, lo), 146, 20)
        b = planner.index_free(planner.Side(n, 128, hi), planner.Side(m, 128, hi))
        assert a < b * 1.5
