"""Cases in which an operator once did less than its whole job."""

from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from provenjoin.llm import near_dedup, packing, simhash, suffix_dedup, token_scan
from tests.llm.test_operators import brute_bytes


def shingle_set(text):
    w = (text or "").encode().lower().split()
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) > 5 else frozenset([tuple(w)] if w else [])


def brute_survivors(rows, least=0.8):
    """Ids left when each component of pairs of Jaccard similarity 0.8 or more keeps its smallest id; and the pairs."""
    sets, holders, shared = [shingle_set(t) for _, t in rows], defaultdict(list), Counter()
    for i, s in enumerate(sets):
        for x in s or [None]:
            holders[x].append(i)
    for at in holders.values():
        shared.update((a, b) for k, a in enumerate(at) for b in at[k + 1 :])
    pairs = {p: 1.0 if not sets[p[0]] else n / (len(sets[p[0]] | sets[p[1]])) for p, n in shared.items()}
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for (a, b), s in pairs.items():
        if s >= least:
            p, q = sorted((find(a), find(b)), key=lambda r: rows[r][0])
            root[q] = p
    return {rows[i][0] for i in range(len(rows)) if find(i) == i}, pairs


def near_copies():
    """Texts of 400 words and copies with changed words, whose similarity is mostly 0.75 to 0.95; some empty ones."""
    rng = np.random.default_rng(8)
    rows = []
    for g in range(40):
        base = [f"w{x}" for x in rng.integers(5000, size=400)]
        rows.append((len(rows), " ".join(base)))
        for k in (2, 4, 6, 8, 9, 10, 11, 14):
            x = list(base)
            for at in rng.choice(400, k, replace=False):
                x[at] = f"new{g}-{k}-{at}"
            rows.append((len(rows), " ".join(x)))
    return [*rows, (len(rows), ""), (len(rows) + 1, None), (len(rows) + 2, "three short words"), (len(rows) + 3, "Three short  words")]


def test_pipeline_near_dedup_reaches_similarity(spark, medium):
    for docs in (spark.createDataFrame(near_copies(), "doc_id long, text string").repartition(3), spark.read.parquet(f"{medium}/documents.parquet")):
        want, pairs = brute_survivors([(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()])
        got = corpus_pipeline.near_dedup(spark, docs, medium)
        assert got.columns == docs.columns and Counter(r.doc_id for r in got.collect()) == Counter(want)
        assert sum(0.8 <= s < 0.9 for s in pairs.values()) > 5
    assert corpus_pipeline.near_dedup(spark, docs.limit(0), medium).count() == 0


def test_near_dedup_chain_beyond_the_star(spark):
    """Links between documents other than the least of a band, and a large group."""
    words = [f"c{i}" for i in range(700)]
    rows = [(i, " ".join(words[i * 2 : i * 2 + 300])) for i in range(200)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    assert [r.doc_id for r in near_dedup.drop_near_duplicates(docs).collect()] == [0]


def test_sketches_leave_out_no_similar_pair():
    """Sets of 1 to 6,000 shingles, some of another width, one or two blocks to a unit; few pairs below 0.75 are left."""
    rng, left, of, similar = np.random.default_rng(1), 0, 0, 0
    for n in (1, 3, 20, 150, 150, 400, 400, 1500, 6000):
        base, sets = rng.integers(1 << 64, size=n, dtype=np.uint64), []
        for _ in range(24):
            x, k = base.copy(), max(1, int(n * rng.uniform(0.02, 0.12)))
            x[rng.choice(n, k, replace=False)] = rng.integers(1 << 64, size=k, dtype=np.uint64)
            sets.append(np.unique(x[: max(1, int(n * rng.uniform(0.85, 1)))]))
        unit = np.sort(rng.integers(3, size=24))
        order = np.lexsort(([near_dedup.width_of(len(x)) for x in sets], unit))
        sets, own, root = [sets[i] for i in order], np.where(unit == 1, np.arange(24) % 2, 0), rng.integers(20, size=24)
        bits, size = [near_dedup.sketch(x).tobytes() for x in sets], np.array([len(x) for x in sets])
        got = set(zip(*(x.tolist() for x in near_dedup.near_pairs(unit, own, root, size, bits)), strict=True))
        nearest = set(zip(*(x.tolist() for x in near_dedup.near_pairs(unit, own, root, size, bits, nearest=True)), strict=True))
        assert nearest <= got and {x for p in nearest for x in p} == {x for p in got for x in p}
        for i in range(24):
            for j in range(i + 1, 24):
                if unit[i] != unit[j] or root[i] == root[j] or (unit[i] == 1 and own[i] == own[j]):
                    assert (i, j) not in got
                    continue
                both = len(np.intersect1d(sets[i], sets[j]))
                s = both / (len(sets[i]) + len(sets[j]) - both)
                assert s < 0.8 or (i, j) in got
                similar += s >= 0.8
                of, left = of + (s < 0.75), left + (s < 0.75 and (i, j) in got)
    assert similar > 50 and left < 0.02 * of


@pytest.mark.parametrize("unit", [8, near_dedup.UNIT])
def test_near_dedup_of_a_group_around_the_threshold(spark, unit, monkeypatch):
    """300 copies of a text, each changed in places of its own: most pairs share a band and few are similar."""
    monkeypatch.setattr(near_dedup.apart, "__defaults__", (near_dedup.SIMILAR, unit, False))
    rng, rows = np.random.default_rng(5), []
    for i in range(300):
        x = [f"w{k}" for k in range(150)]
        for at in rng.choice(150, rng.integers(1, 7), replace=False):
            x[at] = f"n{i}-{at}"
        rows.append((i, " ".join(x)))
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    want, _ = brute_survivors(rows)
    assert 5 < len(want) < 250
    assert Counter(r.doc_id for r in near_dedup.drop_near_duplicates(docs).collect()) == Counter(want)


@pytest.mark.parametrize("hot", [1, suffix_dedup.HOT])
def test_suffix_dedup_keeps_the_first_copy_of_a_repeated_row(spark, hot):
    passage = " ".join(f"p{i}" for i in range(60))
    rows = [(1, "head of one " + passage)] * 2 + [(2, passage + " tail of two"), (3, "x " + passage)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)
    want = brute_bytes(set(rows))
    got = suffix_dedup.dedup_bytes(docs, hot=hot).collect()
    assert Counter((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got) == Counter((d, *want[d, t]) for d, t in rows)
    assert [r.n_removed for r in got if r.doc_id == 1] == [0, 0]


def test_token_counts_of_a_literal_end_marker(spark):
    from tokenizers import Tokenizer

    rows = [(1, "before"), (2, "hello <|endoftext|> it's"), (3, "<|endoftext|><|endoftext|>"), (4, "after that one"), (5, "")]
    tok = Tokenizer.from_file(packing.vocabulary())
    want = Counter((d, len(tok.encode(t, add_special_tokens=False).ids)) for d, t in rows)
    docs = spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)
    for block in (token_scan.BLOCK, 3):
        assert Counter(map(tuple, token_scan.token_counts(docs, packing.vocabulary(), block=block).collect())) == want
    assert tok.get_vocab_size() <= token_scan.END


def test_fingerprints_are_compared_without_bands(spark):
    """the pipeline's near dedup made no fingerprints, so without a common band nothing was compared."""
    rng, rows = np.random.default_rng(12), []
    for _ in range(30):
        base = [f"w{x}" for x in rng.integers(5000, size=600)]
        for k in (0, 1, 1, 2, 150):
            x = list(base)
            x[:k] = [f"new{len(rows)}-{at}" for at in range(k)]
            rows.append((len(rows), " ".join(x)))
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumns({"_k": F.col("doc_id"), "_g": F.col("doc_id")}).repartition(3)
    made = near_dedup.materialise(near_dedup.sketches(docs, ("doc_id", "_k", "_g")), "sketches").withColumn("bands", F.array().cast("array<long>"))
    sets = [near_dedup.shingles(t) for _, t in rows]
    prints = [simhash.majority(x) for x in sets]
    node = {r.doc_id: (r.node, r.fp) for r in made.collect()}
    assert all(node[i][1] & (1 << 64) - 1 == x for i, x in enumerate(prints))
    _, shared = brute_survivors(rows)
    near = {p for p, s in shared.items() if s >= 0.8 and (prints[p[0]] ^ prints[p[1]]).bit_count() <= simhash.RADIUS}
    graph = {frozenset((node[a][0], node[b][0])) for a, b in near}
    got = {frozenset((r.u, r.v)) for r in near_dedup.links(made, docs).collect()}
    assert len(graph) > 20 and got <= graph
    assert {x for p in got for x in p} == {x for p in graph for x in p}


def test_sliced_pairs_are_those_near_by_fingerprint():
    """Small units compared together and one larger than a block: pairs of one unit and two components within the radius."""
    rng = np.random.default_rng(3)
    unit = np.sort(np.concatenate([rng.integers(60, size=200), np.full(600, 70)]))
    n, sets = len(unit), []
    bases = [rng.integers(1 << 64, size=120, dtype=np.uint64) for _ in range(71)]
    for u in unit:
        x = bases[u].copy()
        x[rng.choice(120, rng.integers(1, 25), replace=False)] = rng.integers(1 << 64, dtype=np.uint64)
        sets.append(np.unique(x))
    root, size, bits = rng.integers(300, size=n), np.array([len(x) for x in sets]), [near_dedup.sketch(x).tobytes() for x in sets]
    fp = near_dedup.prints(sets)
    i, j = near_dedup.sliced_pairs(unit, root, size, bits, fp)
    far = np.bitwise_count((fp[:, None] ^ fp).view(np.uint64))
    may = (unit[:, None] == unit) & (root[:, None] != root) & (far <= near_dedup.WIDE) & (np.minimum.outer(size, size) >= 0.8 * np.maximum.outer(size, size))
    a, b = np.nonzero(np.triu(may, 1))
    ok = near_dedup.within_bound(a, b, size, bits)
    assert all(k or len(np.intersect1d(sets[p], sets[q])) < 0.8 * len(np.union1d(sets[p], sets[q])) for p, q, k in zip(a[:2000], b[:2000], ok[:2000], strict=True))
    best = np.full(n, 99)
    for p, q in zip(a[ok], b[ok], strict=True):
        best[[p, q]] = np.minimum(best[[p, q]], far[p, q])
    assert set(i) | set(j) == set(np.flatnonzero(best < 99)) and len(i) > 100
    assert all(may[p, q] and far[p, q] in (best[p], best[q]) for p, q in zip(i, j, strict=True))
    assert [len(x) for x in near_dedup.sliced_pairs(unit[:0], root[:0], size[:0], [], fp[:0])] == [0, 0]
