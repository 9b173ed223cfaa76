"""Each operator against a brute-force version over whole tables, and on awkward rows."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from provenjoin.llm import langid, line_dedup, mix, packing, quality, simhash, suffix_dedup, token_scan, topk, toxicity
from provenjoin.llm.queries import QUERIES

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def documents(spark, at):
    return spark.read.parquet(f"{at}/documents.parquet")


@pytest.fixture(scope="module")
def awkward(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, extra clashing names."""
    long = " ".join(f"w{i % 9973}" for i in range(60_000))
    passage = " ".join(f"p{i}" for i in range(60))
    rows = [
        (1, "", "en", "a"), (2, None, None, None), (None, "some words here to keep", "en", "a"), (3, long, "de", "b"), (4, "x " + passage + "\n" + passage + " y\nlast", None, "b"),
        (5, passage + "\ntail of five", "en", None), (5, passage + "\ntail of five", "en", None), (6, passage.upper(), "fr", "c"), (7, "a" * 500, "en", "a"), (8, "   \n\t\n", "en", "a"),
        (None, None, None, None), (9, "b" * 120 + "\n" + "b" * 150, "en", "a"), (10, "日本語の文章 テキスト é́ <|endoftext|> it's", "xx", "日"), (6, "another text with the same id", "fr", "c"),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    return df.withColumns({"size": F.lit("clash"), "fp": F.lit(1), "_h": F.lit(None).cast("int"), "label": F.lit("x"), "node": F.lit(0), "n_chars": F.length("text").cast("long")}).repartition(3)


def empty(df):
    return df.limit(0)


# --- mixing


def sizes_of(docs):
    return [(r.doc_id, len(WORD.findall(r.text or "")), r.source) for r in docs.collect()]


def expected_targets(rows):
    size = Counter()
    for _, n, s in rows:
        size[s] += n
    order = sorted((s for s in size if s is not None), key=lambda s: [ord(c) for c in s]) + [s for s in size if s is None]
    weight = {s: (3, 1, 2)[i % 3] for i, s in enumerate(order)}
    budget, out, free = 1.5 * sum(size.values()), {}, set(order)
    while free:
        level = (budget - sum(out.values())) / sum(weight[s] for s in free)
        over = {s for s in free if level * weight[s] > 2 * size[s]}
        if not over:
            out |= {s: level * weight[s] for s in free}
            break
        out |= {s: 2.0 * size[s] for s in over}
        free -= over
    return size, out


@pytest.mark.parametrize("which", ["medium", "awkward"])
def test_mix_meets_its_targets(spark, medium, awkward, which):
    docs = documents(spark, medium) if which == "medium" else awkward
    rows = sizes_of(docs)
    size, target = expected_targets(rows)
    got = mix.shares(docs).collect()
    assert Counter((r.doc_id, r.size) for r in got) == Counter((d, n) for d, n, _ in rows)
    by_target = defaultdict(int)
    for r in got:
        assert 0 <= r.taken <= 2 * r.size
        by_target[r.source_size, round(r.target, 6)] += r.taken
    assert set(by_target) == {(size[s], round(target[s], 6)) for s in size}
    for (z, t), n in by_target.items():
        same = sum(1 for s in size if (size[s], round(target[s], 6)) == (z, t))
        assert abs(n - t * same) <= same
    assert sorted(map(tuple, got), key=str) == sorted(map(tuple, mix.shares(docs).collect()), key=str)


def test_mixed_documents(spark, medium, awkward):
    docs = documents(spark, medium)
    got = Counter(r.doc_id for r in mix.mixed(docs).select("doc_id").collect())
    taken = {r.doc_id: (r.size, r.taken) for r in mix.shares(docs).collect()}
    for d, (n, t) in taken.items():
        assert abs(got[d] * n - t) <= n / 2 + 1e-9
    out = mix.mixed(awkward)
    assert out.columns == awkward.columns and out.count() >= 5
    assert mix.mixed(empty(awkward)).count() == 0 and mix.shares(empty(awkward)).count() == 0


# --- line dedup


def brute_lines(docs, least=line_dedup.MIN_WORDS):
    """docs: unique (doc_id, text); all runs of lines up to any length."""
    seqs = []
    for d, t in sorted(docs, key=lambda x: (x[0] is None, x[0] or 0)):
        lines = t.split("\n") if t is not None else []
        at = [i for i, x in enumerate(lines) if WORD.search(x)]
        seqs.append((d, t, lines, at, [lines[i].strip(" \t\r\x0b\x0c") for i in at], [len(WORD.findall(lines[i])) for i in at]))
    seen, gone = set(), defaultdict(set)
    for k, (_, _, _, at, ls, _) in enumerate(seqs):
        for p in range(len(at)):
            run = ()
            for e in range(p, min(len(at), p + 40)):
                run += (ls[e],)
                if run in seen:
                    if sum(seqs[k][5][p : e + 1]) >= least:
                        gone[k] |= set(range(p, e + 1))
                else:
                    seen.add(run)
    out = {}
    for k, (d, t, lines, at, _, _) in enumerate(seqs):
        drop = {at[p] for p in gone[k]}
        places = sorted(gone[k])
        out[d, t] = (len(at), len(drop), sum(p - 1 not in gone[k] for p in places), "\n".join(x for i, x in enumerate(lines) if i not in drop) if t is not None else None)
    return out


def check_lines(docs):
    want = brute_lines({(r.doc_id, r.text) for r in docs.collect()})
    key = docs.withColumn("orig", F.col("text"))
    got = line_dedup.dedup_lines(key).collect()
    assert len(got) == docs.count()
    for r in got:
        assert (r._n_lines, r._n_removed, r._n_runs, r.text) == want[r.doc_id, r.orig], r.doc_id
    return sum(r._n_removed for r in got)


def test_line_dedup(spark, small):
    assert check_lines(documents(spark, small)) > 0


def test_line_dedup_awkward(spark, awkward):
    check_lines(awkward.select("doc_id", "text"))
    assert line_dedup.dedup_lines(awkward).columns[: len(awkward.columns)] == awkward.columns
    assert line_dedup.dedup_lines(empty(awkward)).count() == 0
    short = spark.createDataFrame([(i, t) for i, t in enumerate(["a b c\nd e f\ng h i\nj k l", "z\na b c\nd e f\ng h i\nj k l\n\nq", "a b c\nd e f\n\n g h i \nnew", "one two three four five six seven eight nine ten\nx", "one two three four five six seven eight nine ten\nx\ny"])], "doc_id long, text string")
    assert check_lines(short) > 0


# --- toxicity and language


def test_toxicity_held_out(spark, medium):
    got = {r.doc_id: r for r in QUERIES["op3_toxicity"](spark, medium).collect()}
    assert len(got) == 1000 and all(0 <= r.score <= 1 and r.held_out == (zlib.crc32(str(d).encode()) % 5 == 0) for d, r in got.items())
    labels = [(got[r.doc_id].predicted, r.toxic) for r in spark.read.parquet(f"{medium}/labels.parquet").collect() if got[r.doc_id].held_out]
    # a constant finds no toxic document, and one that calls all toxic spares none
    caught, spared = ([p == t for p, t in labels if t == c] for c in (1, 0))
    assert sum(caught) / len(caught) >= 0.5 and sum(spared) / len(spared) > 0.95


def test_kneser_ney_tells_classes_apart():
    """Held-out words and inflected forms of them, against the same features of a model without labels."""
    rng = np.random.default_rng(5)
    plain, rude = ["table", "garden", "window", "letter", "winter"], ["zorkful", "grimbly", "vexnard"]
    texts = [" ".join([*rng.choice(plain, 30), *(rng.choice(rude, 2) if i % 4 == 0 else [])]) for i in range(200)]
    y = np.array([int(i % 4 == 0) for i in range(200)])
    import pandas as pd

    model, weights = toxicity.fit(pd.DataFrame({"label": y, "text": texts}))
    assert (weights[:-1] >= 0).all()
    d = dict(zip(("zorkful", "zorkfully", "garden", "gardens"), model.differences(["zorkful", "zorkfully", "garden", "gardens"]), strict=True))
    assert min(d["zorkful"], d["zorkfully"]) > 3 and d["garden"] < 0 and d["gardens"] < 2
    assert toxicity.fit(pd.DataFrame({"label": y * 0, "text": texts})) is None


def test_toxicity_awkward(spark, awkward):
    labels = spark.createDataFrame([(3, 0), (4, 1), (5, 1), (None, 1), (6, 0), (7, None)], "doc_id long, label int")
    for lab in (labels, labels.limit(0), labels.where("label = 1")):
        got = toxicity.score(awkward, lab).collect()
        assert len(got) == awkward.count() and all(0 <= r.score <= 1 for r in got)
    assert toxicity.score(empty(awkward), labels).count() == 0


def test_language_held_out(spark, medium):
    got = {r.doc_id: r for r in QUERIES["op7_language"](spark, medium).collect()}
    rows = [(got[r.doc_id].lang_pred, r.lang) for r in documents(spark, medium).collect() if got[r.doc_id].held_out]
    assert sum(p == t for p, t in rows) / len(rows) > 0.98


def test_language_mixture():
    rng = np.random.default_rng(1)
    words = {"aa": ["kula", "muna", "tiku", "lana"], "bb": ["strend", "hilft", "grosch", "welt"]}
    model = langid.Trigrams({k: [" ".join(rng.choice(v, 400))] for k, v in words.items()})
    texts = [rng.choice(words["aa"], 90), np.concatenate([rng.choice(words["aa"], 70), rng.choice(words["bb"], 30)])]
    like = model.words([w for t in texts for w in t])
    share, best = langid.infer(like, np.array([0, 90]))
    assert best.tolist() == [0, 0] and share[0].tolist() == [1, 0]
    assert abs(share[1, 1] - 0.3) < 0.03


def test_language_awkward(spark, awkward):
    learn = awkward.where("lang is not null").select("doc_id", F.col("lang").alias("label"))
    for lab in (learn, learn.limit(0)):
        got = langid.identify(awkward.drop("label"), lab).collect()
        assert len(got) == awkward.count()
        assert all((r._lang_pred == "und") for r in got if not any(c.isalpha() for c in r.text or ""))
    assert langid.identify(empty(awkward).drop("label"), learn).count() == 0


# --- near duplicates


def brute_components(rows):
    fps = np.array([simhash.fingerprint_of(t) for _, t in rows], np.uint64)
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for i in range(len(rows)):
        near = np.bitwise_count(fps[i] ^ fps[i + 1 :]) <= 3
        for j in np.flatnonzero(near) + i + 1:
            a, b = find(i), find(int(j))
            root[max(a, b)] = min(a, b)
    low = {}
    for i, (d, _) in enumerate(rows):
        r = find(i)
        low[r] = d if low.get(r) is None else low[r] if d is None else min(low[r], d)
    return [(d, f"{int(fps[i]):016x}", low[find(i)]) for i, (d, _) in enumerate(rows)]


@pytest.mark.parametrize("which", ["medium", "awkward"])
def test_simhash(spark, medium, awkward, which):
    docs = documents(spark, medium) if which == "medium" else awkward
    got = simhash.near_duplicates(docs)
    want = brute_components([(r.doc_id, r.text) for r in docs.collect()])
    assert Counter(map(tuple, got.collect())) == Counter(want)
    kept = simhash.drop_duplicates(docs)
    assert kept.columns == docs.columns and Counter(r.doc_id for r in kept.collect()) == Counter({d: 1 for d in {w[2] for w in want}})


def test_simhash_fingerprint_by_hand(spark):
    text = "One two THREE four\nfive Éte"
    words = ["one", "two", "three", "four", "five", "Éte"]
    hs = [r.h & (2**64 - 1) for r in spark.createDataFrame([(" ".join(words[i : i + 3]),) for i in range(4)], "s string").select(F.xxhash64("s").alias("h")).collect()]
    assert simhash.fingerprint_of(text) == sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > 4)
    assert simhash.fingerprint_of(None) == simhash.fingerprint_of(" \n") == 0


def test_bit_sliced_distances():
    """Against counted bits at every radius, and members without a neighbour are given up after the first planes."""
    rng = np.random.default_rng(11)
    far = rng.integers(1 << 63, size=300, dtype=np.uint64)
    near = np.array([x ^ np.uint64(sum(1 << int(b) for b in rng.choice(64, d, replace=False))) for x, d in zip(far[:40], list(range(20)) * 2, strict=True)], np.uint64)
    fps = np.unique(np.concatenate([far, near]))
    count = np.bitwise_count(fps[:, None] ^ fps[None, :])
    for radius in (0, 1, 2, 3, 4, 5, 8, 16):
        i, j = simhash.close_pairs(fps, radius)
        assert set(zip(i.tolist(), j.tolist(), strict=True)) == set(zip(*(x.tolist() for x in np.nonzero(np.triu(count <= radius, 1))), strict=True)), radius
    live, _, work = simhash.distances(far, 3)
    assert not len(live) and work <= 40 * len(far)
    live, _, work = simhash.distances(fps, 3)
    assert len(live) < len(fps) / 2 and work < 48 * len(fps)


def test_simhash_large_buckets(spark):
    """Chains in one bucket larger than a unit, and far pairs, against brute force."""
    rng = np.random.default_rng(3)
    base = int(rng.integers(1 << 62))
    fps = {base}
    while len(fps) < 700:
        x = sorted(fps)[int(rng.integers(len(fps)))]
        fps.add(x ^ (1 << int(rng.integers(48))) ^ (1 << int(rng.integers(48))))
    fps |= {int(x) for x in rng.integers(1 << 62, size=300)}
    df = spark.createDataFrame([(x,) for x in fps], "fp long")
    for radius in (3, 2, 1):
        for n in (len(fps), 1 << 40):
            roots = {r.fp: r.root for r in simhash.components(df, radius).collect()} if n == len(fps) else None
            if roots is None:
                assert len(simhash.bucket_masks(n, radius)) > radius + 1
                continue
            a = np.array(sorted(fps), np.uint64)
            i, j = simhash.close_pairs(a, radius)
            d = np.bitwise_count(a[:, None] ^ a[None, :])
            assert set(zip(i.tolist(), j.tolist(), strict=True)) == set(zip(*np.nonzero(np.triu(d <= radius, 1)), strict=True))
            links = {(int(a[x]), int(a[y])) for x, y in simhash.forest(i, j, len(a))}
            want = {x: x for x in fps}
            for _ in range(len(a)):
                changed = False
                for x, y in links:
                    m = min(want[x], want[y])
                    changed |= want[x] != m or want[y] != m
                    want[x] = want[y] = m
                if not changed:
                    break
            assert roots == want


# --- quality rules


def brute_measures(text):
    words = WORD.findall(text or "")
    where = defaultdict(list)
    for i in range(len(words) - 2):
        where[tuple(words[i : i + 3])].append(i)
    covered = {i + k for at in where.values() if len(at) > 1 for i in at for k in range(3)}
    lines = [x for x in (text or "").split("\n") if WORD.search(x)]
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(covered)


@pytest.mark.parametrize("which", ["medium", "awkward"])
def test_quality_measures(spark, medium, awkward, which):
    docs = documents(spark, medium) if which == "medium" else awkward
    labels = spark.read.parquet(f"{medium}/labels.parquet")
    got = quality.verdicts(docs, labels).collect()
    want = Counter()
    for r in docs.collect():
        m = brute_measures(r.text)
        want[r.doc_id, *m, m[0] < 50 or 100 * m[4] > 50 * m[0]] += 1
    assert Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in got) == want
    assert not any(r.kept and r.base_failed for r in got)
    assert quality.verdicts(empty(docs), labels).count() == 0


def test_kept_is_what_the_exact_bounds_say(spark):
    """kept against cutoffs chosen by an exact binomial tail in Python."""
    from math import comb

    rng = np.random.default_rng(9)
    docs, good = [], []
    for i in range(1300):
        lang = "de" if i % 25 == 0 else "en"
        words = [f"{x:x}q" * 2 for x in rng.integers(1 << 30, size=60)]
        text = " ".join(words) + (" " + "#" * int(rng.integers(40, 400)) if i % 301 == 0 or i >= 1260 else "")
        docs.append((i, lang, text))
        if i < 1250:
            good.append(i)
    df = spark.createDataFrame(docs, "doc_id long, lang string, text string")
    labels = spark.createDataFrame([(i, 1) for i in good], "doc_id long, quality int")
    got = {r.doc_id: r for r in quality.verdicts(df, labels).collect()}
    # the measures, turned so that more is worse
    value = {}
    for i, lang, text in docs:
        n, chars, symbols, dup, repeat = brute_measures(text)
        value[i] = lang, {"symbol_rate": symbols / max(chars, 1), "duplicate_line_rate": 0.0, "repeat_word_rate": repeat / n, "mean_word_high": chars / n, "mean_word_low": -chars / n}, got[i].base_failed
    each, strata = quality.ALPHA / len(quality.CANDIDATES), sorted({v[0] for i, v in value.items() if i in set(good) and not v[2]})
    tests = sum(map(len, quality.CANDIDATES.values())) * len(strata)
    cut = {}
    for lang in strata:
        rows = [value[i][1] for i in good if value[i][0] == lang and not value[i][2]]
        for m, cs in quality.CANDIDATES.items():
            for c in sorted(-x if m == "mean_word_low" else x for x in cs):
                k, n = sum(r[m] > c for r in rows), len(rows)
                if k < each * n and sum(comb(n, j) * each**j * (1 - each) ** (n - j) for j in range(k + 1)) <= quality.DELTA / tests:
                    cut[lang, m] = c
                    break
    assert cut and {lang for lang, _ in cut} == {"en"}
    for i, (lang, ms, failed) in value.items():
        assert got[i].kept == (not failed and not any(ms[m] > cut[lang, m] for m in ms if (lang, m) in cut)), i
    assert {r.kept for r in got.values()} == {True, False}


def test_binomial_tail_is_exact(spark):
    from fractions import Fraction
    from math import comb

    cases = [(0, 50), (3, 400), (12, 2000), (0, 5), (70, 9000), (1, 1)]
    df = spark.createDataFrame(cases, "k long, n long")
    got = [r[0] for r in df.select(quality.binomial_tail(F.col("k"), F.col("n"), 0.01)).collect()]
    p = Fraction(1, 100)
    for (k, n), g in zip(cases, got, strict=True):
        want = float(sum(comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(k + 1)))
        if k < n * 0.01:
            assert abs(g - want) <= 1e-8 * want


def test_certified_cutoffs_keep_their_promise(spark):
    """Good documents with a known rate above each cutoff: the strictest cutoff that the bound allows is chosen."""
    rows = [("en", 0.0 if i % 1000 else 0.25, 0.0, 0.0, 5.0, -5.0) for i in range(5000)] + [("xx", 0.0, 0.0, 0.0, 5.0, -5.0)] * 20
    df = spark.createDataFrame(rows, "lang string, symbol_rate double, duplicate_line_rate double, repeat_word_rate double, mean_word_high double, mean_word_low double")
    cut = {(r.lang, r.measure): (r.cutoff, r.n_rejected) for r in quality.certified(df).collect()}
    assert cut["en", "symbol_rate"] == (0.01, 5) and not any(k[0] == "xx" for k in cut)
    assert not quality.certified(df.limit(0)).collect()


# --- packing and token counts


@pytest.mark.parametrize("which", ["medium", "awkward"])
def test_packing_round_trip(spark, medium, awkward, which):
    from tokenizers import Tokenizer

    docs = (documents(spark, medium) if which == "medium" else awkward).select("doc_id", "text")
    got = packing.pack(docs, ids=True).collect()
    tok = Tokenizer.from_file(packing.vocabulary())
    want = Counter()
    for r in docs.collect():
        ids = tok.encode(r.text or "", add_special_tokens=False).ids + [1]
        at = 0
        for k in packing.pieces(len(ids)):
            part = ids[at : at + k]
            want[r.doc_id, at, k, zlib.crc32(np.array(part, "<u4").tobytes()), len(ids), tuple(part)] += 1
            at += k
    assert Counter((r.doc_id, r.start, r.length, r.ids_crc32, r.doc_tokens, tuple(r.ids)) for r in got) == want
    assert sorted(r.sequence_id for r in got) == list(range(len(got)))
    assert [r.length for r in sorted(got, key=lambda r: r.sequence_id)] == sorted((r.length for r in got), reverse=True)
    assert all(r.offset == 0 and r.length & (r.length - 1) == 0 and r.length <= 2048 for r in got)
    assert packing.pack(empty(docs)).count() == 0


@pytest.mark.parametrize("which", ["medium", "awkward"])
def test_token_counts(spark, medium, awkward, which):
    from tokenizers import Tokenizer

    docs = (documents(spark, medium) if which == "medium" else awkward).select("doc_id", "text")
    tok = Tokenizer.from_file(packing.vocabulary())
    want = Counter((r.doc_id, len(tok.encode(r.text or "", add_special_tokens=False).ids)) for r in docs.collect())
    for block in (1 << 16, 97):
        assert Counter(map(tuple, token_scan.token_counts(docs, packing.vocabulary(), block=block).collect())) == want
    assert token_scan.token_counts(empty(docs), packing.vocabulary()).count() == 0
    if which == "awkward":
        named = docs.withColumn("doc_id", F.concat(F.lit("n"), "doc_id"))
        got = token_scan.token_counts(named, packing.vocabulary(), block=97)
        assert Counter(map(tuple, got.collect())) == Counter({(d if d is None else f"n{d}", n): c for (d, n), c in want.items()})


def test_separator_scan_of_files(spark, tmp_path):
    rng = np.random.default_rng(5)
    want = {}
    for f in range(4):
        ids = rng.integers(0, 9, (0, 1, 5000, 333)[f]).astype("<u2")
        (tmp_path / f"f{f}.bin").write_bytes(ids.tobytes())
        n, k = 0, 0
        for x in ids.tolist():
            if x == 7:
                want[f, k, True] = n
                n, k = 0, k + 1
            else:
                n += 1
        if n:
            want[f, k, False] = n
    for block in (3, 64, 1 << 16):
        rows = token_scan.document_lengths(token_scan.read_token_files(spark, str(tmp_path), block=block), end=7, group=8).collect()
        assert {(int(re.search(r"f(\d)\.bin", r.file)[1]), r.number, r.ended): r.n_tokens for r in rows} == want


# --- search


def brute_topk(v, q, k=10):
    out = []
    for i, x in q:
        s = sorted((-int(np.dot(x, y)), j) for j, y in v if j != i and len(y) == len(x))
        out += [(i, r + 1, j, -n) for r, (n, j) in enumerate(s[:k])]
    return out


def test_topk(spark, medium):
    rows = spark.read.parquet(f"{medium}/embeddings.parquet").collect()
    v = [(r.vec_id, np.floor(1024 * np.array(r.embedding, float)).astype(np.int64)) for r in rows]
    want = brute_topk(v, [x for x in v if x[0] % 100 == 0])
    assert sorted(map(tuple, QUERIES["op8_topk"](spark, medium).collect())) == sorted(want)


def test_topk_of_large_components(spark):
    """Every finite vector takes part; scores beyond 2^53 are exact, beyond a long the nearest long."""
    rows = [(0, [1.0, 2.0**-10]), (100, [2.0**31, 3.0]), (1, [2.0**41, 5.0]), (2, [2.0**31 + 1, -7.0]), (3, [1e300, 1.0]), (4, [-1e300, 1.0]), (5, [0.0, 0.0])]
    whole = {i: [int(x * 1024) if abs(x) < 2**43 else int(x) * 1024 for x in v] for i, v in rows}
    vectors = topk.whole_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>"))
    got = {(r.query_id, r.vec_id): r.score for r in topk.top_k(vectors, vectors.where("vec_id % 100 = 0")).collect()}
    clip = lambda n: max(-(2**63), min(2**63 - 1, n))
    assert got == {(q, i): clip(sum(a * b for a, b in zip(whole[q], v, strict=True))) for q in (0, 100) for i, v in whole.items() if i != q}


def test_topk_reads_few_exact_vectors(spark, medium):
    """Bounds hold, and hold enough: few candidates are left for exact vectors."""
    rng = np.random.default_rng(6)
    q, v = rng.integers(-1024, 1024, (20, 32)).astype(float), rng.integers(-1024, 1024, (3000, 32)).astype(float)
    step = np.abs(v).max(1) / 127
    cells = np.rint(v / step[:, None]).astype(np.int8)
    middle, slack = topk.bounds(q, cells, step)
    assert (np.abs(q @ v.T - middle) <= slack).all()
    i, c, low, up = topk.survivors(np.arange(20) + 10_000, q, np.arange(3000), cells, step, 10, np.full(20, -np.inf))
    best = np.argsort(-(q @ v.T), axis=1)[:, :10]
    assert all(set(best[j]) <= set(c[i == j]) for j in range(20)) and len(i) < 20 * 100


def test_topk_awkward(spark):
    rng = np.random.default_rng(2)
    rows = [(i, [float(x) for x in rng.integers(-3, 3, 4)]) for i in range(300)] + [(1000 + i, [1.0, 2.0, -1.0, 0.5]) for i in range(60)]
    v = [(i, np.floor(1024 * np.array(x)).astype(np.int64)) for i, x in rows]
    want = brute_topk(v, [x for x in v if x[0] % 25 == 0])
    more = [(5000, None), (5025, [1.0, None, 2.0, 3.0]), (5050, [float("nan"), 1.0, 1.0, 1.0]), (None, [1.0] * 4), (5075, [float("inf")] * 4), (5100, [])]
    df = spark.createDataFrame(rows + rows[:40] + more, "vec_id long, embedding array<float>").repartition(3)
    vectors = topk.whole_vectors(df)
    for block, bits in ((2048, 8), (5, 3)):
        assert sorted(map(tuple, topk.top_k(vectors, vectors.where("vec_id % 25 = 0 and size(v) > 0"), block=block, bits=bits).collect())) == sorted(want)
    assert topk.top_k(vectors.limit(0), vectors.limit(0)).count() == 0


# --- suffix dedup


def brute_bytes(docs, length=100):
    seen, out = set(), {}
    for d, t in sorted(docs, key=lambda x: (x[0] is None, x[0] or 0)):
        b = (t or "").encode()
        gone = np.zeros(len(b), bool)
        for p in range(len(b) - length + 1):
            s = b[p : p + length]
            if s in seen:
                gone[p : p + length] = True
            seen.add(s)
        edge = np.diff(np.concatenate([[0], gone.astype(int), [0]]))
        out[d, t] = (len(b), int(gone.sum()), int((edge == 1).sum()), hashlib.sha256(bytes(np.frombuffer(b, np.uint8)[~gone])).hexdigest())
    return out


@pytest.mark.parametrize("hot,bits", [(suffix_dedup.HOT, suffix_dedup.MAX_BITS), (1, 1 << 30), (20, 1 << 15)])
def test_suffix_dedup(spark, small, hot, bits):
    docs = documents(spark, small)
    want = brute_bytes({(r.doc_id, r.text) for r in docs.collect()})
    got = suffix_dedup.dedup_bytes(docs.withColumn("ignored", F.lit(1)), hot=hot, max_bits=bits).collect()
    text = {r.doc_id: r.text for r in docs.collect()}
    assert len(got) == len(want) and sum(r.n_removed for r in got) > 0
    for r in got:
        assert (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) == want[r.doc_id, text[r.doc_id]], r.doc_id


def test_suffix_dedup_awkward(spark, awkward):
    docs = awkward.where("not (doc_id <=> 6 and text like 'another%')")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    want = brute_bytes(set(rows))
    got = suffix_dedup.dedup_bytes(docs, with_kept=True).collect()
    assert Counter((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got) == Counter((d, *want[d, t]) for d, t in rows)
    assert suffix_dedup.dedup_bytes(empty(awkward)).count() == 0


def test_removal_unites_touching_spans():
    assert suffix_dedup.unite([(5, 9), (0, 3), (3, 4), (8, 12)]) == [[0, 4], [5, 12]]
