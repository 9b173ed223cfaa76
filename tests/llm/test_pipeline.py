"""The pipeline's stages on small tables, each against what it must keep, and a run over all of them."""

import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline as pipeline
from provenjoin.llm import line_dedup, packing, simhash
from tests.llm.test_operators import brute_lines

CLASHES = ("_k", "_g", "_p", "_doc", "_found", "_lang_pred", "_score", "_n_removed", "_n_lines", "_n_runs")


@pytest.fixture(scope="module")
def docs(spark):
    """Two languages, exact copies, a shared passage, texts without a language, nulls, and names that operators use."""
    rng = np.random.default_rng(4)
    words = {"aa": [f"{a}{b}na" for a in ("ku", "mu", "ti", "la", "so") for b in ("la", "ri", "to", "ne")], "bb": [f"{a}{b}cht" for a in ("str", "gr", "sch", "w") for b in ("e", "o", "ie", "u", "au")]}
    passage = "\n".join(" ".join(rng.choice(words["aa"], 12)) for _ in range(5))
    rows = []
    for i in range(60):
        lang = "ab"[i % 2] * 2
        text = "\n".join(" ".join(rng.choice(words[lang], 15)) for _ in range(6))
        rows.append((i, text + ("\n" + passage if i % 20 == 0 else ""), lang, f"s{i % 3}"))
    rows += [(60, rows[3][1], "bb", "s0"), (61, rows[3][1] + "\nlast " + " ".join(rng.choice(words["bb"], 2)), "bb", "s1"), (62, "12 34 !!", "aa", "s0"), (63, None, None, None), (64, "", "bb", "s2"), (None, rows[5][1], "bb", None)]
    df = spark.createDataFrame([(*r, len(r[1]) if r[1] is not None else None) for r in rows], "doc_id long, text string, lang string, source string, n_chars long")
    return df.withColumns({c: F.lit(c) for c in CLASHES}).repartition(3)


def test_stages(spark, docs):
    kept = pipeline.language_id(spark, docs, "")
    ids = [r.doc_id for r in kept.collect()]
    assert kept.columns == docs.columns and set(range(60)) <= set(ids) and not {62, 63, 64} & set(ids)
    lines = pipeline.line_dedup_stage(spark, docs, "")
    assert lines.columns == docs.columns
    want = brute_lines({(r.doc_id, r.text) for r in docs.collect()}, line_dedup.MIN_WORDS)
    whole = {d: (w[3], w[0] == w[1] > 0) for (d, _), w in want.items()}
    got = {r.doc_id: r for r in lines.collect()}
    assert set(got) == {d for d, (_, gone) in whole.items() if not gone} and 60 not in got
    assert all(r.text == whole[d][0] and r.n_chars == (len(r.text) if r.text is not None else None) for d, r in got.items())
    mixed = pipeline.mix_stage(spark, docs, "")
    assert mixed.columns == docs.columns and max(Counter(r.doc_id for r in mixed.collect()).values()) <= 2
    near = pipeline.near_dedup(spark, docs, "")
    left = {r.doc_id for r in near.collect()}
    assert near.columns == docs.columns and not {60, 61, None} & left and set(range(60)) <= left
    assert simhash.drop_duplicates(docs).columns == docs.columns
    for stage in (pipeline.language_id, pipeline.line_dedup_stage, pipeline.near_dedup, pipeline.mix_stage):
        assert stage(spark, docs.limit(0), "").count() == 0


def test_run_gives_the_tokens_of_what_it_keeps(spark, docs, tmp_path):
    from tokenizers import Tokenizer

    docs.write.parquet(f"{tmp_path}/documents.parquet")
    got = pipeline.run(spark, str(tmp_path)).collect()
    tok = Tokenizer.from_file(packing.vocabulary())
    text = {r.doc_id: r.text for r in docs.collect()}
    assert got and all(zlib.crc32(np.array(r.ids, "<u4").tobytes()) == r.ids_crc32 and len(r.ids) == r.length for r in got)
    for r in got:
        if r.doc_id is not None and r.doc_id % 20 and r.start == 0 and r.length == r.doc_tokens:
            assert r.ids == [*tok.encode(text[r.doc_id], add_special_tokens=False).ids, packing.END]
    # of a copy with a line more, that line is left
    assert not {60, 62, 63, 64} & {r.doc_id for r in got}
