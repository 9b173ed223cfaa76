"""What worker processes keep from one operator to the next."""

import gc
import weakref

from pyspark.sql import functions as F

import corpus_pipeline as pipeline
from provenjoin.llm import common, langid, packing


def held_by_workers(spark) -> set[str]:
    """Names of the kinds of things that this session's Python workers keep, of as many as answer."""

    def look(batches):
        import time

        time.sleep(0.3)  # so that every worker gets a task
        for b in batches:
            yield b.iloc[:1].assign(held=",".join(sorted(k[0].__name__ for k in common._kept)))

    return {r.held for r in spark.range(32).repartition(32).mapInPandas(look, "id long, held string").collect()}


def test_no_stage_runs_beside_the_tokenizer_of_another(spark):
    """Spark gives the workers of one run's packing to the next run's first stage."""
    docs = spark.createDataFrame([(i, f"some words and {i} more of them", "en", "s") for i in range(64)], "doc_id long, text string, lang string, source string").repartition(32)
    for stage in (pipeline.language_id, pipeline.near_dedup):
        pipeline.pack_stage(spark, docs, "").count()
        assert "Encoder" in held_by_workers(spark)
        # more tasks than workers, so that each runs some
        for _ in range(3):
            stage(spark, docs, "").write.format("noop").mode("overwrite").save()
        assert held_by_workers(spark) == {""}


def test_one_thing_is_kept():
    class Thing:
        pass

    first = common.kept("a", Thing)
    assert common.kept("a", Thing) is first
    gone = weakref.ref(first)
    del first
    second = common.kept("b", Thing)
    gc.collect()
    assert gone() is None and common.kept("b", Thing) is second
    common.give_up()
    assert not common._kept


def test_pieces_of_a_wide_id_beside_a_null_one(spark):
    """An id of more than 53 bits keeps its value in a batch that has a null id."""
    docs = spark.createDataFrame([((1 << 62) + 1, "one two"), (None, "three"), (7, None)], "doc_id long, text string").coalesce(1)
    got = packing.pack(docs, ids=True).collect()
    assert {r.doc_id for r in got} == {(1 << 62) + 1, None, 7}
    assert [r.ids for r in got if r.doc_id == 7] == [[packing.END]]


def test_language_of_null_and_empty_texts(spark):
    docs = spark.createDataFrame([(1, "kula muna tiku"), (2, None), (3, ""), (4, "12 !")], "doc_id long, text string").coalesce(1)
    got = langid.identify(docs, docs.select("doc_id", F.lit("aa").alias("label"))).collect()
    assert {r.doc_id: (r._lang_pred, r._score) for r in got} == {1: ("aa", 1.0), **dict.fromkeys((2, 3, 4), (langid.UNKNOWN, 0.0))}
