"""Mixing sources to target weights by weighted fair queueing. DataFrame functions only.

Every source is a queue of its documents in a pseudo-random order, read once per pass.
A document's virtual finish time is the words its source has sent up to its end,
divided by the source's target: its weight in the queue. Because the targets add
up to the budget, the words served up to virtual time t are t times the budget, so
the global cut at the budget is the cut at virtual time 1; the sorted stream needs
a range sort, the cut none.

Defined cases: null text has size 0 and is never taken; null source is a source of
its own, the last; rows that repeat are separate documents; an empty table gives an
empty mix; other columns are carried by ``mixed`` and ignored by ``shares``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from provenjoin.llm.common import hex_order, materialise, n_words, prefix_sum

WEIGHTS = (3, 1, 2)
SHARE = 1.5
PASSES = 2


def targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, passes: int = PASSES) -> DataFrame:
    """(_s, source_size, target) per source: proportional to weight, at most ``passes`` times the source.

    With sources sorted by cap over weight, the capped ones are a prefix; the common level of the rest
    follows from two running sums, which is where repeated resharing ends. One row per source.
    """
    per = sizes.groupBy("_s").agg(F.sum("_words").alias("source_size"))
    rank = F.row_number().over(W.orderBy("_s")) - 1
    per = per.select("*", F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (F.pmod(rank, F.lit(len(weights))) + 1).cast("int")).alias("_w"))
    per = per.select("*", (passes * F.col("source_size") / F.col("_w")).alias("_r"))
    up, everything = W.orderBy("_r", "_s").rowsBetween(W.unboundedPreceding, -1), W.orderBy("_r", "_s").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    per = per.select("*", F.coalesce(F.sum("source_size").over(up), F.lit(0)).alias("_c"), (F.sum("_w").over(everything) - F.coalesce(F.sum("_w").over(up), F.lit(0.0))).alias("_left"), F.sum("source_size").over(everything).alias("_all"))
    per = per.select("*", ((share * F.col("_all") - passes * F.col("_c")) / F.col("_left")).alias("_level"))
    level = F.min(F.when(F.col("_level") <= F.col("_r"), F.struct(F.col("_r"), F.col("_level")))).over(W.partitionBy())["_level"]
    return per.select("_s", "source_size", F.least(passes * F.col("source_size").cast("double"), F.coalesce(level, F.lit(0.0)) * F.col("_w")).alias("target"))


def queued(docs: DataFrame, key: Column, ties: list[str], seed: int = 0, **how) -> DataFrame:
    """``docs`` (``ties``, source, size) with source_size, target and _before: the words that the document's source sends
    before it in each pass. Every pass has the same shuffled order, by a hash of ``key``.

    Rows equal in all of that are gathered before they are ordered and dealt out again behind, so an id that repeats
    very often is one row where rows of one place in the order meet in a task."""
    docs = docs.withColumn("_s", F.when(F.col("source").isNull(), "1").otherwise(F.concat(F.lit("0"), "source")))
    docs = docs.withColumn("_o", hex_order(F.lit(seed), key))
    once = docs.groupBy("_s", "_o", *ties).agg(F.count(F.lit(1)).alias("_copies"))
    once = materialise(once.withColumn("_words", F.col("size") * F.col("_copies")), "mix-queue")
    out = prefix_sum(once, ["_s"], "_o", ties, "_words", "_before", once.count()).join(targets(once, **how), "_s")
    out = out.withColumn("_copy", F.explode(F.sequence(F.lit(0).cast("long"), F.col("_copies") - 1)))
    return out.withColumn("_before", F.col("_before") + F.col("_copy") * F.col("size"))


def served(p: int) -> Column:
    """Words of a document's copy in pass ``p`` that are sent before virtual time 1."""
    start = F.col("_before") + p * F.col("source_size")
    return F.least(F.col("size"), F.greatest(F.lit(0).cast("long"), F.floor(F.col("target") + F.lit(1e-6) - start).cast("long")))


def shares(docs: DataFrame, passes: int = PASSES, **how) -> DataFrame:
    """Per document: doc_id, size, source_size, target, taken. A copy that the cut falls into is taken up to the cut,
    so every source misses its target by less than a word."""
    sized = docs.select("doc_id", "source", n_words(F.col("text")).alias("size"))
    taken = sum((served(p) for p in range(1, passes)), served(0))
    return queued(sized, F.col("doc_id"), ["doc_id", "size"], passes=passes, **how).select("doc_id", "size", "source_size", "target", taken.alias("taken"))


def mixed(docs: DataFrame, passes: int = PASSES, ordered: bool = True, **how) -> DataFrame:
    """The mix itself: rows of ``docs`` in order of virtual finish time, a row for each time a document is taken.
    A copy that the cut falls into stays, whole, if at least half of it is served. Only narrow rows are queued;
    a text moves once to meet its place in the queue and once to be sorted."""
    cols = [F.col(f"`{c}`") for c in docs.columns]
    keyed = docs.select(F.struct(*cols).alias("_doc"), F.xxhash64(*cols).alias("_h"), F.xxhash64(F.reverse(F.coalesce("text", F.lit(""))), "doc_id").alias("_g"))
    sized = keyed.select("_h", "_g", F.col("_doc.doc_id").alias("doc_id"), F.col("_doc.source").alias("source"), n_words(F.col("_doc.text")).alias("size"))
    # rows without an id are spread by what they hold
    key = F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("row "), F.col("_h")))
    copies = queued(sized, key, ["doc_id", "_h", "_g", "size"], passes=passes, **how).where("size > 0 and target > 0").select("_h", "_g", "doc_id", F.explode(F.array(*[F.when(2 * served(p) >= F.col("size"), (F.col("_before") + p * F.col("source_size") + F.col("size")) / F.col("target")) for p in range(passes)])).alias("_finish"))
    out = keyed.dropDuplicates(["_h", "_g"]).join(copies.where("_finish is not null"), ["_h", "_g"])
    if ordered:
        out = out.repartitionByRange("_finish", "doc_id").sortWithinPartitions("_finish", "doc_id")
    return out.select("_doc.*")
