"""Quality rules with risk-controlled thresholds. DataFrame functions only.

A candidate rule is a cutoff on one measure of a text. Of the labelled documents of a
stratum (a language) that passed the base rule, those labelled good are draws from the
good documents; the rule falsely rejects some. A cutoff is certified in a stratum if the
hypothesis "its false-rejection rate there is above ``alpha``" is refuted by the exact
binomial tail at ``delta`` over the number of candidates and strata (Bonferroni): with
probability 1 - delta every certified cutoff keeps its promise. For each measure and
stratum the strictest certified cutoff is used, with alpha split evenly over measures so
that the rules together stay within it. Strata without enough labels certify nothing and
reject nothing beyond the base rule.

Defined cases: null and empty texts have no words and fail the base rule; null lang is a
stratum of its own; repeated rows are separate; labels without a document or with a null
count nothing; without labels no cutoff is certified; other columns are ignored by
``verdicts``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from provenjoin.llm.common import WORD, materialise

ALPHA, DELTA = 0.05, 0.05

#: Candidate cutoffs per measure; a text above (or, for mean_word_low, below) one is rejected.
CANDIDATES = {
    "symbol_rate": (0.01, 0.02, 0.05, 0.1, 0.2, 0.3, 0.5),
    "duplicate_line_rate": (0.05, 0.1, 0.2, 0.3, 0.4, 0.5, 0.6),
    "repeat_word_rate": (0.05, 0.1, 0.15, 0.2, 0.3, 0.4),
    "mean_word_high": (6.0, 7.0, 8.0, 9.0, 10.0, 12.0, 15.0),
    "mean_word_low": (2.0, 2.5, 3.0, 3.5, 4.0),
}


def measured(docs: DataFrame, *carry: str) -> DataFrame:
    """``carry``, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of every whole text, row by row."""
    text = F.coalesce("text", F.lit(""))
    df = docs.select(*carry, text.alias("_t"), F.explode(F.array(F.regexp_extract_all(text, F.lit(WORD), 0))).alias("_w"))
    n = F.size("_w")
    window = F.transform(F.sequence(F.lit(0), n - 3), lambda i: F.struct(F.xxhash64(F.get("_w", i), F.lit(" "), F.get("_w", i + 1), F.lit(" "), F.get("_w", i + 2)).alias("h"), i.alias("i")))
    df = df.select(*carry, "_t", "_w", F.explode(F.array(F.when(n >= 4, F.array_sort(window)).otherwise(F.array().cast("array<struct<h:bigint,i:int>>")))).alias("_o"))
    last = F.size("_o") - 1
    h = lambda k: F.get("_o", k)["h"]
    again = F.filter(F.sequence(F.lit(0), last), lambda k: (h(k) == h(k - 1)) | (h(k) == h(k + 1)))
    at = F.array_sort(F.transform(again, lambda k: F.get("_o", k)["i"]))
    # words covered by windows of three that start at the sorted places
    covered = F.aggregate(at, F.struct(F.lit(-3).alias("p"), F.lit(0).alias("n")), lambda a, p: F.struct(p.alias("p"), (a["n"] + F.least(F.lit(3), p - a["p"])).alias("n")))["n"]
    lines = F.filter(F.split("_t", "\n", -1), lambda x: F.regexp_like(x, F.lit(WORD)))
    return df.select(
        *carry,
        n.cast("long").alias("n_words"),
        F.length(F.regexp_replace("_t", r"[\x20\x09-\x0D]+", "")).cast("long").alias("word_chars"),
        (F.length("_t") - F.length(F.regexp_replace("_t", r"[#*$%&|<>]+", ""))).cast("long").alias("n_symbols"),
        (F.size(lines) - F.size(F.array_distinct(lines))).cast("long").alias("n_dup_lines"),
        F.when(last >= 1, covered).otherwise(0).cast("long").alias("n_repeat_words"),
        F.size(lines).cast("long").alias("_lines"),
    )


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def rates(df: DataFrame) -> DataFrame:
    """Adds the candidate measures, turned so that larger is worse."""
    n = F.greatest(F.col("n_words"), F.lit(1))
    mean = F.col("word_chars") / n
    return df.withColumns({"symbol_rate": F.col("n_symbols") / F.greatest(F.col("word_chars"), F.lit(1)), "duplicate_line_rate": F.col("n_dup_lines") / F.greatest(F.col("_lines"), F.lit(1)), "repeat_word_rate": F.col("n_repeat_words") / n, "mean_word_high": mean, "mean_word_low": -mean})


def log_gamma(x: Column) -> Column:
    """ln gamma(x) for x >= 1: Stirling's series after a shift by 8; exact to 1e-11."""
    z = x + 8
    shift = sum((F.log(x + i) for i in range(1, 8)), F.log(x))
    return (z - 0.5) * F.log(z) - z + 0.9189385332046727 + 1 / (12 * z) - 1 / (360 * z**3) + 1 / (1260 * z**5) - 1 / (1680 * z**7) - shift


def binomial_tail(k: Column, n: Column, p: float) -> Column:
    """P(X <= k) for X binomial(n, p) where k < n p. Terms fall from k down faster than a geometric series,
    so 60 standard deviations of them hold the sum to double precision whatever n is."""
    k, n = k.cast("double"), n.cast("double")
    top = log_gamma(n + 1) - log_gamma(k + 1) - log_gamma(n - k + 1) + k * F.log(F.lit(p)) + (n - k) * F.log(F.lit(1 - p))
    steps = F.sequence(F.lit(0).cast("long"), F.least(k, F.ceil(60 * F.sqrt(n * p * (1 - p)) + 60)).cast("long"))
    both = F.aggregate(steps, F.struct(F.lit(1.0).alias("t"), F.lit(0.0).alias("s")), lambda a, i: F.struct((a["t"] * (k - i) / (n - k + i + 1) * ((1 - p) / p)).alias("t"), (a["s"] + a["t"]).alias("s")))
    return F.exp(top) * both["s"]


def certified(labelled: DataFrame, alpha: float = ALPHA, delta: float = DELTA) -> DataFrame:
    """(lang, measure, cutoff, n_good, n_rejected, p_value): the strictest certified cutoff per stratum and measure.

    ``labelled``: lang and the measures of documents labelled good that the base rule keeps.
    Rows collapse to one counter per stratum and candidate before any shuffle.
    """
    each = alpha / len(CANDIDATES)
    rows = F.array(*[F.struct(F.lit(m).alias("measure"), (-F.lit(c) if m == "mean_word_low" else F.lit(c)).alias("cutoff"), (F.col(m) > (-c if m == "mean_word_low" else c)).cast("long").alias("hit")) for m, cs in CANDIDATES.items() for c in cs])
    counts = labelled.select("lang", F.explode(rows).alias("r")).groupBy("lang", "r.measure", "r.cutoff").agg(F.count(F.lit(1)).alias("n_good"), F.sum("r.hit").alias("n_rejected"))
    strata = counts.select("lang").distinct().agg(F.count(F.lit(1)).alias("_m"))
    fits = F.col("n_rejected") < each * F.col("n_good")
    tested = counts.crossJoin(F.broadcast(strata)).withColumn("p_value", F.when(fits, binomial_tail(F.when(fits, F.col("n_rejected")).otherwise(0), F.col("n_good"), each)).otherwise(1.0))
    passed = tested.where(F.col("p_value") <= delta / (F.lit(sum(map(len, CANDIDATES.values()))) * F.col("_m")))
    return passed.groupBy("lang", "measure").agg(F.min(F.struct("cutoff", "n_good", "n_rejected", "p_value")).alias("c")).select("lang", "measure", "c.*")


def verdicts(docs: DataFrame, labels: DataFrame, alpha: float = ALPHA, delta: float = DELTA) -> DataFrame:
    """Per document: doc_id, lang, the measures, base_failed, kept."""
    df = materialise(rates(measured(docs, "doc_id", "lang")).withColumn("base_failed", base_failed()), "quality")
    good = labels.where("quality = 1").select("doc_id").distinct()
    cut = certified(df.where("not base_failed").join(good, "doc_id", "left_semi"), alpha, delta)
    wide = cut.groupBy("lang").agg(*[F.min(F.when(F.col("measure") == m, F.col("cutoff"))).alias(f"_cut_{m}") for m in CANDIDATES]).withColumnRenamed("lang", "_lang")
    out = df.join(wide, F.col("lang").eqNullSafe(F.col("_lang")), "left")
    worse = [F.coalesce(F.col(m) > F.col(f"_cut_{m}"), F.lit(False)) for m in CANDIDATES]
    bad = worse[0]
    for w in worse[1:]:
        bad = bad | w
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & ~bad).alias("kept"))
