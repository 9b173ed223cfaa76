"""Line dedup: later copies of repeated runs of lines are deleted. DataFrame functions only.

A document is its sequence of non-blank lines, each named by a 128-bit digest. Prefix
doubling names every run of 1, 2, 4, ... lines from the names of its two halves, and a
run of any other length by the two doubled names that overlap inside it. Equal names
are the suffixes that share that prefix: an interval of the suffix array whose longest
common prefix is at least that long.

A line goes if it lies in a run of at least ``min_words`` words that also starts at an
earlier place: in an earlier document (smaller doc_id, null last) or above in the same
one. It is enough to look up, for every line, the shortest such run that starts there
and the shortest that ends there: any longer repeated run is a union of those, so
maximal runs come out whole, and doubling stops at ``min_words`` lines. That makes one
shuffle of two narrow rows a line, where a round for every doubling would make one each.

Defined cases: null and empty texts have no lines and stay as they are; a blank line is
no part of a run and stays; lines compare without white space at their ends; rows with
equal doc_id and text are one document and get the same result; other columns are kept.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from provenjoin.llm.common import WORD, materialise, unused

MIN_WORDS = 10


def _name(*parts: Column) -> Column:
    return F.unhex(F.md5(F.concat(*parts)))


def _lines(text: Column) -> Column:
    """Non-blank lines as (line number from 0, words, digest)."""
    every = F.transform(F.split(text, "\n", -1), lambda x, i: F.struct(i.alias("at"), F.regexp_count(x, F.lit(WORD)).alias("words"), _name(F.btrim(x, F.lit(" \t\r\x0b\x0c")).cast("binary")).alias("id")))
    return F.filter(every, lambda x: x["words"] > 0)


def runs(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """(_d, _h, name, first, last): the shortest qualifying runs, by place among a document's non-blank lines."""
    depth = max(1, min_words.bit_length())
    df = docs.select("_d", "_h", F.explode(F.array(_lines(F.col("text")))).alias("ls")).where(F.size("ls") > 0)
    # names[j][p]: the run of 2^j lines from p
    names = F.explode(F.array(F.array(F.transform("ls", lambda x: x["id"])))).alias("names")
    df = df.select("_d", "_h", F.transform("ls", lambda x: x["words"]).alias("ws"), names)
    for j in range(1, depth):
        half = 1 << (j - 1)
        doubled = lambda last, half=half: F.transform(F.sequence(F.lit(0), F.size(last) - half - 1), lambda p: _name(F.get(last, p), F.get(last, p + half)))
        last = F.element_at("names", -1)
        df = df.withColumn("names", F.concat("names", F.array(F.when(F.size(last) > half, doubled(last)).otherwise(F.array().cast("array<binary>")))))

    def named(p: Column, n: Column) -> Column:
        j = F.floor(F.log2(n.cast("double")) + 1e-9).cast("int")
        row = F.get(F.col("names"), j)
        return F.concat(F.get(row, p), F.get(row, p + n - F.pow(F.lit(2), j).cast("int")))

    n = F.size("ws")
    reach = F.lit(min_words)
    words = lambda p, k: F.aggregate(F.slice("ws", p + 1, k), F.lit(0), lambda a, x: a + x)
    # smallest k with enough words, going down from p and going up from p
    down = lambda p: F.array_min(F.filter(F.sequence(F.lit(1), F.least(reach, n - p)), lambda k: words(p, k) >= min_words))
    upward = lambda p: F.array_min(F.filter(F.sequence(F.lit(1), F.least(reach, p + 1)), lambda k: words(p + 1 - k, k) >= min_words))
    whole = lambda p: F.get("ws", p) >= min_words
    at = F.sequence(F.lit(0), n - 1)
    spans = F.transform(at, lambda p: F.when(whole(p), F.array(F.struct(p.alias("first"), F.lit(1).alias("k")))).otherwise(F.array(F.struct(p.alias("first"), down(p).alias("k")), F.struct((p + 1 - upward(p)).alias("first"), upward(p).alias("k")))))
    spans = F.array_distinct(F.filter(F.flatten(spans), lambda s: s["k"].isNotNull()))
    df = df.select("_d", "_h", "names", F.explode(spans).alias("s"))
    return df.select("_d", "_h", named(F.col("s.first"), F.col("s.k")).alias("name"), F.col("s.k").alias("k"), F.col("s.first").alias("first"))


def dedup_lines(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """``docs`` with its columns, ``text`` without the deleted lines, and _n_lines, _n_removed, _n_runs (maximal deleted
    runs), with further underscores while ``docs`` has such a column."""
    cols = docs.columns
    keyed = docs.select(F.struct(*[F.col(f"`{c}`") for c in cols]).alias("_doc"), F.col("doc_id").alias("_d"), F.xxhash64("text").alias("_h"), F.col("text"))
    found = materialise(runs(keyed, min_words), "line-runs")
    place = F.struct(F.col("_d").isNull().alias("z"), F.col("_d").alias("d"), F.col("_h").alias("h"), F.col("first").alias("p"))
    firsts = found.groupBy("name", "k").agg(F.min(place).alias("_first"), F.max(place).alias("_last")).where("_first < _last")
    later = found.join(firsts.select("name", "k", "_first"), ["name", "k"]).where(place != F.col("_first"))
    gone = later.groupBy("_d", "_h").agg(F.collect_set(F.struct("first", "k")).alias("_spans"))
    out = keyed.join(gone, keyed["_d"].eqNullSafe(gone["_d"]) & (keyed["_h"] == gone["_h"]), "left").select("_doc", "_spans")
    spans = F.coalesce("_spans", F.array().cast(gone.schema["_spans"].dataType))
    removed = F.array_sort(F.array_distinct(F.flatten(F.transform(spans, lambda s: F.sequence(s["first"], s["first"] + s["k"] - 1)))))
    # removed: places among non-blank lines; _every: each line with its place, null if blank
    out = out.select("_doc", removed.alias("_removed"), F.explode(F.array(F.split(F.col("_doc.text"), "\n", -1))).alias("_every"))
    hit = F.size("_removed") > 0
    out = out.withColumn("_full", F.filter(F.transform("_every", lambda x, i: F.when(F.regexp_count(x, F.lit(WORD)) > 0, i)), lambda i: i.isNotNull()))
    out = out.withColumn("_at", F.when(hit, F.transform("_removed", lambda p: F.get("_full", p))).otherwise(F.array().cast("array<int>")))
    text = F.when(hit, F.array_join(F.filter(F.transform("_every", lambda x, i: F.when(~F.array_contains("_at", i), x)), lambda x: x.isNotNull()), "\n")).otherwise(F.col("_doc.text"))
    n_runs = F.aggregate("_removed", F.struct(F.lit(-2).alias("p"), F.lit(0).alias("n")), lambda a, p: F.struct(p.alias("p"), (a["n"] + F.when(p > a["p"] + 1, 1).otherwise(0)).alias("n")))["n"]
    kept = [text.alias(c) if c == "text" else F.col(f"_doc.`{c}`") for c in cols]
    return out.select(*kept, F.coalesce(F.size("_full"), F.lit(0)).cast("long").alias(unused(cols, "_n_lines")), F.size("_removed").cast("long").alias(unused(cols, "_n_removed")), n_runs.cast("long").alias(unused(cols, "_n_runs")))
