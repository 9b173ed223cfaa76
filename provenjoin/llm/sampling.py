"""A bounded, repeatable sample of labelled documents to fit a classifier on."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def labelled_sample(docs: DataFrame, labels: DataFrame, per_class: int, classes: int = 200) -> pd.DataFrame:
    """(label, text) of about ``per_class`` documents of each label, on the driver.

    ``labels`` (doc_id, label) without nulls. A hash of the id against the class's share decides, so
    only ids and texts of the sample move. The bound is per_class * classes documents; beyond so many
    labels each has fewer documents, and none is left out.
    """
    labels = labels.dropDuplicates(["doc_id", "label"])
    counts = labels.groupBy("label").agg(F.count(F.lit(1)).alias("n"))
    counts = counts.withColumn("_k", F.count(F.lit(1)).over(W.partitionBy()))
    # a class of one document keeps it; larger ones are thinned evenly
    share = F.least(F.lit(1.0), per_class * F.least(F.lit(1.0), classes / F.col("_k")) / F.col("n"))
    draw = F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(1 << 30)) < share * (1 << 30)
    ids = labels.join(F.broadcast(counts), "label").where(draw).select(F.col("doc_id").alias("_id"), "label")
    rows = docs.select("doc_id", "text").where("text is not null").join(F.broadcast(ids), F.col("doc_id") == F.col("_id"))
    return rows.select("doc_id", "label", "text").toPandas().sort_values(["doc_id", "label", "text"], kind="stable", ignore_index=True)[["label", "text"]]
