"""Connected components of a link table by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provenjoin.llm.common import discard, materialise


def connected_components(links: DataFrame, u: str = "u", v: str = "v") -> DataFrame:
    """(node, root) for every node of a link; root is the smallest node of its component.

    Each round points all larger neighbours of a node at its smallest neighbour, then
    all smaller ones. Both are a map-side combined minimum and a join that adaptive
    execution can split, so a node with very many links is no hot task. The table is
    written to the shared folder every round and shrinks towards one link per node;
    the driver sees two numbers a round.
    """
    pair = lambda df, a, b: df.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u != v").distinct()
    now, seen = materialise(pair(links, u, v), "links"), None
    while True:
        both = now.select("u", "v").unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        wide = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        low = wide.groupBy("u").agg(F.min("v").alias("m"))
        near = wide.join(low, "u")
        near = near.select("u", F.col("m").alias("v")).unionByName(near.select(F.col("v").alias("u"), F.col("m").alias("v")))
        after = materialise(pair(near, "u", "v"), "links")
        mark = after.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        discard(now)
        now = after
        if mark == seen:
            return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
        seen = mark
