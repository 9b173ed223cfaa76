"""Exact top-k inner products with a vector-approximation file.

Vectors are integer. The approximation file is a table of its own: of every vector a step and
one byte a component, the nearest multiple of the step. A scan of that file alone bounds every
score from both sides: with the approximation m and half a step h, |q.v - q.m| <= h * sum|q|.
The k-th largest lower bound that a query meets is a floor under its k-th score, and only
candidates whose upper bound reaches it are kept. Exact vectors are then read by join, first of
the k candidates with the highest bounds; their k-th exact score is a better floor, and only
candidates whose bound still reaches that are read as well. Then the k-th result is certain.

Queries go out in blocks of ``BLOCK`` (a proven size: BLOCK times the dimensions), each block
meets all approximations, and ``LOT`` blocks are one job whose result is written before the
next, so neither plans nor broadcasts grow with the queries. Of equal vectors in one batch only
the k + 1 smallest ids are compared: no other can be among the k.

Defined cases: null vectors and vectors with a null or non-finite component take no part,
as query or as candidate; a score that no long holds is the nearest long; vectors of
different lengths never meet, and vectors without components have score 0; ties go to the
smaller vec_id; rows equal in id and vector are one candidate; of rows that repeat a query's id
the smallest vector asks, and none of them is its candidate; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from provenjoin.llm.common import discard, materialise

K, SCALE, BITS, BLOCK, LOT = 10, 1024, 8, 2048, 4
#: Doubles hold integers below this exactly; above it every double is an integer.
WHOLE = 2.0**53
LONG = 2**63


def whole_vectors(vectors: DataFrame, scale: int = SCALE) -> DataFrame:
    """(vec_id, v) with integer components, held as doubles, without vectors that take no part."""
    x = F.transform("embedding", lambda c: c.cast("double") * scale)
    fine = F.forall(x, lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) < float("inf")))
    whole = lambda c: F.when(F.abs(c) < WHOLE, F.floor(F.when(F.abs(c) < WHOLE, c).otherwise(0.0)).cast("double")).otherwise(c)
    return vectors.where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull()).where(fine).select(F.col("vec_id").cast("long").alias("vec_id"), F.transform(x, whole).alias("v"))


def approximations(vectors: DataFrame, bits: int = BITS) -> DataFrame:
    """The approximation file: vec_id, key (a hash of the exact vector), n, step, cells (a byte a component)."""
    most = 2 ** (bits - 1) - 1

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            steps, cells = [], []
            for v in b["v"]:
                v = np.asarray(v, float)
                step = max(float(np.abs(v).max(initial=0.0)) / most, 1e-300)
                steps.append(step)
                cells.append(np.rint(v / step).astype(np.int8).tobytes())
            yield b[["vec_id", "key"]].assign(n=b["v"].map(len), step=steps, cells=cells)

    return vectors.select("vec_id", F.xxhash64("v").alias("key"), "v").mapInPandas(scan, "vec_id long, key long, n int, step double, cells binary")


def bounds(q: np.ndarray, cells: np.ndarray, step: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(middle, slack) of the scores [query, candidate]: no exact score is further from the middle than the slack.
    The slack also covers rounding, of which the sums have less than their length times 2^-52 of their size."""
    reach = np.abs(q).sum(1)[:, None] * step[None, :]
    middle = (q @ cells.T.astype(float)) * step[None, :]
    return middle, reach * (0.5 + 1e-12 * 2**8 * max(1, q.shape[1]))


def survivors(q_ids: np.ndarray, q: np.ndarray, ids: np.ndarray, cells: np.ndarray, step: np.ndarray, k: int, floor: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(query, candidate, lower, upper) of what may be among the k best; raises ``floor``, the k-th lower bound of each query."""
    with np.errstate(over="ignore", invalid="ignore"):
        middle, slack = bounds(q, cells, step)
        low, up = middle - slack, middle + slack
    # beyond the range of doubles nothing is known
    low[~np.isfinite(low)], up[~np.isfinite(up)] = -np.inf, np.inf
    own = q_ids[:, None] == ids[None, :]
    low[own] = -np.inf
    if low.shape[1] >= k:
        np.maximum(floor, np.partition(low, low.shape[1] - k, axis=1)[:, low.shape[1] - k], out=floor)
    i, c = np.nonzero((up >= floor[:, None]) & ~own)
    return i, c, low[i, c], up[i, c]


def distinct_enough(ids: np.ndarray, same: np.ndarray, k: int) -> np.ndarray:
    """Rows without repeats of id and vector (``same``), and without those that have k + 1 equal vectors of smaller id."""
    order = np.lexsort((ids, same))
    first = np.append(True, (np.diff(ids[order]) != 0) | (np.diff(same[order]) != 0))[: len(order)]
    order = order[first]
    nth = pd.Series(order).groupby(same[order]).cumcount().to_numpy()
    return np.sort(order[nth <= k])


def exact(q: list, v: list) -> int:
    """The inner product as a long; products of large components are added as integers."""
    a, b = np.asarray(q, float), np.asarray(v, float)
    if np.abs(a) @ np.abs(b) < WHOLE:
        return int(a @ b)
    return max(-LONG, min(LONG - 1, sum(int(x) * int(y) for x, y in zip(a, b, strict=True))))


def scored(pairs: DataFrame) -> DataFrame:
    """(query_id, vec_id, score) of pairs with both exact vectors (q, v)."""

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield b[["query_id", "vec_id"]].assign(score=np.array([exact(q, v) for q, v in zip(b["q"], b["v"], strict=True)], np.int64))

    return pairs.select("query_id", "vec_id", "q", "v").mapInPandas(scan, "query_id long, vec_id long, score long")


def candidates(cells: DataFrame, queries: DataFrame, k: int, block: int, lot: int) -> DataFrame:
    """(query_id, vec_id, key, lower, upper) over all blocks of queries, written lot by lot."""
    sc, n_blocks = cells.sparkSession.sparkContext, max(1, -(-queries.count() // block))
    queries = queries.withColumn("_b", F.pmod(F.xxhash64("vec_id"), F.lit(n_blocks)))
    lots = []
    for at in range(0, n_blocks, lot):
        parts, held_all = None, []
        rows = queries.where(F.col("_b").between(at, at + lot - 1)).select("_b", "vec_id", "v").toPandas()
        for _, mine in rows.groupby("_b"):
            by_length = {n: (g["vec_id"].to_numpy(np.int64), np.array(g["v"].tolist(), float).reshape(len(g), n)) for n, g in mine.groupby(mine["v"].map(len))}
            held = sc.broadcast(by_length)
            held_all.append(held)

            def scan(batches: Iterator[pd.DataFrame], held=held) -> Iterator[pd.DataFrame]:
                floors = {n: np.full(len(x[0]), -np.inf) for n, x in held.value.items()}
                for b in batches:
                    for n, (q_ids, q) in held.value.items():
                        mine = b[b["n"] == n]
                        ids, key, step = mine["vec_id"].to_numpy(np.int64), mine["key"].to_numpy(np.int64), mine["step"].to_numpy(float)
                        few = distinct_enough(ids, key, k)
                        x = np.frombuffer(b"".join(mine["cells"]), np.int8).reshape(len(mine), n)
                        for lo in range(0, len(few), 4096):
                            f = few[lo : lo + 4096]
                            i, c, low, up = survivors(q_ids, q, ids[f], x[f], step[f], k, floors[n])
                            yield pd.DataFrame({"query_id": q_ids[i], "vec_id": ids[f[c]], "key": key[f[c]], "lower": low, "upper": up})

            part = cells.mapInPandas(scan, "query_id long, vec_id long, key long, lower double, upper double")
            parts = part if parts is None else parts.unionByName(part)
        if parts is None:
            continue
        kth = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("lower")))
        found = materialise(parts.distinct(), "candidates")
        floor = found.withColumn("_r", kth).where(F.col("_r") == k).select("query_id", F.col("lower").alias("floor"))
        kept = found.join(floor, "query_id", "left").where("floor is null or upper >= floor").drop("floor")
        lots.append(materialise(kept, "candidates"))
        discard(found)
        for held in held_all:
            held.destroy()
    out = lots[0] if lots else None
    for x in lots[1:]:
        out = out.unionByName(x)
    return out if out is not None else cells.sparkSession.createDataFrame([], "query_id long, vec_id long, key long, lower double, upper double")


def top_k(vectors: DataFrame, queries: DataFrame, k: int = K, block: int = BLOCK, bits: int = BITS, lot: int = LOT) -> DataFrame:
    """(query_id, rank, vec_id, score). Both tables: vec_id and integer v (``whole_vectors``)."""
    vectors, queries = materialise(vectors, "vectors"), materialise(queries.groupBy("vec_id").agg(F.min("v").alias("v")), "queries")
    found = candidates(materialise(approximations(vectors, bits), "approximations"), queries, k, block, lot)
    by_bound = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("upper"), "vec_id"))
    found = materialise(found.withColumn("_r", by_bound), "candidates")
    asks = queries.select(F.col("vec_id").alias("query_id"), F.col("v").alias("q"))
    whole = vectors.select("vec_id", F.xxhash64("v").alias("key"), "v").distinct()
    read = lambda x: scored(x.join(whole, ["vec_id", "key"]).join(asks, "query_id"))
    first = materialise(read(found.where(F.col("_r") <= k)), "first-scores")
    floor = first.groupBy("query_id").agg(F.count(F.lit(1)).alias("n"), F.min("score").alias("floor"))
    # bounds are doubles: a score beyond their precision is compared as one
    rest = found.where(F.col("_r") > k).join(floor, "query_id").where((F.col("n") < k) | (F.col("upper") >= F.col("floor").cast("double")))
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return first.unionByName(read(rest)).distinct().withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
