"""Seals of logs that only grow, kept up to date by a stream.

The state of a log is the frontier of its Merkle tree: on every level the digests of complete
subtrees whose parent is not complete yet, fewer than the fan-out each. Appending a row
touches one digest a level on average less than twice, and the root follows from the
frontier alone, so state is bounded by fan-out times height whatever the log's length.
The root is the one that ``seal_relation`` gives the same rows in the same order.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provenjoin.functions import canon
from provenjoin.owner.trees import FANOUT, height

OUT = "log string, n long, root string, n_late long"
STATE = "n long, last long, n_late long, levels array<array<string>>"


def node(children: list[str], how: str) -> str:
    return hashlib.new(how, ("N:" + "".join(children)).encode()).hexdigest()


def appended(levels: list[list[str]], leaf: str, fanout: int, how: str) -> None:
    """Adds a leaf; a level that is full gives one node to the level above."""
    k, digest = 0, leaf
    while True:
        if k == len(levels):
            levels.append([])
        levels[k].append(digest)
        if len(levels[k]) < fanout:
            return
        digest, levels[k] = node(levels[k], how), []
        k += 1


def root_of(levels: list[list[str]], n: int, fanout: int, how: str) -> str:
    if n == 0:
        return canon.empty_root(how)
    carry: str | None = None
    for k in range(height(n, fanout)):
        kids = [*(levels[k] if k < len(levels) else []), *([carry] if carry else [])]
        carry = node(kids, how) if kids else None
    top = height(n, fanout)
    return carry or levels[top][0]


def seal_logs(df: DataFrame, log: str, order: str, fanout: int = FANOUT, how: str = "sha256") -> DataFrame:
    """(log, n, root, n_late) of every log that a micro-batch added to; for update mode. Within a batch rows are
    appended in rising ``order`` (an integer); rows at or below what was appended before are late and left out,
    counted in n_late. All columns of ``df`` are sealed."""
    row = F.struct(*[F.col(f"`{c}`") for c in df.columns])
    rows = df.select(row.alias("row"))
    digest = canon.digest(canon.canon("row", rows.schema["row"].dataType), how)
    rows = rows.select(F.col(f"row.`{log}`").cast("string").alias("log"), F.col(f"row.`{order}`").cast("long").alias("o"), digest.alias("d"))

    def add(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, last, late, levels = state.get if state.exists else (0, None, 0, [])
        levels = [list(x) for x in levels]
        batch = pd.concat(list(parts)).sort_values(["o", "d"])
        for o, d in zip(batch["o"].tolist(), batch["d"], strict=True):
            if last is not None and o <= last:
                late += 1
                continue
            n, last = n + 1, o
            appended(levels, hashlib.new(how, f"L:{d}:{n}".encode()).hexdigest(), fanout, how)
        state.update((n, last, late, levels))
        yield pd.DataFrame({"log": [key[0]], "n": [n], "root": [root_of(levels, n, fanout, how)], "n_late": [late]})

    return rows.groupBy("log").applyInPandasWithState(add, OUT, STATE, "update", "NoTimeout")
