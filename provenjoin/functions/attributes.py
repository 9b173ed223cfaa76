"""Shape and digests of a Merkle tree over a row's attributes."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from provenjoin.functions import canon


def middle(a: int, z: int) -> int:
    half = 1
    while half * 2 < z - a:
        half *= 2
    return a + half


def subtree(a: int, z: int, at, how: str, known: dict[tuple[int, int], Column] | None = None) -> Column:
    """Digest of attributes a .. z - 1; ``at(i)`` is the canonical text of one, ``known`` gives hidden subtrees."""
    if known and (a, z) in known:
        return known[a, z]
    if z - a == 1:
        return canon.digest(F.concat(F.lit("A:"), at(a)), how)
    m = middle(a, z)
    return canon.digest(F.concat(F.lit("M:"), subtree(a, m, at, how, known), F.lit(":"), subtree(m, z, at, how, known)), how)


def hidden_parts(n: int, kept: set[int]) -> list[tuple[int, int]]:
    def parts(a: int, z: int) -> list[tuple[int, int]]:
        if not kept & set(range(a, z)):
            return [(a, z)]
        if z - a == 1:
            return []
        m = middle(a, z)
        return parts(a, m) + parts(m, z)

    return parts(0, n)
