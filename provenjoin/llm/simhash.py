"""SimHash near-dedup with bit-sliced comparison.

A fingerprint is the majority bit vector of a text's shingle hashes. Distinct
fingerprints are cut into blocks of bits; two that differ in at most ``radius`` bits
agree on at least blocks - radius of them, so every such choice of blocks is a bucket
key and no link is lost. Inside buckets the comparison is bit-sliced: members are
transposed to bit planes (a plane holds one bit of every member), and the distances
from each member to all are carry-save counters that 64 plane additions update; a
member's row of the block is abandoned once all its other members exceed the radius, which
for unrelated members is after the first planes.
A large bucket is cut into blocks of members and every pair of its blocks is one unit,
so no task holds a whole bucket. A unit returns a spanning forest of its links, not
its pairs; components of the forests are the components of the links.

Defined cases: null, empty and word-less texts have fingerprint zero and link like any
other; repeated rows share a component; null doc_id counts only if a component has no
other; other columns are ignored by ``near_duplicates`` and kept by ``drop_duplicates``.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provenjoin.llm.common import materialise
from provenjoin.llm.components import connected_components

SHINGLE, RADIUS, SEED = 3, 3, 42
UNIT = 512


def fingerprint_of(text: str | None, shingle: int = SHINGLE, seed: int = SEED) -> int:
    from xxhash import xxh64_intdigest

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    if len(words) <= shingle:
        hashes = [xxh64_intdigest(b" ".join(words), seed)]
    else:
        hashes = [xxh64_intdigest(b" ".join(x), seed) for x in zip(*(words[i:] for i in range(shingle)), strict=False)]
    return majority(hashes)


def majority(hashes: Sequence[int] | np.ndarray) -> int:
    """The bits that are set in over half of the hashes."""
    counts = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        h = np.array(hashes[at : at + (1 << 16)], "<u8")
        counts += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * counts > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, seed: int = SEED, carry: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``carry`` and fp of every row; fp is the 64 bits as a signed long."""

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            fps = np.array([fingerprint_of(t if isinstance(t, str) else None, shingle, seed) for t in b["text"]], np.uint64)
            yield b[[*carry]].assign(fp=fps.view(np.int64))

    kinds = "".join(f"{c} {docs.schema[c].dataType.simpleString()}, " for c in carry)
    return docs.select(*carry, "text").mapInPandas(scan, kinds + "fp long")


ONES = np.uint64(0xFFFFFFFFFFFFFFFF)
#: Planes between two looks at which members are still near any other.
STRIDE = 8


def distances(fps: np.ndarray, radius: int = RADIUS) -> tuple[np.ndarray, np.ndarray, int]:
    """Members of a block that may have a neighbour, bits of their neighbours [member, 64 to a word], and how many
    of the 64 planes were added for how many members (their product).

    Distances are carry-save counters of as many planes as ``radius`` has bits, and one plane for what overflowed; a
    member is given up as soon as all others, itself left out, have."""
    n, depth = len(fps), max(1, radius.bit_length())
    bits = np.unpackbits(fps.view(np.uint8).reshape(n, 8), axis=1, bitorder="little")
    words = -(-n // 64)
    planes = np.zeros((64, words * 8), np.uint8)
    packed = np.packbits(bits.T, axis=1, bitorder="little")
    planes[:, : packed.shape[1]] = packed
    planes = planes.view(np.uint64)
    flip = np.where(bits.T[:, :, None], ONES, np.uint64(0))  # [bit, member, 1]
    live = np.arange(n)
    counters = [np.zeros((n, words), np.uint64) for _ in range(depth)]
    # a member itself, and places beyond the block, count as far away
    over = np.zeros((n, words * 64), np.uint8)
    over[:, n:] = 1
    over[live, live] = 1
    over = np.packbits(over, axis=1, bitorder="little").view(np.uint64)
    work = 0
    for k in range(64):
        carry = planes[k] ^ flip[k][live]
        for c in counters:
            carry, c[...] = c & carry, c ^ carry
        over |= carry
        work += len(live)
        if k % STRIDE == STRIDE - 1 and k < 63:
            some = (over != ONES).any(axis=1)
            if not some.all():
                live, over, counters = live[some], over[some], [c[some] for c in counters]
                if not len(live):
                    break
    # what did not overflow is below 2^depth; of that, keep what is at most the radius
    above, equal = np.zeros_like(over), np.full_like(over, ONES)
    for i in range(depth - 1, -1, -1):
        if radius >> i & 1:
            equal &= counters[i]
        else:
            above |= equal & counters[i]
            equal &= ~counters[i]
    return live, ~(over | above), work


def close_pairs(fps: np.ndarray, radius: int = RADIUS) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs i < j of a block whose fingerprints differ in at most ``radius`` bits."""
    if len(fps) < 2:
        return np.zeros(0, int), np.zeros(0, int)
    live, near, _ = distances(fps, radius)
    if not len(live):
        return np.zeros(0, int), np.zeros(0, int)
    i, j = np.nonzero(np.unpackbits(near.view(np.uint8), axis=1, bitorder="little")[:, : len(fps)])
    i = live[i]
    return i[i < j], j[i < j]


def forest(i: np.ndarray, j: np.ndarray, n: int) -> list[tuple[int, int]]:
    """Links that join parts not joined before, by union-find within a block."""
    root = list(range(n))

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    out = []
    for a, b in zip(i.tolist(), j.tolist(), strict=True):
        p, q = find(a), find(b)
        if p != q:
            root[max(p, q)] = min(p, q)
            out.append((a, b))
    return out


def bucket_masks(n: int, radius: int = RADIUS, per_bucket: int = 64) -> list[int]:
    """Bit masks of the bucket keys: the fewest blocks whose random buckets hold at most ``per_bucket`` of ``n``."""
    for blocks in range(radius + 1, radius + 5):
        edges = [round(64 * i / blocks) for i in range(blocks + 1)]
        parts = [((1 << (b - a)) - 1) << a for a, b in zip(edges, edges[1:], strict=False)]
        masks = [sum(x) for x in combinations(parts, blocks - radius)]
        if n <= per_bucket << min(m.bit_count() for m in masks):
            break
    return masks


def links(fps: DataFrame, n: int, radius: int = RADIUS, unit: int = UNIT) -> DataFrame:
    """(u, v): links that connect whatever distinct fingerprints within ``radius`` connect. ``fps`` has one column fp."""
    signed = lambda m: m - (1 << 64) if m >> 63 else m
    keys = F.array(*[F.struct(F.lit(i).alias("m"), F.col("fp").bitwiseAND(F.lit(signed(m)).cast("long")).alias("key")) for i, m in enumerate(bucket_masks(n, radius))])
    members = fps.select("fp", F.explode(keys).alias("k")).select("fp", "k.m", "k.key")
    sizes = members.groupBy("m", "key").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    members = members.join(sizes, ["m", "key"])
    blocks = F.ceil(F.col("n") / unit).cast("int")
    own = F.pmod(F.xxhash64("fp", F.lit(7)), blocks).cast("int")
    members = members.select("m", "key", "fp", blocks.alias("n"), own.alias("own")).select("m", "key", "fp", F.explode(F.transform(F.sequence(F.lit(0), F.col("n") - 1), lambda o: F.struct(F.least("own", o).alias("a"), F.greatest("own", o).alias("b")))).alias("p"))
    members = members.select("fp", F.xxhash64("m", "key", "p.a", "p.b").alias("unit"))

    def compare(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = np.zeros((0, 2), np.int64)

        def flush(x: np.ndarray) -> pd.DataFrame:
            fp = np.unique(x[:, 1]).view(np.uint64)
            pairs = forest(*close_pairs(fp, radius), len(fp))
            p = fp.view(np.int64)[np.array(pairs, int).reshape(-1, 2)]
            return pd.DataFrame({"u": p[:, 0], "v": p[:, 1]})

        def units(x: np.ndarray, last: bool) -> Iterator[pd.DataFrame]:
            """Whole units only, gathered to blocks of about ``unit``; the rest stays held."""
            nonlocal held
            ends = np.flatnonzero(np.append(np.diff(x[:, 0]) != 0, last)) + 1
            at = 0
            if not len(ends):
                held = x
                return
            for e, after in zip(ends, np.append(ends[1:], 1 << 62), strict=True):
                if after - at > unit // 2:
                    yield flush(x[at:e])
                    at = e
            held = x[at:]

        for b in batches:
            x = np.concatenate([held, b[["unit", "fp"]].to_numpy(np.int64)])
            if len(x) > 1:
                yield from units(x, False)
            else:
                held = x
        if len(held) > 1:
            yield from units(held, True)

    return members.repartition("unit").sortWithinPartitions("unit").select("unit", "fp").mapInPandas(compare, "u long, v long").distinct()


def components(rows: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(fp, root) of every distinct fp of ``rows``, which should be materialised."""
    per = materialise(rows.select("fp").distinct(), "distinct-fingerprints")
    roots = connected_components(links(per, per.count(), radius))
    return per.join(roots, F.col("fp") == F.col("node"), "left").select("fp", F.coalesce("root", "fp").alias("root"))


def near_duplicates(docs: DataFrame, shingle: int = SHINGLE, radius: int = RADIUS, seed: int = SEED) -> DataFrame:
    """(doc_id, fingerprint, component_id) of every row: component_id is the smallest doc_id reachable over links."""
    rows = materialise(fingerprints(docs, shingle, seed), "fingerprints")
    whole = rows.groupBy("fp").agg(F.min("doc_id").alias("low")).join(components(rows, radius), "fp")
    least = whole.groupBy("root").agg(F.min("low").alias("component_id"))
    label = whole.join(least, "root").select("fp", "component_id")
    return rows.join(label, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def drop_duplicates(docs: DataFrame, shingle: int = SHINGLE, radius: int = RADIUS, seed: int = SEED) -> DataFrame:
    """``docs`` with one row of each component: the smallest doc_id, null last, and one of its equal rows."""
    keyed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_doc"), "doc_id", "text", F.xxhash64("doc_id", "text").alias("_k"), F.xxhash64(F.length("text"), "text", "doc_id").alias("_g"))
    rows = materialise(fingerprints(keyed, shingle, seed, ("doc_id", "_k", "_g")), "fingerprints")
    place = F.struct(F.col("doc_id").isNull().alias("z"), "doc_id", "_k", "_g")
    per = rows.groupBy("fp").agg(F.min(place).alias("low")).join(components(rows, radius), "fp")
    keep = per.groupBy("root").agg(F.min("low").alias("low")).select("low._k", "low._g")
    return keyed.join(keep, ["_k", "_g"], "left_semi").dropDuplicates(["_k", "_g"]).select("_doc.*")
