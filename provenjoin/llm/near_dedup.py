"""Near-dedup by fingerprints and similarity: documents whose sets of five-word shingles have a Jaccard similarity of 0.8
or more.

Every set has a SimHash fingerprint, the majority bit vector of its shingles' hashes. Candidates come from two sides:

* ``simhash.links`` runs over all distinct fingerprints: blocks of bits that lose no pair within its radius, and the
  bit-sliced comparison inside them.
* A similarity of 0.8 is up to about 20 bits away, and blocks that lose nothing at that radius are three bits wide, so
  that their buckets compare all with all. What lies beyond the blocks' radius meets in bands of minhashes: a pair of
  similarity s shares one with probability 1 - (1 - s^ROWS)^BANDS, which is above 0.99999 at 0.8.

Every candidate is checked on the shingle sets themselves, so a link is never below the threshold.

Equal sets are one node. Each band is first checked as a star around its least node, together with the fingerprints'
links. What those links connect needs no check any more. The members of a band that lie in different components are
compared in blocks of UNIT, twice. First by their fingerprints, bit-sliced with a radius of WIDE bits; each member's
nearest is checked on the sets. A fingerprint may be further off than WIDE by chance, so what still lies apart is then
compared by one-bit sketches: each shingle flips one bit, so two sketches differ in at most as many bits as the sets
differ in shingles, and a pair over that bound is surely below the threshold. All others are checked. Pairs near by
fingerprint are held against the same bound before their check. So a large group of copies that are just not similar
makes neither rows nor checks of all its pairs. Sets travel only with candidates.

Defined cases: null, empty and word-less texts have the empty set and are one node; a
text of under five words is one shingle; equal 64-bit hashes count as equal; other
columns are kept.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provenjoin.llm import simhash
from provenjoin.llm.common import discard, give_back, give_up, materialise
from provenjoin.llm.components import connected_components

SHINGLE, SIMILAR, SEED = 5, 0.8, 42
ROWS, BANDS = 5, 30
AT_ONCE = 1 << 13
#: Members of a block; two blocks of a band, or one with itself, are compared at once.
UNIT = 256
#: Bits of a sketch: four to eight a shingle, between these. A wider set has a weaker bound and more exact checks.
NARROWEST, WIDEST = 256, 1 << 14
#: Bits of the 64 in which fingerprints of a band may differ. At a similarity of 0.8 they differ in 9.7 on average, with a
#: standard deviation of 2.9.
WIDE = 20


def shingles(text: str | None, shingle: int = SHINGLE, seed: int = SEED) -> np.ndarray:
    """Distinct hashes of a text's shingles, in rising order."""
    from xxhash import xxh64_intdigest

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if len(words) <= shingle:
        hashes = [xxh64_intdigest(b" ".join(words), seed)] if words else []
    else:
        hashes = [xxh64_intdigest(b" ".join(x), seed) for x in zip(*(words[i:] for i in range(shingle)), strict=False)]
    return np.unique(np.array(hashes, np.uint64))


def factors(n: int, seed: int = SEED) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(seed)
    return rng.integers(1 << 64, size=(n, 1), dtype=np.uint64), rng.integers(1 << 64, size=(n, 1), dtype=np.uint64) | np.uint64(1)


def bands_of(hashes: np.ndarray, rows: int = ROWS, bands: int = BANDS, seed: int = SEED) -> list[int]:
    """A signed 64-bit key for each band of ``rows`` minhashes."""
    from xxhash import xxh64_intdigest

    flip, by = factors(rows * bands, seed)
    least = np.full(rows * bands, 0xFFFFFFFFFFFFFFFF, np.uint64)
    with np.errstate(over="ignore"):
        for at in range(0, len(hashes), AT_ONCE):
            np.minimum(least, ((hashes[at : at + AT_ONCE] ^ flip) * by).min(1), out=least)
    least = least.reshape(bands, rows)
    return [xxh64_intdigest(x.tobytes(), i) - (1 << 63) for i, x in enumerate(least)]


def sketches(docs: DataFrame, carry: tuple[str, ...]) -> DataFrame:
    """``carry``, node (a hash of the shingle set), size of the set, its fingerprint, and bands."""

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from xxhash import xxh3_64_intdigest

        give_up()
        for b in batches:
            sets = [shingles(t if isinstance(t, str) else None) for t in b["text"]]
            yield b[[*carry]].assign(node=np.array([xxh3_64_intdigest(x.tobytes()) for x in sets], np.uint64).view(np.int64), size=[len(x) for x in sets], fp=prints(sets), bands=[bands_of(x) for x in sets])
        give_back()

    kinds = "".join(f"{c} {docs.schema[c].dataType.simpleString()}, " for c in carry)
    return docs.select(*carry, "text").mapInPandas(scan, kinds + "node long, size long, fp long, bands array<long>")


def prints(sets: list[np.ndarray]) -> np.ndarray:
    """Fingerprints of shingle sets, as signed longs."""
    return np.array([simhash.majority(x) for x in sets], np.uint64).view(np.int64)


def width_of(size: int) -> int:
    """Bits of the sketch of a set of ``size``, a power of two."""
    return min(WIDEST, max(NARROWEST, 4 << max(0, size - 1).bit_length()))


def sketch(hashes: np.ndarray) -> np.ndarray:
    """One bit a place: whether an odd number of hashes falls there."""
    width = width_of(len(hashes))
    odd = np.bincount((hashes & np.uint64(width - 1)).astype(np.int64), minlength=width) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little")


def fold(sketches: np.ndarray) -> np.ndarray:
    """Rows of 64-bit words as the same sets' sketches of half the width."""
    half = sketches.shape[1] // 2
    return sketches[:, :half] ^ sketches[:, half:]


def near_pairs(unit: np.ndarray, own: np.ndarray, root: np.ndarray, size: np.ndarray, bits: list[bytes], least: float = SIMILAR, nearest: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs of one unit and two components that may have a similarity of ``least``; no pair that has it is left
    out. Rows come by unit, then by width. ``nearest`` gives only each member's closest partner, if it has any."""
    n = len(unit)
    if n < 2:
        return np.zeros(0, int), np.zeros(0, int)
    width = np.array([8 * len(x) for x in bits])
    start, end = np.searchsorted(unit, unit, "left"), np.searchsorted(unit, unit, "right")
    share = (1 - least) / (1 + least)
    at = {int(w): np.flatnonzero(width == w) for w in np.unique(width)}
    rows = {w: np.frombuffer(b"".join(bits[i] for i in at[w]), np.uint64).reshape(len(at[w]), -1) for w in at}
    folded = {w: fold(rows[w]) for w in at}
    first, which = np.unique(start, return_inverse=True)
    # units of two blocks compare only across them
    two = (np.minimum.reduceat(own, first) != np.maximum.reduceat(own, first))[which]
    i_out, j_out, how_far = [], [], []
    for i in range(n):
        if i + 1 == end[i]:
            continue
        w = int(width[i])
        mine = rows[w][np.searchsorted(at[w], i)]
        for other in (w, 2 * w):
            if other not in at:
                continue
            lo, hi = np.searchsorted(at[other], (i + 1, end[i]))
            j = at[other][lo:hi]
            may = (root[j] != root[i]) & (np.minimum(size[j], size[i]) >= least * np.maximum(size[j], size[i]))
            if two[i]:
                may &= own[j] != own[i]
            if not may.any():
                continue
            theirs = (rows if other == w else folded)[other][lo:hi][may]
            far = np.bitwise_count(theirs ^ mine).sum(1, dtype=np.int64)
            bound = share * (size[j[may]] + size[i]) + 1e-6
            ok = far <= bound
            if ok.any():
                j_out.append(j[may][ok])
                i_out.append(np.full(len(j_out[-1]), i))
                how_far.append(far[ok] / bound[ok])
    if not i_out:
        return np.zeros(0, int), np.zeros(0, int)
    i, j, far = np.concatenate(i_out), np.concatenate(j_out), np.concatenate(how_far)
    return closest(i, j, far) if nearest else (i, j)


def closest(i: np.ndarray, j: np.ndarray, far: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of index pairs, those that are some member's least ``far``."""
    if not len(i):
        return i, j
    order = np.argsort(far, kind="stable")
    ends, pair = np.concatenate([i[order], j[order]]), np.concatenate([order, order])
    by = np.lexsort((np.concatenate([far[order], far[order]]), ends))
    chosen = np.unique(pair[by][np.append(True, np.diff(ends[by]) != 0)])
    return i[chosen], j[chosen]


def within_bound(i: np.ndarray, j: np.ndarray, size: np.ndarray, bits: list[bytes], least: float = SIMILAR) -> np.ndarray:
    """Of index pairs with sizes that fit ``least``, whether the sketches allow it."""
    width = np.array([len(x) for x in bits])
    i, j = np.where(width[i] <= width[j], i, j), np.where(width[i] <= width[j], j, i)
    out = np.zeros(len(i), bool)
    for a, b in np.unique(np.stack([width[i], width[j]], 1), axis=0) if len(i) else ():
        some = np.flatnonzero((width[i] == a) & (width[j] == b))
        for at in range(0, len(some), AT_ONCE):
            k = some[at : at + AT_ONCE]
            x, y = (np.frombuffer(b"".join(bits[m] for m in side[k]), np.uint64).reshape(len(k), -1) for side in (i, j))
            far = np.bitwise_count(x ^ (y if a == b else fold(y))).sum(1, dtype=np.int64)
            out[k] = far <= (1 - least) / (1 + least) * (size[i[k]] + size[j[k]]) + 1e-6
    return out


def sliced_pairs(unit: np.ndarray, root: np.ndarray, size: np.ndarray, bits: list[bytes], fp: np.ndarray, least: float = SIMILAR, radius: int = WIDE) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs of one unit and two components whose fingerprints differ in at most ``radius`` bits and that may have
    a similarity of ``least``; of each member only the closest partner. Rows come by unit; small units are compared
    together."""
    if len(unit) < 2:
        return np.zeros(0, int), np.zeros(0, int)
    ends = np.flatnonzero(np.append(np.diff(unit) != 0, True)) + 1
    found, at = [], 0
    for e, after in zip(ends, np.append(ends[1:], 1 << 62), strict=True):
        if after - at > 2 * UNIT:
            found.append(at + np.stack(simhash.close_pairs(fp[at:e].view(np.uint64), radius)))
            at = e
    i, j = np.concatenate(found, axis=1) if found else np.zeros((2, 0), int)
    may = (unit[i] == unit[j]) & (root[i] != root[j]) & (np.minimum(size[i], size[j]) >= least * np.maximum(size[i], size[j]))
    i, j = i[may], j[may]
    may = within_bound(i, j, size, bits, least)
    i, j = i[may], j[may]
    return closest(i, j, np.bitwise_count((fp[i] ^ fp[j]).view(np.uint64)))


def shingle_sets(texts: DataFrame) -> DataFrame:
    """(node, hashes, bits, fp): sets, their sketches and fingerprints of rows (node, text)."""

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        give_up()
        for b in batches:
            sets = [shingles(t if isinstance(t, str) else None) for t in b["text"]]
            yield b[["node"]].assign(hashes=[x.tobytes() for x in sets], bits=[sketch(x).tobytes() for x in sets], fp=prints(sets))
        give_back()

    return texts.select("node", "text").mapInPandas(scan, "node long, hashes binary, bits binary, fp long")


def apart(members: DataFrame, roots: DataFrame, sets: DataFrame, least: float = SIMILAR, unit: int = UNIT, nearest: bool = False) -> DataFrame:
    """(u, v): pairs of one band and two components that the sketches leave; ``nearest``: each member's closest by
    fingerprint. ``members``: band, node, size."""
    placed = materialise(members.join(roots, "node", "left").select("band", "node", "size", F.coalesce("root", "node").alias("root")), "placed-members")
    several = placed.groupBy("band").agg(F.count(F.lit(1)).alias("n"), F.min("root").alias("a"), F.max("root").alias("b")).where("a < b").select("band", F.ceil(F.col("n") / unit).cast("int").alias("n"))
    own = F.pmod(F.xxhash64("node", F.lit(7)), F.col("n")).cast("int")
    rows = placed.join(several, "band").withColumn("own", own).join(sets.select("node", "bits", "fp"), "node")
    both = F.transform(F.sequence(F.lit(0), F.col("n") - 1), lambda o: F.struct(F.least("own", o).alias("a"), F.greatest("own", o).alias("b")))
    rows = rows.select("band", "node", "size", "root", "own", "bits", "fp", F.explode(both).alias("p"))
    rows = rows.select(F.xxhash64("band", "p.a", "p.b").alias("unit"), "own", "node", "size", "root", "bits", "fp")

    def compare(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        def pairs(b: pd.DataFrame) -> pd.DataFrame:
            unit_, own_, root_, size_, fp_ = (b[c].to_numpy() for c in ("unit", "own", "root", "size", "fp"))
            i, j = sliced_pairs(unit_, root_, size_, b["bits"].tolist(), fp_, least) if nearest else near_pairs(unit_, own_, root_, size_, b["bits"].tolist(), least)
            node = b["node"].to_numpy()
            return pd.DataFrame({"u": np.minimum(node[i], node[j]), "v": np.maximum(node[i], node[j])}).drop_duplicates()

        held = None
        for b in batches:
            b = b if held is None else pd.concat([held, b], ignore_index=True)
            whole = int(np.searchsorted(b["unit"].to_numpy(), b["unit"].iloc[-1])) if len(b) else 0
            if whole:
                yield pairs(b.iloc[:whole])
            held = b.iloc[whole:]
        if held is not None and len(held):
            yield pairs(held)

    return rows.repartition("unit").sortWithinPartitions("unit", F.length("bits"), "node").mapInPandas(compare, "u long, v long").distinct()


def similar(pairs: DataFrame, sets: DataFrame, least: float = SIMILAR) -> DataFrame:
    """(u, v) of the pairs whose sets have a Jaccard similarity of ``least`` or more."""

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            keep = []
            for x, y in zip(b["x"], b["y"], strict=True):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                both = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(both >= least * (len(x) + len(y) - both))
            yield b.loc[keep, ["u", "v"]]

    x = sets.select(F.col("node").alias("u"), F.col("hashes").alias("x"))
    y = sets.select(F.col("node").alias("v"), F.col("hashes").alias("y"))
    return pairs.join(x, "u").join(y, "v").select("u", "v", "x", "y").mapInPandas(scan, "u long, v long")


def close_prints(nodes: DataFrame, radius: int = simhash.RADIUS) -> DataFrame:
    """(u, v) of nodes: links that connect whatever fingerprints within ``radius`` connect, by the bit-sliced comparison in
    lossless blocks; nodes of one fingerprint make a star. ``nodes``: node, fp."""
    low = materialise(nodes.groupBy("fp").agg(F.min("node").alias("low")), "least-of-prints")
    near = simhash.links(low.select("fp"), low.count(), radius)
    a, b = low.select(F.col("fp").alias("u"), F.col("low").alias("x")), low.select(F.col("fp").alias("v"), F.col("low").alias("y"))
    same = nodes.join(low, "fp").where(F.col("node") != F.col("low")).select(F.col("low").alias("u"), F.col("node").alias("v"))
    close = materialise(near.join(a, "u").join(b, "v").select(F.least("x", "y").alias("u"), F.greatest("x", "y").alias("v")).unionByName(same), "close-prints")
    discard(low)
    return close


def links(rows: DataFrame, docs: DataFrame, least: float = SIMILAR) -> DataFrame:
    """(u, v) of nodes: links that connect whatever checked candidates connect. ``rows``: node, size, fp, bands, _k,
    _g; ``docs``: _k, _g, text."""
    close = close_prints(rows.groupBy("node").agg(F.first("fp").alias("fp")))
    nodes = rows.groupBy("node").agg(F.min(F.struct("_k", "_g")).alias("at"), F.first("size").alias("size"), F.first("bands").alias("bands"))
    members = nodes.select("node", "size", "at", F.explode("bands").alias("band"))
    low = members.groupBy("band").agg(F.min(F.struct("node", "size")).alias("low"), F.count(F.lit(1)).alias("n")).where("n > 1").select("band", "low")
    members = materialise(members.join(low, "band"), "band-members")
    linked = close.select(F.col("u").alias("node")).unionByName(close.select(F.col("v").alias("node"))).distinct()
    linked = rows.join(linked, "node", "left_semi").groupBy("node").agg(F.min(F.struct("_k", "_g")).alias("at"))
    where = materialise(members.select("node", "at._k", "at._g").unionByName(linked.select("node", "at._k", "at._g")).distinct(), "candidates")
    texts = docs.join(where, ["_k", "_g"]).dropDuplicates(["node"])
    sets = materialise(shingle_sets(texts), "shingle-sets")
    fits = lambda a, b: F.least(a, b) >= least * F.greatest(a, b)
    star = members.where((F.col("node") != F.col("low.node")) & fits(F.col("size"), F.col("low.size"))).select(F.col("low.node").alias("u"), F.col("node").alias("v"))
    star = materialise(star.unionByName(close).distinct(), "star-pairs")
    first = materialise(similar(star, sets, least), "star-links")
    held = members.select("band", "node", "size")
    seen, found = star, [first]
    for nearest in (True, False):
        roots = connected_components(reduce(DataFrame.unionByName, found))
        rest = apart(held, roots, sets, least, nearest=nearest)
        rest = materialise(rest.join(seen, ["u", "v"], "left_anti"), "pairs-apart")
        found.append(materialise(similar(rest, sets, least), "other-links"))
        seen = seen.unionByName(rest)
    for x in (close, members, where, sets, star):
        discard(x)
    return reduce(DataFrame.unionByName, found)


def drop_near_duplicates(docs: DataFrame, least: float = SIMILAR) -> DataFrame:
    """``docs`` with one row of each component: the smallest doc_id, null last, and one of its equal rows."""
    keyed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_doc"), "doc_id", "text", F.xxhash64("doc_id", "text").alias("_k"), F.xxhash64(F.length("text"), "text", "doc_id").alias("_g"))
    rows = materialise(sketches(keyed, ("doc_id", "_k", "_g")), "sketches")
    roots = connected_components(links(rows, keyed.select("_k", "_g", "text"), least))
    place = F.struct(F.col("doc_id").isNull().alias("z"), "doc_id", "_k", "_g")
    per = rows.groupBy("node").agg(F.min(place).alias("low")).join(roots, "node", "left")
    keep = per.groupBy(F.coalesce("root", "node").alias("root")).agg(F.min("low").alias("low")).select("low._k", "low._g")
    return keyed.join(keep, ["_k", "_g"], "left_semi").dropDuplicates(["_k", "_g"]).select("_doc.*")
