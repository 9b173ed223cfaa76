"""Suffix-array dedup: bytes of repeated strings of ``LENGTH`` bytes go, first copies stay.

Only the order of suffixes through ``LENGTH`` bytes matters, and only where two agree that
far, so suffixes are sorted by digits, most significant first, and a suffix alone in its
group leaves the sort at once.

The first digit is an anchor: the string's least 32-byte window by hash, the leftmost of
equals. It depends on the string alone, so equal strings have equal anchors at equal
places, and consecutive strings mostly share theirs: the strings of one anchor are told by
one stretch of text, and anchors are about one in 35 bytes. Pass one counts anchors. Pass
two sends on only stretches whose anchor occurs again (a bitmap of those anchors goes to
the tasks while it is of a bounded size; beyond it a semi join does the same) and sorts
them by the remaining digits, 8 bytes each, the outermost first. What is equal after the
last digit are exactly the repeated strings; all but the earliest of a group are covered.
Anchors with more than ``HOT`` occurrences are taken out of that sort: equal stretches
are told first, next to each other where they are read and then by text, and the strings of
the distinct ones are grouped by a 128-bit digest, so no task holds all of a hot anchor.

Defined cases: null text is no bytes; texts under ``LENGTH`` bytes lose nothing; rows with
equal doc_id and text are one document, with the same result for each row; null doc_id
comes after all others; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provenjoin.llm.common import bitmap_of, discard, materialise

LENGTH, GRAM, HOT = 100, 32, 4096
MAX_BITS = 1 << 30
ROWS_AT_ONCE = 4096


def mix(h: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        h = h * np.uint64(0x9E3779B97F4A7C15)
        return h ^ (h >> np.uint64(29))


def gram_hashes(b: np.ndarray) -> np.ndarray:
    """A hash of every GRAM (a power of two) bytes, by doubling."""
    h, k = mix(b.astype(np.uint64) + np.uint64(1)), 1
    while k < GRAM:
        with np.errstate(over="ignore"):
            h = mix(h[:-k] * np.uint64(3) + h[k:])
        k *= 2
    return h


def anchors(b: np.ndarray, ends: np.ndarray, length: int = LENGTH) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Anchors of texts laid end to end in ``b`` (at most 2^24 bytes); ``ends``: where each text ends.

    (hash, place, first, n) each: its strings start at first, ..., first + n - 1. The place is part of
    the compared key, below the hash, so a sliding minimum gives the leftmost least window.
    """
    n = len(b) - length + 1
    if n < 1:
        return np.zeros(0, np.int64), *(np.zeros(0, np.int64),) * 3
    h = gram_hashes(b)
    low = (h & ~np.uint64(0xFFFFFF)) | np.arange(len(h), dtype=np.uint64)
    w, k = length - GRAM + 1, 1
    while 2 * k <= w:
        low = np.minimum(low[:-k], low[k:])
        k *= 2
    low = np.minimum(low[:n], low[w - k : w - k + n]) if w > k else low[:n]
    # the first string that would cross the end of its text, and on to the next text, is none
    valid = np.zeros(n + 1, np.int8)
    starts = np.concatenate([[0], ends[:-1]])
    long = ends - starts >= length
    np.add.at(valid, starts[long], 1)
    np.add.at(valid, ends[long] - length + 1, -1)
    valid = np.cumsum(valid[:n], dtype=np.int8).astype(bool)
    turn = np.append(True, low[1:] != low[:-1])
    turn |= np.append(True, valid[1:] != valid[:-1])
    turn[starts[long]] = True
    first = np.flatnonzero(turn)
    count = np.diff(np.append(first, n))
    ok = valid[first]
    first, count = first[ok], count[ok]
    place = (low[first] & np.uint64(0xFFFFFF)).astype(np.int64)
    return h[place].view(np.int64), place, first, count


def laid_out(texts: list[bytes], most: int = 1 << 22, length: int = LENGTH) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(bytes, ends, text number, offset in the text) in lots of about ``most`` bytes; longer texts come in
    pieces that overlap by length - 1 bytes, so no string is lost or told twice."""
    lot: list[bytes] = []
    whose: list[int] = []
    where: list[int] = []
    size = 0

    def out() -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        return np.frombuffer(b"".join(lot), np.uint8), np.cumsum([len(x) for x in lot]), np.array(whose), np.array(where)

    for i, t in enumerate(texts):
        for at in range(0, max(1, len(t) - length + 1), most):
            piece = t[at : at + most + length - 1]
            if size and size + len(piece) > most + length:
                yield out()
                lot, whose, where, size = [], [], [], 0
            lot.append(piece)
            whose.append(i)
            where.append(at)
            size += len(piece)
    if size:
        yield out()


def as_bytes(texts: pd.Series) -> list[bytes]:
    return [t.encode("utf-8", "surrogatepass") if isinstance(t, str) else b"" for t in texts]


def anchor_counts(docs: DataFrame) -> DataFrame:
    """(mh, n): occurrences of every anchor that has more than one."""

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for b, ends, _, _ in laid_out(as_bytes(batch["text"])):
                mh, n = np.unique(anchors(b, ends)[0], return_counts=True)
                yield pd.DataFrame({"mh": mh, "n": n})

    return docs.select("text").mapInPandas(scan, "mh long, n long").groupBy("mh").agg(F.sum("n").alias("n")).where("n > 1")


def has(bitmap: np.ndarray, bits: int, mh: np.ndarray) -> np.ndarray:
    at = mh & np.int64(bits - 1)
    return (bitmap[at >> 3] >> (at & 7).astype(np.uint8)) & 1 == 1


COLD, SAME, SETTLED = 0, 1, 2


def earlier_first(x: pd.DataFrame) -> pd.DataFrame:
    """Rows in the order of documents and places."""
    return x.assign(z=x["doc_id"].isna(), p=x["start"] + x["off"]).sort_values(["z", "doc_id", "_h", "p"], kind="stable").drop(columns=["z", "p"])


def stretches(docs: DataFrame, again: tuple[bytes, int] | None, hot: tuple[bytes, int], length: int = LENGTH) -> DataFrame:
    """Text around repeated anchors: key, mh, doc_id, _h, start, n, off (anchor less start), state and text of
    n + length - 1 bytes. A stretch is keyed by its anchor, or by its text if the anchor is hot; of equal hot
    stretches that lie near each other only the earliest goes on, the others are settled here."""
    sc = docs.sparkSession.sparkContext
    held = sc.broadcast((again, hot))
    kind = docs.schema["doc_id"].dataType.simpleString()
    columns = ["key", "mh", "doc_id", "_h", "start", "n", "off", "state", "text"]

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from xxhash import xxh3_64_intdigest

        again, hot = held.value
        maps = [(np.frombuffer(x[0], np.uint8), x[1]) if x else None for x in (again, hot)]
        for batch in batches:
            ids, hs = batch["doc_id"], batch["_h"].to_numpy()
            for b, ends, whose, where in laid_out(as_bytes(batch["text"]), length=length):
                mh, place, first, n = anchors(b, ends, length)
                if maps[0]:
                    keep = has(*maps[0], mh)
                    mh, place, first, n = mh[keep], place[keep], first[keep], n[keep]
                part = np.searchsorted(ends, first, "right")
                doc = whose[part]
                start = first - np.concatenate([[0], ends[:-1]])[part] + where[part]
                raw = b.tobytes()
                text = [raw[x : x + k + length - 1] for x, k in zip(first.tolist(), n.tolist(), strict=True)]
                is_hot = has(*maps[1], mh)
                out = pd.DataFrame({"key": mh, "mh": mh, "doc_id": ids.iloc[doc].to_numpy(), "_h": hs[doc], "start": start, "n": n, "off": place - first, "state": np.where(is_hot, SAME, COLD), "text": text})
                if is_hot.any():
                    # rows that repeat a document tell the same place twice; neither is later
                    some = earlier_first(out[is_hot].drop_duplicates(["doc_id", "_h", "start"]))
                    later = some.duplicated("text")
                    some.loc[later, ["state", "text"]] = SETTLED, b""
                    some["key"] = [xxh3_64_intdigest(t) - (1 << 63) if t else k for t, k in zip(some["text"], some["_h"], strict=True)]
                    out = pd.concat([out[~is_hot], some])
                yield out[columns]

    return docs.select("doc_id", "_h", "text").mapInPandas(scan, f"key long, mh long, doc_id {kind}, _h long, start long, n long, off long, state int, text binary")


def repeats(mh: np.ndarray, off: np.ndarray, n: np.ndarray, texts: list[bytes], order: np.ndarray, length: int = LENGTH) -> tuple[np.ndarray, np.ndarray]:
    """(stretch, string in it) of all repeated strings but the earliest of each group.

    order: rank of the stretches by document and place. Equal stretches are settled whole; the strings of
    the others are sorted by digits of 8 bytes, each pass only those whose group still has two.
    """
    none = np.zeros(0, np.int64)
    same = pd.factorize(np.array(texts, object))[0] if len(texts) else none
    kinds = pd.DataFrame({"mh": mh, "off": off, "same": same, "order": order, "row": np.arange(len(mh))}).sort_values(["mh", "off", "same", "order"])
    repeat = kinds.duplicated(["mh", "off", "same"]).to_numpy()
    whole = kinds["row"].to_numpy()[repeat]
    rows = kinds[~repeat]
    rows = rows["row"].to_numpy()[rows.duplicated("mh", keep=False).to_numpy()]
    out_r, out_s = [np.repeat(whole, n[whole])], [np.concatenate([np.arange(k) for k in n[whole]] or [none])]
    if len(rows):
        buffer = np.frombuffer(b"".join(texts[r] for r in rows) + bytes(8), np.uint8)
        sizes = n[rows] + length - 1
        base = np.cumsum(sizes) - sizes
        each = np.repeat(np.arange(len(rows)), n[rows])
        s = np.arange(len(each)) - np.repeat(np.cumsum(n[rows]) - n[rows], n[rows])
        at = base[each] + s
        # digit one is the anchor and its place in the string
        key = pd.DataFrame({"mh": mh[rows][each], "off": off[rows][each] - s})
        group = key.groupby(["mh", "off"], sort=False).ngroup().to_numpy()
        digits = list(range(0, length - 7, 8)) + ([length - 8] if length % 8 else [])
        middle = length / 2 - 4
        view = np.lib.stride_tricks.as_strided(buffer, (len(buffer) - 7, 8), (1, 1))
        for d in sorted(digits, key=lambda x: -abs(x - middle)):
            counts = np.bincount(group)
            live = counts[group] > 1
            each, s, at, group = each[live], s[live], at[live], group[live]
            if not len(each):
                break
            digit = np.ascontiguousarray(view[at + d]).view(np.uint64).ravel()
            o = np.lexsort((digit, group))
            g, x = group[o], digit[o]
            new = np.cumsum(np.append(0, (g[1:] != g[:-1]) | (x[1:] != x[:-1])))
            group = np.empty_like(new)
            group[o] = new
        if len(each):
            rank = order[rows][each]
            o = np.lexsort((rank, group))
            later = o[np.append(False, group[o][1:] == group[o][:-1])]
            out_r.append(rows[each[later]])
            out_s.append(s[later])
    return np.concatenate(out_r).astype(np.int64), np.concatenate(out_s).astype(np.int64)


def settled(rows: DataFrame, length: int = LENGTH) -> DataFrame:
    """(doc_id, _h, start, stop, d1, d2) from ``stretches``: spans covered by later copies, with null d1 and d2, and
    the strings of stretches with a hot anchor, first of their text, with a digest to compare them by."""
    kind = rows.schema["doc_id"].dataType.simpleString()
    columns = ["doc_id", "_h", "start", "stop", "d1", "d2"]

    def solve(x: pd.DataFrame) -> pd.DataFrame:
        from xxhash import xxh3_128_digest

        out = [x[x["state"] == SETTLED].assign(stop=lambda y: y["start"] + y["n"] - 1 + length)]
        hot = x[x["state"] == SAME]
        if len(hot):
            # rows that repeat a document tell the same place twice; neither is later
            hot = earlier_first(hot.drop_duplicates(["text", "doc_id", "_h", "start"]))
            later = hot.duplicated("text")
            out.append(hot[later].assign(stop=lambda y: y["start"] + y["n"] - 1 + length))
            new = hot[~later]
            each = new.loc[new.index.repeat(new["n"])] if new.index.is_unique else new.reset_index(drop=True).loc[lambda y: y.index.repeat(y["n"])]
            s = np.concatenate([np.arange(k) for k in new["n"]] or [np.zeros(0, int)])
            d = np.frombuffer(b"".join(xxh3_128_digest(t[k : k + length]) for t, n in zip(new["text"], new["n"], strict=True) for k in range(n)), ">i8").reshape(-1, 2).astype(np.int64)
            out.append(each.assign(start=each["start"].to_numpy() + s, stop=each["start"].to_numpy() + s + length, d1=pd.array(d[:, 0], "Int64"), d2=pd.array(d[:, 1], "Int64")))
        cold = x[x["state"] == COLD].drop_duplicates(["mh", "doc_id", "_h", "start"])
        if len(cold):
            cold = earlier_first(cold)
            r, s = repeats(cold["mh"].to_numpy(), cold["off"].to_numpy(), cold["n"].to_numpy(), list(cold["text"]), np.arange(len(cold)), length)
            o = np.lexsort((s, r))
            r, s = r[o], s[o]
            cut = np.flatnonzero(np.append(True, (r[1:] != r[:-1]) | (s[1:] != s[:-1] + 1))) if len(r) else np.zeros(0, int)
            last = np.append(cut[1:], len(r)) - 1 if len(r) else cut
            begin = cold["start"].to_numpy()[r]
            out.append(cold.iloc[r[cut]][["doc_id", "_h"]].assign(start=begin[cut] + s[cut], stop=begin[cut] + s[last] + length))
        return pd.concat([y.reindex(columns=columns) for y in out if len(y)] or [x.reindex(columns=columns)[:0]]).astype({"d1": "Int64", "d2": "Int64"})

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []
        size = 0
        for b in batches:
            while len(b):
                # up to the last change of key; equal keys stay together
                change = np.flatnonzero(np.diff(b["key"].to_numpy())) + 1
                if held and b["key"].iloc[0] != held[-1]["key"].iloc[-1]:
                    change = np.append(0, change)
                enough = change[change + size >= ROWS_AT_ONCE]
                if not len(enough):
                    held.append(b)
                    size += len(b)
                    break
                e = int(enough[0])
                yield solve(pd.concat([*held, b.iloc[:e]], ignore_index=True))
                held, size, b = [], 0, b.iloc[e:]
        if held:
            yield solve(pd.concat(held, ignore_index=True))

    return rows.repartition("key").sortWithinPartitions("key").mapInPandas(scan, f"doc_id {kind}, _h long, start long, stop long, d1 long, d2 long")


def removed_spans(docs: DataFrame, length: int = LENGTH, hot: int = HOT, max_bits: int = MAX_BITS) -> DataFrame:
    """(doc_id, _h, start, stop) of bytes that go. ``docs``: doc_id, text, and _h, a hash of the text."""
    docs = docs.select("doc_id", "_h", "text")
    again = materialise(anchor_counts(docs), "anchors")
    n, n_hot = again.agg(F.count(F.lit(1)), F.count(F.when(F.col("n") > hot, 1))).first()
    size = lambda k: max(1 << 15, 1 << (16 * k - 1).bit_length()) if k else 1 << 15
    hot_map = (bitmap_of(again.where(F.col("n") > hot), "mh", min(max_bits, size(n_hot))), min(max_bits, size(n_hot)))
    some = (bitmap_of(again, "mh", size(n)), size(n)) if size(n) <= max_bits else None
    rows = stretches(docs, some, hot_map, length)
    if some is None:
        rows = rows.join(again.select("mh"), "mh", "left_semi")
    out = materialise(settled(rows, length), "spans")
    discard(again)
    spans = out.where("d1 is null").select("doc_id", "_h", "start", "stop")
    if n_hot:
        strings = out.where("d1 is not null")
        place = F.struct(F.col("doc_id").isNull().alias("z"), F.col("doc_id").alias("d"), F.col("_h").alias("h"), F.col("start").alias("p"))
        firsts = strings.groupBy("d1", "d2").agg(F.min(place).alias("_first"), F.max(place).alias("_last")).where("_first < _last").drop("_last")
        later = strings.join(firsts, ["d1", "d2"]).where(place != F.col("_first"))
        spans = spans.unionByName(later.select("doc_id", "_h", "start", "stop"))
    return spans


def unite(spans: list[tuple[int, int]]) -> list[list[int]]:
    """Maximal runs of spans that overlap or touch."""
    out: list[list[int]] = []
    for a, z in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], z)
        else:
            out.append([a, z])
    return out


def dedup_bytes(docs: DataFrame, length: int = LENGTH, hot: int = HOT, max_bits: int = MAX_BITS, with_kept: bool = False) -> DataFrame:
    """Per document: doc_id, n_bytes, n_removed, n_spans, kept_sha256, and with ``with_kept`` the kept bytes."""
    keyed = docs.select("doc_id", "text", F.xxhash64("text").alias("_h"))
    spans = removed_spans(keyed, length, hot, max_bits)
    per = spans.groupBy("doc_id", "_h").agg(F.collect_list(F.struct("start", "stop")).alias("_spans")).select(F.col("doc_id").alias("_d"), F.col("_h").alias("_g"), "_spans")
    both = keyed.join(per, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("_h") == F.col("_g")), "left").select("doc_id", "text", "_spans")
    kind = docs.schema["doc_id"].dataType.simpleString()

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            rows = []
            for raw, spans in zip(as_bytes(b["text"]), b["_spans"], strict=True):
                runs = unite([(s["start"], s["stop"]) for s in spans]) if spans is not None else []
                edges = [0, *(x for r in runs for x in r), len(raw)]
                kept = b"".join(raw[a:z] for a, z in zip(edges[::2], edges[1::2], strict=True))
                rows.append((len(raw), len(raw) - len(kept), len(runs), hashlib.sha256(kept).hexdigest(), *([kept] if with_kept else [])))
            yield pd.DataFrame(rows, columns=["n_bytes", "n_removed", "n_spans", "kept_sha256", *(["kept"] if with_kept else [])]).assign(doc_id=b["doc_id"].to_numpy())[["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", *(["kept"] if with_kept else [])]]

    return both.mapInPandas(cut, f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * with_kept)
