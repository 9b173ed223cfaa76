"""Packing by power-of-two decomposition.

A document's token ids, with an end id, are cut into pieces whose lengths are powers of
two: as many of the full length as fit, then the binary digits of the rest, largest
first. Every piece is a sequence of its own, so no sequence crosses documents and none is
padded; sequences of equal length form a bucket and are numbered without a gap, longest
bucket first, so that a range of numbers is a batch of equal lengths.

The tokenizer drops white space and its vocabulary's merges never cross it, so a text's
ids are those of its space-separated words in order; each worker keeps a bounded table
of word ids.

Defined cases: null and empty texts are the end id alone, a sequence of length 1; rows
that repeat are separate documents; an empty table gives no sequences; other columns are
ignored.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from provenjoin.llm.common import give_back, kept, materialise, prefix_sum

LENGTH, END = 2048, 1
WORDS_KEPT = 600_000


def vocabulary(name: str = "word_bpe_49k.json") -> str:
    """Path of a public tokenizer file; every executor has it."""
    from provenjoin import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Words(dict):
    """word -> number; a word met for the first time gets the next number and waits in ``new``."""

    def __init__(self) -> None:
        super().__init__()
        self.new: list[str] = []

    def __missing__(self, word: str) -> int:
        n = self[word] = len(self)
        self.new.append(word)
        return n


class Encoder:
    """texts -> token ids (uint32), without special tokens. At most about ``kept`` words are remembered, as one array
    of ids and each word's place in it; new words are tokenized many at a time.

    A word of letters is one unit to the tokenizer, and closing punctuation another; a unit's last token is marked
    as such in the vocabulary, so those words are told apart in a joined text by counting units. Any other word is
    joined with a mark in between, and one that has the mark or may hold an added token is tokenized by itself.
    """

    MARK, CLOSING = "\x01", frozenset(".,;:!?")
    by_blanks = re.compile(r"[ \t\n\r]+").split

    def __init__(self, path: str, kept: int = WORDS_KEPT):
        from tokenizers import Tokenizer

        self.tokenizer, self.kept = Tokenizer.from_file(path), kept
        (self.mark,) = self.encode(self.MARK).tolist()
        self.ends = np.zeros(self.tokenizer.get_vocab_size(), bool)
        self.ends[[i for t, i in self.tokenizer.get_vocab().items() if t.endswith("</w>")]] = True
        self.forget()

    def encode(self, text: str) -> np.ndarray:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, np.uint32)

    def forget(self) -> None:
        self.known = Words()
        self.flat, self.first, self.size = np.zeros(0, np.uint32), np.zeros(0, np.int64), np.zeros(0, np.int64)

    def split(self, text: str) -> list[str]:
        """Words of a text. Latin-1 texts are folded first, which there is the tokenizer's own folding, so that fewer
        words are new; str.split knows four separators that the tokenizer doesn't."""
        if "<|" not in text:
            try:
                text.encode("latin-1")
                text = text.lower()
            except UnicodeEncodeError:
                pass
        if "\x1c" in text or "\x1d" in text or "\x1e" in text or "\x1f" in text:
            return self.by_blanks(text)
        return text.split()

    def units(self, word: str) -> int:
        """1 for a word of ASCII or Latin-1 letters, 2 with one closing sign, 0 for any other word."""
        if word.isalpha():
            return int(word.isascii() or max(word) < "\u0100")
        if word[-1:] in self.CLOSING and word[:-1].isalpha():
            return 2 * int(word.isascii() or max(word) < "\u0100")
        return 0

    def tokens(self, words: list[str], units: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Ids and numbers of ids of ``words``, in parts."""
        for at in range(0, len(words), 1024):
            part, per = words[at : at + 1024], units[at : at + 1024]
            if per.all():
                ids = self.encode(" ".join(part))
                ends = np.flatnonzero(self.ends[ids])
                if len(ends) == per.sum():
                    yield ids, np.diff(ends[np.cumsum(per) - 1], prepend=-1)
                    continue
            ids = self.encode(f" {self.MARK} ".join([*part, ""]))
            yield ids[ids != self.mark], np.diff(np.flatnonzero(ids == self.mark), prepend=-1) - 1

    def learn(self) -> None:
        """Ids of the words that wait."""
        words, self.known.new = self.known.new, []
        units = np.fromiter(map(self.units, words), np.int64, len(words))
        units[[i for i in np.flatnonzero(units == 0) if self.MARK in words[i] or "<|" in words[i]]] = -1
        order = np.argsort(-units, kind="stable")
        plain, other = int((units > 0).sum()), int((units >= 0).sum())
        sorted_words, units = [words[i] for i in order], units[order]
        parts = [*self.tokens(sorted_words[:plain], units[:plain]), *self.tokens(sorted_words[plain:other], units[plain:other])]
        for w in sorted_words[other:]:
            ids = self.encode(w)
            parts.append((ids, np.array([len(ids)])))
        n = np.concatenate([b for _, b in parts])
        first, size = np.empty_like(n), np.empty_like(n)
        first[order], size[order] = len(self.flat) + np.cumsum(n) - n, n
        self.first, self.size = np.concatenate([self.first, first]), np.concatenate([self.size, size])
        self.flat = np.concatenate([self.flat, *(a for a, _ in parts)])

    def __call__(self, texts: list[str | None], most: int = 300_000) -> Iterator[np.ndarray]:
        """The ids of each text, in order; about ``most`` words are held at once, or one text's."""
        at = 0
        while at < len(texts):
            words: list[list[str]] = []
            size = 0
            while at < len(texts) and (not words or size < most):
                words.append(self.split(texts[at]) if isinstance(texts[at], str) else [])
                size += len(words[-1])
                at += 1
            if len(self.known) > self.kept:
                self.forget()
            ids = np.fromiter(map(self.known.__getitem__, chain.from_iterable(words)), np.int64, size)
            if self.known.new:
                self.learn()
            n = self.size[ids]
            ends = np.cumsum(n)
            tokens = self.flat[np.repeat(self.first[ids] - (ends - n), n) + np.arange(n.sum())]
            edges = np.append(0, ends)[np.cumsum([len(x) for x in words])]
            yield from np.split(tokens, edges[:-1])


def encoder(path: str) -> Encoder:
    """One encoder a worker process, so that its words serve all tasks that run there until another operator's do."""
    return kept((Encoder, path), lambda: Encoder(path))


def pieces(n: int, length: int = LENGTH) -> list[int]:
    """Powers of two that add up to n, largest first, none above ``length``."""
    return [length] * (n // length) + [1 << b for b in range(length.bit_length() - 2, -1, -1) if (n % length) >> b & 1]


def cut(docs: DataFrame, path: str, length: int = LENGTH, end: int = END) -> DataFrame:
    """One row per document: doc_id, doc_tokens, crcs (of its pieces in order)."""

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        encode = encoder(path)
        for b in batches:
            rows = []
            for x in encode(list(b["text"])):
                x = np.append(x, np.uint32(end)).astype("<u4")
                ends = np.cumsum(pieces(len(x), length))
                rows.append((len(x), [zlib.crc32(p.tobytes()) for p in np.split(x, ends[:-1])]))
            out = pd.DataFrame(rows, columns=["doc_tokens", "crcs"]).assign(doc_id=b["doc_id"].to_numpy())
            yield out[["doc_id", "doc_tokens", "crcs"]]

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInPandas(scan, f"doc_id {kind}, doc_tokens long, crcs array<long>")


PIECE = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "part", "nth", "ids"]
#: Texts of a batch that are Python's strings at once.
TEXTS = 512


def sequences(docs: DataFrame, path: str, length: int = LENGTH, end: int = END, most: int = 1 << 18) -> DataFrame:
    """Per piece the columns of ``pack`` and its ids. Ids are written once and not shuffled: a task numbers its own pieces
    of each length (part, nth), and what earlier tasks have of that length is added from one row a task and length.
    A worker holds about ``most`` ids of finished pieces, or one document's."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        encode, part, met = encoder(path), TaskContext.get().partitionId(), dict.fromkeys((1 << b for b in range(length.bit_length())), 0)
        give_back()

        def found(ids: pa.Array, rows: list[tuple], cuts: list[np.ndarray]) -> pa.RecordBatch:
            at, start, n, crc, whole, nth = (np.array(c, np.int64) for c in zip(*rows, strict=True))
            flat = pa.array(np.concatenate(cuts).astype(np.int32))
            each = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(n)).astype(np.int32)), flat)
            return pa.RecordBatch.from_arrays([ids.take(pa.array(at)), *map(pa.array, (start, n, crc, whole, np.full(len(n), part, np.int32), nth)), each], PIECE)

        for b in batches:
            ids, text = b.column("doc_id"), b.column("text")
            rows, cuts, size = [], [], 0
            for at in range(0, len(text), TEXTS):
                for i, x in enumerate(encode(text.slice(at, TEXTS).to_pylist()), at):
                    x = np.append(x, np.uint32(end)).astype("<u4")
                    start = 0
                    for n in pieces(len(x), length):
                        cuts.append(x[start : start + n])
                        rows.append((i, start, n, zlib.crc32(cuts[-1].tobytes()), len(x), met[n]))
                        met[n] += 1
                        start += n
                    size += len(x)
                    if size >= most:
                        yield found(ids, rows, cuts)
                        rows, cuts, size = [], [], 0
            if rows:
                yield found(ids, rows, cuts)
        give_back()

    kind = docs.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long, part int, nth long, ids array<int>"
    rows = materialise(docs.select("doc_id", "text").mapInArrow(scan, schema), "sequences")
    met = rows.groupBy("length", "part").agg(F.count(F.lit(1)).alias("n"))
    longer = met.groupBy("length").agg(F.sum("n").alias("n"))
    longer = longer.select("length", F.coalesce(F.sum("n").over(W.orderBy(F.desc("length")).rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("_longer"))
    before = F.coalesce(F.sum("n").over(W.partitionBy("length").orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    first = met.select("length", "part", before.alias("_before")).join(longer, "length").select("length", "part", (F.col("_longer") + F.col("_before")).alias("_first"))
    out = rows.join(first, ["length", "part"])
    return out.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", (F.col("_first") + F.col("nth")).alias("sequence_id"), F.lit(0).cast("long").alias("offset"), "ids")


def pack(docs: DataFrame, path: str | None = None, length: int = LENGTH, end: int = END, ids: bool = False) -> DataFrame:
    """Per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (always 0), and with ``ids`` its ids."""
    if ids:
        return sequences(docs, path or vocabulary(), length, end)
    rows = materialise(cut(docs, path or vocabulary(), length, end), "packed")
    # the places of a document's pieces follow from its length alone
    full, rest = F.floor(F.col("doc_tokens") / length), F.col("doc_tokens") % length
    digits = F.filter(F.array(*[F.lit(1 << b).cast("long") for b in range(length.bit_length() - 2, -1, -1)]), lambda d: F.col("_rest").bitwiseAND(d) != 0)
    cuts = F.concat(F.array_repeat(F.lit(length).cast("long"), F.col("_full").cast("int")), digits)
    rows = rows.withColumns({"_full": full, "_rest": rest})
    rows = rows.select("*", F.posexplode(cuts).alias("_p", "length"))
    start = F.when(F.col("_p") < F.col("_full"), F.col("_p") * F.lit(length)).otherwise(F.col("doc_tokens") - F.col("_rest") % (2 * F.col("length")))
    rows = rows.select("doc_id", start.cast("long").alias("start"), "length", F.get("crcs", F.col("_p")).alias("ids_crc32"), "doc_tokens")
    narrow = rows.withColumn("_o", F.shiftrightunsigned(F.xxhash64("doc_id", "start", "ids_crc32"), 4)).withColumn("_one", F.lit(1).cast("long"))
    sizes = narrow.groupBy("length").agg(F.count(F.lit(1)).alias("n"))
    n = narrow.count()
    base = sizes.select("length", F.explode(F.transform(F.sequence(F.lit(0), F.lit(length.bit_length() - 1)), lambda b: F.pow(F.lit(2), b).cast("long"))).alias("_l"), "n").where("_l < length").groupBy("_l").agg(F.sum("n").alias("_base"))
    out = prefix_sum(narrow, ["length"], "_o", ["doc_id", "start"], "_one", "_rank", n, per_bucket=2048)
    out = out.join(F.broadcast(base), F.col("_l") == F.col("length"), "left")
    return out.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", (F.coalesce("_base", F.lit(0)) + F.col("_rank")).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
