"""Token counts by a separator scan of flat, unindexed token files.

A token file is nothing but ids of a fixed width, documents one after another, each
closed by an end id. It is read in blocks cut anywhere. In a block all end ids are found
by one vectorised comparison; that splits it into a head (the rest of a document that
began earlier), whole documents, and a tail. Blocks of a file are stitched by a prefix
scan over their numbers of end ids: a document's number in its file is the ends before
it, so a head, the blocks it spans and the tail that began it get the same number and
their lengths add up.

Defined cases: an empty file has no documents; an end id at once is an empty document;
ids after a file's last end are an unfinished document, reported with ended = false;
bytes after the last whole id raise an error; files with any number of blocks are
numbered without one task seeing all blocks of a file.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from provenjoin.llm.common import materialise
from provenjoin.llm.packing import encoder

#: The end id lies beyond the vocabulary, so no text yields it; the writer checks that.
END, WIDTH, BLOCK = 0xFFFF, 2, 1 << 16


def read_token_files(spark: SparkSession, path: str, block: int = BLOCK, width: int = WIDTH) -> DataFrame:
    """(file, block, data) of flat token files of up to 2 GB each under ``path``."""
    whole = spark.read.format("binaryFile").load(path).select(F.col("path").alias("file"), F.col("content"), F.col("length"))
    return whole.select("file", "content", F.explode(F.sequence(F.lit(0).cast("long"), F.greatest(F.ceil(F.col("length") / (block * width)) - 1, F.lit(0).cast("long")))).alias("block")).select("file", "block", F.expr(f"substring(content, cast(block as int) * {block * width} + 1, {block * width})").alias("data"))


def write_blocks(docs: DataFrame, path: str, end: int = END, width: int = WIDTH, block: int = BLOCK) -> DataFrame:
    """Token shards of ``docs``, one a task, as a table of blocks: file, block, data, and doc_ids (as text, whatever
    their type) of the documents that end there."""

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        encode, file, number = encoder(path), f"shard-{TaskContext.get().partitionId():06d}", 0
        rest, ids, size = [], [], 0
        for b in batches:
            rows = []
            for d, x in zip(b["doc_id"], encode(list(b["text"])), strict=True):
                if len(x) and ((x == end).any() or int(x.max()) >> 8 * width):
                    raise ValueError(f"a text yields the end id {end} or an id of more than {width} bytes")
                x = np.append(x, np.uint32(end)).astype(f"<u{width}")
                at = 0
                while at < len(x):
                    part = x[at : at + block - size]
                    rest.append(part)
                    size, at = size + len(part), at + len(part)
                    if at == len(x):
                        ids.append(d)
                    if size == block:
                        rows.append((file, number, np.concatenate(rest).tobytes(), ids))
                        rest, ids, size, number = [], [], 0, number + 1
            yield pd.DataFrame(rows, columns=["file", "block", "data", "doc_ids"])
        if size:
            yield pd.DataFrame([(file, number, np.concatenate(rest).tobytes(), ids)], columns=["file", "block", "data", "doc_ids"])

    return docs.select(F.col("doc_id").cast("string").alias("doc_id"), "text").mapInPandas(scan, "file string, block long, data binary, doc_ids array<string>")


def separators(blocks: DataFrame, end: int = END, width: int = WIDTH) -> DataFrame:
    """Per block: file, block, ends (how many), parts: lengths of head, whole documents and tail, without end ids."""

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            parts, ends = [], []
            for data in b["data"]:
                if len(data) % width:
                    raise ValueError(f"a block of {len(data)} bytes is no whole number of ids of {width} bytes")
                at = np.flatnonzero(np.frombuffer(data, f"<u{width}") == end)
                edges = np.concatenate([[-1], at, [len(data) // width]])
                parts.append(np.diff(edges) - 1)
                ends.append(len(at))
            yield b[["file", "block"]].assign(ends=ends, parts=parts)

    return blocks.select("file", "block", "data").mapInPandas(scan, "file string, block long, ends long, parts array<long>")


def numbered(blocks: DataFrame, count: str, group: int = 1 << 12) -> DataFrame:
    """Adds _base, the sum of ``count`` over a file's earlier blocks, and _all, the file's sum: a prefix scan in two
    levels, within groups of blocks and over groups. ``blocks`` is read twice."""
    blocks = blocks.withColumn("_g", F.floor(F.col("block") / group))
    before = (W.unboundedPreceding, -1)
    zero = lambda c: F.coalesce(c, F.lit(0).cast("long"))
    tops = blocks.groupBy("file", "_g").agg(F.sum(count).alias("_e"))
    tops = tops.select("file", "_g", zero(F.sum("_e").over(W.partitionBy("file").orderBy("_g").rowsBetween(*before))).alias("_top"), F.sum("_e").over(W.partitionBy("file")).alias("_all"))
    own = zero(F.sum(count).over(W.partitionBy("file", "_g").orderBy("block").rowsBetween(*before)))
    return blocks.withColumn("_own", own).join(tops, ["file", "_g"]).withColumn("_base", F.col("_top") + F.col("_own"))


def document_lengths(blocks: DataFrame, end: int = END, width: int = WIDTH, group: int = 1 << 12) -> DataFrame:
    """(file, number, n_tokens, ended): tokens of every document, its end id not counted; number from 0."""
    seen = materialise(separators(blocks, end, width), "separators")
    placed = numbered(seen, "ends", group)
    parts = placed.select("file", "_all", "_base", F.posexplode("parts").alias("_p", "n"))
    docs = parts.groupBy("file", (F.col("_base") + F.col("_p")).alias("number")).agg(F.sum("n").alias("n_tokens"), F.max("_all").alias("_all"))
    return docs.where((F.col("number") < F.col("_all")) | (F.col("n_tokens") > 0)).select("file", "number", "n_tokens", (F.col("number") < F.col("_all")).alias("ended"))


def token_counts(docs: DataFrame, path: str, end: int = END, width: int = WIDTH, block: int = BLOCK) -> DataFrame:
    """(doc_id, n_tokens) of every document, by writing ``docs`` as token shards and scanning those."""
    blocks = materialise(write_blocks(docs, path, end, width, block), "token-blocks")
    lengths = document_lengths(blocks, end, width)
    # whose documents they are: the writer's list, numbered the same way
    ids = blocks.select("file", "block", F.size("doc_ids").cast("long").alias("n"), "doc_ids")
    ids = numbered(ids, "n").select("file", F.posexplode("doc_ids").alias("_p", "doc_id"), "_base").select("file", (F.col("_base") + F.col("_p")).alias("number"), "doc_id")
    return lengths.join(ids, ["file", "number"]).select(F.col("doc_id").cast(docs.schema["doc_id"].dataType).alias("doc_id"), "n_tokens")
