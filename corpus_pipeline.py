"""A corpus from raw documents to training sequences, in five stages.

Each stage takes (spark, docs, sf_dir) and returns a table that is written as Parquet and
read again as the next stage's docs. All but the last return the columns of documents.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from provenjoin.llm import langid, line_dedup, mix, near_dedup as near, packing
from provenjoin.llm.common import shared_dir
from provenjoin.llm.queries import fold

#: A document whose largest language share is below this is rejected, as is one without a language.
LEAST_SHARE = 0.5


def apart(docs: DataFrame) -> DataFrame:
    """doc_id, text and the whole row as _doc, so that no column of ``docs`` meets one that an operator adds."""
    return docs.select("doc_id", "text", F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_doc"))


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps documents in one clear language."""
    learn = docs.where((fold(4) != 2) & F.col("lang").isNotNull()).select("doc_id", F.col("lang").alias("label"))
    kept = langid.identify(apart(docs), learn).where((F.col("_lang_pred") != langid.UNKNOWN) & (F.col("_score") >= LEAST_SHARE))
    return kept.select("_doc.*")


def line_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Deletes later copies of repeated runs of lines; a document that loses all its lines goes. n_chars follows the text."""
    out = line_dedup.dedup_lines(apart(docs)).where((F.col("_n_removed") == 0) | (F.col("_n_removed") < F.col("_n_lines")))
    own = {c: F.col(f"_doc.`{c}`") for c in docs.columns} | {"text": F.col("text")}
    if "n_chars" in own:
        own["n_chars"] = F.when(F.col("_n_removed") > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(own["n_chars"])
    return out.select(*[c.alias(name) for name, c in own.items()])


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near duplicates: five-word shingles, similarity of 0.8 or more."""
    return near.drop_near_duplicates(docs)


def mix_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes documents, some twice, so that sources have their shares of the words."""
    return mix.mixed(docs)


def pack_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cuts documents to sequences whose lengths are powers of two, with their token ids."""
    return packing.pack(docs, ids=True)


STAGES = [("language_id", language_id), ("line_dedup", line_dedup_stage), ("near_dedup", near_dedup), ("mix", mix_stage), ("pack", pack_stage)]

#: The first stage's model and the last one's tokenizer are beyond SQL; tests/llm/test_pipeline.py holds the stages
#: against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        path = f"{shared_dir(spark).rstrip('/')}/pipeline-{name}-{uuid.uuid4().hex}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return STAGES[-1][1](spark, docs, sf_dir)
