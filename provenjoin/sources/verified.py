"""Proof folders as verified tables and views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from provenjoin.client.check import check
from provenjoin.client.question import Question
from provenjoin.functions.signing import PublicKey
from provenjoin.proof import Proof


def read_verified(spark: SparkSession, path: str, key: PublicKey, question: Question) -> DataFrame:
    """The result that a proof folder proves for the client's question; raises Rejected if it doesn't."""
    return check(Proof.read(spark, path), key, question).result()


def register_verified(spark: SparkSession, path: str, key: PublicKey, question: Question, view: str) -> None:
    """A temporary view for SQL, made only if the proof holds."""
    read_verified(spark, path, key, question).createOrReplaceTempView(view)
