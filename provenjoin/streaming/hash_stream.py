"""Hash variant with one input as a stream: R is verified and held, S arrives in pieces of its proof section.

Each micro-batch is joined to R as it comes and its leaf digests, keys and marks are put
aside; rows are released only by ``finish``, once S's root and marks hold over all that came.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from provenjoin.client import rules as C
from provenjoin.client.check import joined
from provenjoin.client.question import Question
from provenjoin.client.verdict import Verdict, judge
from provenjoin.functions.signing import PublicKey
from provenjoin.proof import Proof, new_place


@dataclass
class HashStream:
    """question: of the hash variant; proof: headers, and R's rows and marks; S's rows with their marks (seq, row, mark)
    are read from ``path`` as files appear."""

    spark: SparkSession
    proof: Proof
    key: PublicKey
    question: Question
    path: str

    def __post_init__(self) -> None:
        self.place = new_place(self.spark, "hash-stream")
        self.r = C.marked(C.with_key(self.proof.sections["rows_r"], self.question.key("r"), "seq"), self.proof.sections["marks_r"])

    def source(self, files_per_batch: int = 1) -> DataFrame:
        schema = self.spark.read.parquet(self.path).schema
        return self.spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(self.path)

    def _batch(self, batch: DataFrame, number: int) -> None:
        s = batch.select("seq", "mark", "row", "row.*").select("seq", F.expr(self.question.key("s")).alias("k"), "row", F.coalesce("mark", F.lit(False)).alias("mark"))
        C.leaves(batch.select("seq", "row"), self.proof.headers["s"][0], "seq").write.mode("overwrite").parquet(f"{self.place}/leaves/batch={number}")
        s.select("k", "mark").write.mode("overwrite").parquet(f"{self.place}/keys/batch={number}")
        joined(self.r.where("mark"), s.where("mark")).write.mode("overwrite").parquet(f"{self.place}/rows/batch={number}")

    def run(self, files_per_batch: int = 1) -> None:
        """Takes in what is there; a batch that is repeated after a failure overwrites itself. Nothing is read for a proof
        that doesn't answer the question."""
        if not all(self.question.answered_by(self.proof, self.key).values()):
            return
        q = self.source(files_per_batch).writeStream.foreachBatch(self._batch).option("checkpointLocation", f"{self.place}/checkpoint").trigger(availableNow=True).start()
        q.awaitTermination()

    def finish(self) -> Verdict:
        ok = self.question.answered_by(self.proof, self.key)
        if not all(ok.values()):
            return judge(ok, {})
        (hr, _), (hs, _) = self.proof.headers["r"], self.proof.headers["s"]
        read = lambda what: self.spark.read.parquet(f"{self.place}/{what}").drop("batch")
        rules = {
            "seal_r": C.root_rule(C.leaves(self.proof.sections["rows_r"], hr, "seq"), None, hr),
            "seal_s": C.root_rule(read("leaves"), None, hs),
            "marks_once": C.single_rule(self.r, self.proof.sections["marks_r"]),
            "marks": C.mark_rule(self.r, read("keys")),
        }
        return judge(ok, rules, read("rows"))
