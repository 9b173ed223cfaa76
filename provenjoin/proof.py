"""A proof: signed headers and sections, each a table; written as a folder and read back."""

from __future__ import annotations

import json
import uuid
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from provenjoin.functions.canon import attribute, digest_bytes
from provenjoin.sources.store import keep, shared_dir

RANK_BYTES, COUNT_BYTES = 4, 4


@dataclass
class Proof:
    """method; headers: side -> (header, signature); sections: name -> table; terms: what was asked (keys, band, range)."""

    method: str
    headers: dict[str, tuple[dict, str]]
    sections: dict[str, DataFrame]
    terms: dict = field(default_factory=dict)

    def sent(self) -> Proof:
        """The proof after it went through storage, as a client gets it. Sections are written side by side."""
        with ThreadPoolExecutor(4) as pool:
            kept = dict(zip(self.sections, pool.map(lambda x: keep(x[1], f"proof-{x[0]}"), self.sections.items()), strict=True))
        return Proof(self.method, self.headers, kept, self.terms)

    def manifest(self) -> str:
        return json.dumps({"method": self.method, "headers": self.headers, "sections": {k: v.schema.json() for k, v in self.sections.items()}, "terms": self.terms})

    def write(self, path: str) -> None:
        spark = next(iter(self.sections.values())).sparkSession
        for name, df in self.sections.items():
            df.write.parquet(f"{path}/{name}")
        spark.createDataFrame([(self.manifest(),)], "value string").coalesce(1).write.text(f"{path}/manifest")

    @staticmethod
    def read(spark: SparkSession, path: str) -> Proof:
        from pyspark.sql.types import StructType

        m = json.loads(spark.read.text(f"{path}/manifest").first()[0])
        sections = {k: spark.read.schema(StructType.fromJson(json.loads(s))).parquet(f"{path}/{k}") for k, s in m["sections"].items()}
        return Proof(m["method"], {k: tuple(v) for k, v in m["headers"].items()}, sections, m["terms"])

    def replaced(self, **sections: DataFrame) -> Proof:
        """A copy with some sections swapped: what an adversary sends."""
        return Proof(self.method, dict(self.headers), {**self.sections, **sections}, dict(self.terms))


def new_place(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"


def proof_counts(proof: Proof) -> dict[str, int]:
    """Rows of every section, and marks, in one job."""
    parts = [df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(k).alias("k"), "n") for k, df in proof.sections.items()]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return {r.k: r.n for r in out.collect()}


def proof_size(counts: dict[str, int], headers: dict, width_r: int, width_s: int, signature: int = 128) -> int:
    """Bytes in the reference's accounting: rows at their width, 4 a rank and a count, a digest's own bytes, a bit a mark, signatures."""
    how = next(iter(headers.values()))[0]["hash"]
    widths = {"rows_r": width_r, "rows_s": width_s, "rows_t": width_s, "ranks": RANK_BYTES, "ranks_t": RANK_BYTES, "digests_r": digest_bytes(how), "digests_s": digest_bytes(how), "digests_t": digest_bytes(how)}
    bits = sum(n for k, n in counts.items() if k.startswith("marks"))
    return sum(widths.get(k, 0) * n for k, n in counts.items()) + (bits + 7) // 8 + len(headers) * (signature + COUNT_BYTES)


def row_bytes(row: str, schema) -> Column:
    """Bytes of a row in the reference's accounting: 8 for a number or time, the octets of a text, 1 for a flag, the
    canonical text of anything nested."""
    out = F.lit(0)
    for f in schema:
        c, kind = F.col(f"{row}.`{f.name}`"), f.dataType
        if isinstance(kind, (T.StringType, T.BinaryType)):
            n = F.octet_length(c)
        elif isinstance(kind, (T.ArrayType, T.MapType, T.StructType)):
            n = F.octet_length(attribute(c, kind))
        else:
            n = F.lit(1 if isinstance(kind, T.BooleanType) else 8)
        out = out + F.coalesce(n, F.lit(1))
    return out.cast("long")


def measured_size(proof: Proof, signature: int = 128) -> int:
    """Bytes of a proof with the rows' own widths, in one job."""
    how = next(iter(proof.headers.values()))[0]["hash"]
    parts = None
    for name, df in proof.sections.items():
        if name.startswith("rows"):
            n = F.coalesce(F.sum(row_bytes("row", df.schema["row"].dataType)), F.lit(0)) if "row" in df.columns else F.coalesce(F.sum(row_bytes("kept", df.schema["kept"].dataType) + digest_bytes(how) * F.size("hashes")), F.lit(0))
        elif name.startswith("marks"):
            n = F.ceil(F.count(F.lit(1)) / 8)
        else:
            n = F.count(F.lit(1)) * (RANK_BYTES if name.startswith("ranks") else digest_bytes(how))
        one = df.agg(n.cast("long").alias("n"))
        parts = one if parts is None else parts.unionByName(one)
    return sum(r.n for r in parts.collect()) + len(proof.headers) * (signature + COUNT_BYTES)
