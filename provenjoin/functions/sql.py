"""Functions for SQL: digests as the trees make them, proof sizes, and a table function over a proof's headers.

``canon.canon`` makes the canonical text of a row; it needs the row's schema and so is a function of
DataFrames only. What it gives can be passed on to these.
"""

from __future__ import annotations

import json

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

HEADERS = "side string, relation string, kind string, key string, version long, n long, root string, signed boolean"

#: Name, parameters, type and body of each function.
FUNCTIONS = (
    ("row_digest", "canonical STRING", "STRING", "sha2(canonical, 256)"),
    ("leaf_digest", "row_digest STRING, key STRING", "STRING", "sha2(concat('L:', row_digest, ':', key), 256)"),
    ("node_digest", "children ARRAY<STRING>", "STRING", "sha2(concat('N:', array_join(children, '')), 256)"),
    ("attribute_text", "tag STRING, value STRING", "STRING", "coalesce(concat(tag, octet_length(value), ':', value, ';'), 'n;')"),
    ("proof_bytes", "n_rows BIGINT, width BIGINT, n_ranks BIGINT, n_marks BIGINT, n_digests BIGINT, n_headers BIGINT", "BIGINT", "n_rows * width + 4 * n_ranks + (n_marks + 7) div 8 + 32 * n_digests + 132 * n_headers"),
)


class ProofHeaders:
    """proof_headers(manifest, modulus): a row for each signed header of a proof folder's manifest, with whether the
    signature holds under the public key (modulus in decimal digits). It reads no sections: rows of a proof are
    released by a verdict only."""

    def eval(self, manifest: str, modulus: str):
        from provenjoin.functions.signing import PublicKey

        key = PublicKey(int(modulus))
        for side, (h, signature) in sorted(json.loads(manifest)["headers"].items()):
            yield side, h["relation"], h["kind"], h["key"], h["version"], h["n"], h["root"], key.accepts(h, signature, h["hash"])


def register(spark: SparkSession) -> None:
    """Makes the functions known to the session's SQL."""
    for name, parameters, kind, body in FUNCTIONS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({parameters}) RETURNS {kind} RETURN {body}")
    spark.udtf.register("proof_headers", udtf(ProofHeaders, returnType=HEADERS))
