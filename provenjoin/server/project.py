"""Attribute trees: a row's digest is a Merkle root over its attributes, so a proof can leave attributes out.

The tree is binary over the schema's order. A projected row has the kept attributes and
one hash for every largest subtree without any; the number of those is at most twice the
logarithm of the number of attributes for each hidden run.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from provenjoin.functions import canon
from provenjoin.functions.attributes import hidden_parts, subtree
from provenjoin.functions.signing import Signer
from provenjoin.operators.order import ordered
from provenjoin.owner.trees import FANOUT, Sealed, build_key_tree
from provenjoin.proof import Proof
from provenjoin.server import exposure as X


def texts(schema: T.StructType, row: str = "row"):
    return lambda i: canon.attribute(F.col(f"{row}.`{schema[i].name}`"), schema[i].dataType)


def attribute_tree(df: DataFrame, relation: str, key: str, signer: Signer, fanout: int = FANOUT, how: str = "sha256") -> Sealed:
    """A key tree over rows of the key's column, the attribute root, and the row itself for the server's use."""
    schema = df.schema
    root = subtree(0, len(schema), texts(schema, "_row"), how)
    held = df.select(F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("_row"), F.expr(key).alias("k"))
    tree = build_key_tree(held.select("k", root.alias("attributes")), relation, "k", signer, fanout, how, more={"attributes": schema.json(), "attribute_key": key})
    return tree, held.select("k", root.alias("attributes"), F.col("_row").alias("full")).dropDuplicates(["k", "attributes"])


def project(tree: Sealed, full: DataFrame, shown: DataFrame, schema: T.StructType, keep: list[str], key_columns: list[str], how: str) -> DataFrame:
    """(pos, kept: struct, hashes: array) for partner rows; boundary rows keep the key's columns only."""

    def form(names: list[str]) -> Column:
        ids = {i for i, f in enumerate(schema) if f.name in names}
        parts = hidden_parts(len(schema), ids)
        kept = F.struct(*[(F.col(f"full.`{f.name}`") if f.name in names else F.lit(None).cast(f.dataType)).alias(f.name) for f in schema if f.name in keep or f.name in key_columns])
        hashes = F.array(*[subtree(a, z, texts(schema, "full"), how) for a, z in parts]) if parts else F.array().cast("array<string>")
        return F.struct(kept.alias("kept"), hashes.alias("hashes"))

    rows = tree.rows.join(shown, "pos").select("pos", "is_partner", "row.*").join(full, ["k", "attributes"])
    return rows.select("pos", "is_partner", F.when(F.col("is_partner"), form([*keep, *key_columns])).otherwise(form(key_columns)).alias("p")).select("pos", "is_partner", "p.*")


def projected(method: str, r: tuple[Sealed, DataFrame], s: tuple[Sealed, DataFrame], shown: dict[str, DataFrame], kept: dict[str, tuple[str, ...]], terms: dict) -> Proof:
    sections = {}
    for x, (tree, full) in (("r", r), ("s", s)):
        schema = full.schema["full"].dataType
        sections |= {f"rows_{x}": project(tree, full, shown[x], schema, list(kept[x]), list(kept[f"{x}_key"]), tree.header["hash"]), f"digests_{x}": X.digest_cover(tree, shown[x])}
    return Proof(method, {x: (t.header, t.signature) for x, (t, _) in (("r", r), ("s", s))}, sections, {"kept": kept, **terms})


def prove_projected(r: tuple[Sealed, DataFrame], s: tuple[Sealed, DataFrame], kept: dict[str, tuple[str, ...]]) -> Proof:
    """Two-index merge that sends only the kept attributes. r, s: from ``attribute_tree``; kept: attributes to show of
    partners by side, and under r_key and s_key those of the join key, which boundary rows show as well."""
    shown = dict(zip(("r", "s"), X.shown_in_both(r[0], s[0]), strict=True))
    return projected("projected", r, s, shown, kept, {})


def prove_theta_projected(r: tuple[Sealed, DataFrame], s: tuple[Sealed, DataFrame], reach: tuple[str, str], kept: dict[str, tuple[str, ...]]) -> Proof:
    """Theta join where a key of R reaches over an interval of S's keys (``reach``, over R's key attributes). All of R
    is shown, rows without a partner by their key attributes only; of S the partners, boundary rows by key, and
    digests for whole ranges that no row of R reaches."""
    (tree_r, full_r), (tree_s, _) = r, s
    ends = full_r.select("full.*", F.col("k").alias("_k"), F.col("attributes").alias("_a")).select("_k", "_a", F.expr(reach[0]).alias("lo"), F.expr(reach[1]).alias("hi"))
    own = X.keep(tree_r.rows.select("pos", F.col("row.k").alias("_k"), F.col("row.attributes").alias("_a")).join(ends, ["_k", "_a"]).select("pos", "lo", "hi"), "reaches")
    shown_s = X.shown_for_intervals(tree_s, own, n_spans=tree_r.n)
    # a row of R has a partner if a key of S lies in its interval: the last key up to the end is not below the start
    kind = tree_s.rows.schema["key"].dataType
    point = lambda c, none: F.when(F.col(c).isNull(), F.struct(F.lit(none).alias("t"), F.lit(None).cast(kind).alias("k"))).otherwise(F.struct(F.lit(1).alias("t"), F.col(c).cast(kind).alias("k")))
    keys = X.distinct_keys(tree_s.rows).select(point("key", 0).alias("at"), F.lit(0).alias("kind"), point("key", 0).alias("key"), F.lit(None).cast("long").alias("pos"), point("key", 0).alias("lo"))
    asks = own.select(point("hi", 2).alias("at"), F.lit(1).alias("kind"), F.lit(None).cast(keys.schema["key"].dataType).alias("key"), "pos", point("lo", 0).alias("lo"))
    at = ordered(keys.unionByName(asks), ["at", "kind"], "reaches", X.bound(tree_r.n, tree_s.n)).before("key").rows.where("kind = 1")
    shown_r = X.keep(at.select("pos", F.coalesce(F.col("key_before") >= F.col("lo"), F.lit(False)).alias("is_partner")), "shown")
    return projected("theta_projected", r, s, {"r": shown_r, "s": shown_s}, kept, {"reach": reach})
