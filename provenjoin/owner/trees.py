"""What the owner publishes: sealed relations and key trees.

A key tree is a Merkle tree over rows sorted by a key, packed full from the left, so that
its shape follows from the number of rows and the fan-out: row ``pos`` has the ancestor
(pos - 1) div f^k on level k. A sealed relation is the same over the rows' fixed order. Both
are ordinary tables: rows by position, and nodes by level. Only the root comes to the
driver, to be signed.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from provenjoin.functions import canon
from provenjoin.functions.signing import Signer
from provenjoin.operators.order import ordered
from provenjoin.sources.store import keep

FANOUT = 1024


@dataclass
class Sealed:
    """header, signature; rows: pos, key, row, leaf; nodes: level, idx, digest of the levels from 1 up; groups: key,
    first and last position of every distinct key of a tree."""

    header: dict
    signature: str
    rows: DataFrame
    nodes: DataFrame | None = None
    row_schema: object = field(default=None, repr=False)
    groups: DataFrame | None = field(default=None, repr=False)

    @property
    def n(self) -> int:
        return self.header["n"]

    @property
    def fanout(self) -> int:
        return self.header["fanout"]

    @property
    def is_tree(self) -> bool:
        return self.header["kind"] == "tree"


def height(n: int, fanout: int) -> int:
    """Levels above the leaves: 0 for one row or none."""
    h, size = 0, n
    while size > 1:
        h, size = h + 1, -(-size // fanout)
    return h


def parents(level: DataFrame, fanout: int, how: str, extra: list[Column] | None = None) -> DataFrame:
    """(idx, digest) of the next level up, from (idx, digest). A node gathers at most ``fanout`` digests."""
    sorted_children = F.transform(F.array_sort(F.collect_list(F.struct("idx", "digest"))), lambda c: c["digest"])
    return level.groupBy(F.floor(F.col("idx") / fanout).alias("idx")).agg(canon.node(sorted_children, how).alias("digest"), *(extra or []))


def leaf_digest(row_schema, key: Column, how: str, row: str = "row") -> Column:
    return canon.leaf(canon.digest(canon.canon(row, row_schema), how), key, how)


def key_groups(rows: DataFrame) -> DataFrame:
    """(key, first, last) position of every distinct key: heavy keys collapse before any shuffle."""
    return rows.groupBy("key").agg(F.min("pos").alias("first"), F.max("pos").alias("last"))


def _publish(df: DataFrame, relation: str, key: str | None, order: list, signer: Signer, fanout: int, how: str, version: int, more: dict | None = None) -> Sealed:
    cols = [F.col(f"`{c}`") for c in df.columns]
    if key:
        held = df.where(F.expr(key).isNotNull()).select(F.expr(key).alias("key"), F.struct(*cols).alias("row"))
    else:
        held = df.select(F.struct(*cols).alias("row"), *[F.expr(c).alias(f"_o{i}") for i, c in enumerate(order)])
    schema = held.schema["row"].dataType
    held = held.withColumn("_d", canon.digest(canon.canon("row", schema), how))
    rows = ordered(held, ["key", "_d"] if key else [*[f"_o{i}" for i in range(len(order))], "_d"], f"{'tree' if key else 'seal'}-{relation}").positions("pos")
    rows = rows.withColumn("key", F.col("key") if key else F.col("pos"))
    rows = rows.select("pos", "key", "row", canon.leaf(F.col("_d"), F.col("key"), how).alias("leaf"), "_part")
    n, low, high = rows.agg(F.count(F.lit(1)), F.min("key").cast("string"), F.max("key").cast("string")).first()
    levels, level = [], rows.select((F.col("pos") - 1).alias("idx"), F.col("leaf").alias("digest"))
    for k in range(1, height(n, fanout) + 1):
        level = keep(parents(level, fanout, how), f"level{k}-{relation}")
        levels.append(level.select(F.lit(k).alias("level"), "idx", "digest"))
    nodes = None
    for x in levels:
        nodes = x if nodes is None else nodes.unionByName(x)
    root = level.first()["digest"] if n else canon.empty_root(how)
    header = {
        "format": 1, "canon": canon.VERSION, "relation": relation, "version": version, "kind": "tree" if key else "seal", "key": key or "pos", "n": n,
        "null_keys": df.where(F.expr(key).isNull()).count() if key else 0, "fanout": fanout, "hash": how, "schema": schema.simpleString(), "low": low, "high": high, "root": root, **(more or {}),
    }
    groups = keep(key_groups(rows), f"keys-{relation}") if key else None
    return Sealed(header, signer.sign(header, how), rows, nodes, schema, groups)


def seal_relation(df: DataFrame, relation: str, order_by: list[str], signer: Signer, fanout: int = FANOUT, how: str = "sha256", version: int = 1) -> Sealed:
    """Signs a relation in a fixed order (``order_by``, then the row's digest; rows equal in all columns are interchangeable)."""
    return _publish(df, relation, None, order_by, signer, fanout, how, version)


def build_key_tree(df: DataFrame, relation: str, key: str, signer: Signer, fanout: int = FANOUT, how: str = "sha256", version: int = 1, more: dict | None = None) -> Sealed:
    """Signs a relation by a tree over the SQL expression ``key``. Rows with a null key are outside it, counted in the
    header. more: further fields that the header signs."""
    return _publish(df, relation, key, [], signer, fanout, how, version, more)


def append_above(tree: Sealed, df: DataFrame, signer: Signer) -> Sealed:
    """A new version with rows added; the owner rebuilds from the old rows and the new."""
    old = tree.rows.select("row.*")
    h = tree.header
    build = build_key_tree if tree.is_tree else None
    if build is None:
        raise ValueError("only key trees take appended rows")
    return build(old.unionByName(df.select(*old.columns)), h["relation"], h["key"], signer, h["fanout"], h["hash"], h["version"] + 1)
