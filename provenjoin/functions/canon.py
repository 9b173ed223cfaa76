"""Canonical text of a row and its digests.

Every attribute is a type tag, its length in bytes and its text, so no two different rows
share a text; null has a tag of its own; -0.0 is 0.0 and there is one NaN. Digests are
lower-case hex. Tags keep leaves, inner nodes and empty relations apart.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

VERSION = 1
_TAGS = {T.StringType: "s", T.DoubleType: "d", T.FloatType: "d", T.DecimalType: "m", T.BooleanType: "b", T.DateType: "t", T.TimestampType: "z", T.TimestampNTZType: "z", T.BinaryType: "x"}


def digest(text: Column, how: str = "sha256") -> Column:
    if how not in ("sha256", "sha1"):
        raise ValueError(f"unknown hash {how}")
    return F.sha2(text, 256) if how == "sha256" else F.sha1(text)


def digest_bytes(how: str = "sha256") -> int:
    return 32 if how == "sha256" else 20


def attribute(value: Column, kind: T.DataType) -> Column:
    """Canonical text of one value."""
    if isinstance(kind, (T.ArrayType, T.MapType, T.StructType)):
        if isinstance(kind, T.MapType):
            value = F.array_sort(F.map_entries(value))
        elif isinstance(kind, T.ArrayType) and isinstance(kind.elementType, (T.FloatType, T.DoubleType)):
            value = F.transform(value, lambda x: x + 0.0)
        tag, text = "c", F.to_json(F.struct(value.alias("v")))
    elif isinstance(kind, (T.DoubleType, T.FloatType)):
        tag, text = "d", (value + 0.0).cast("string")
    elif isinstance(kind, T.BinaryType):
        tag, text = "x", F.hex(value)
    else:
        tag, text = _TAGS.get(type(kind), "i"), value.cast("string")
    return F.coalesce(F.concat(F.lit(tag), F.octet_length(text).cast("string"), F.lit(":"), text, F.lit(";")), F.lit("n;"))


def canon(row: str, schema: T.StructType) -> Column:
    """Canonical text of the struct column ``row``."""
    return F.concat(*[attribute(F.col(f"{row}.`{f.name}`"), f.dataType) for f in schema])


def leaf(row_digest: Column, key: Column, how: str = "sha256") -> Column:
    return digest(F.concat(F.lit("L:"), row_digest, F.lit(":"), key.cast("string")), how)


def node(children: Column, how: str = "sha256") -> Column:
    """children: array of digests in order."""
    return digest(F.concat(F.lit("N:"), F.array_join(children, "")), how)


def empty_root(how: str = "sha256") -> str:
    import hashlib

    return hashlib.new(how, b"E:").hexdigest()
