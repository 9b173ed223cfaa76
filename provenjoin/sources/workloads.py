"""The experiment workloads over the given tables: sealed relations and key trees, published once a session."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from provenjoin.functions.signing import PublicKey, make_signer
from provenjoin.owner.trees import FANOUT, Sealed, build_key_tree, seal_relation
from provenjoin.sources.store import Tables

CENTS = "cast(round({} * 100) as bigint)"

#: The order in which each relation is sealed.
ORDER = {"customer": ["c_custkey"], "supplier": ["s_suppkey"], "orders": ["o_orderkey"], "lineitem": ["l_orderkey", "l_linenumber"], "part": ["p_partkey"], "events": ["event_id"], "labels": ["doc_id"], "documents": ["doc_id"], "nation": ["n_nationkey"], "embeddings": ["vec_id"], "pages": ["page_id"]}


@dataclass
class Owner:
    """A data owner's publications over one folder of tables, or over tables that are given by name."""

    spark: SparkSession
    at: str
    fanout: int = FANOUT
    how: str = "sha256"
    given: dict[str, DataFrame] = field(default_factory=dict)
    _made: dict = field(default_factory=dict)
    _proofs: dict = field(default_factory=dict)

    def table(self, name: str) -> DataFrame:
        return self.given[name] if name in self.given else getattr(Tables(self.spark, self.at), name)

    def named(self, name: str, where: str | None = None) -> str:
        """The name that a publication is signed under; a selection is a relation of its own."""
        return f"{name} where {where}" if where else name

    def seal(self, name: str, where: str | None = None) -> Sealed:
        key = ("seal", name, where)
        if key not in self._made:
            df = self.table(name)
            self._made[key] = seal_relation(df.where(where) if where else df, self.named(name, where), ORDER.get(name, ["id"]), make_signer(), self.fanout, self.how)
        return self._made[key]

    def tree(self, name: str, key_text: str, where: str | None = None, fanout: int | None = None) -> Sealed:
        key = ("tree", name, key_text, where, fanout)
        if key not in self._made:
            df = self.table(name)
            self._made[key] = build_key_tree(df.where(where) if where else df, self.named(name, where), key_text, make_signer(), fanout or self.fanout, self.how)
        return self._made[key]

    def memo(self, key: tuple, make):
        """A proof or another server's product, made once unless ``forget`` comes between."""
        if key not in self._proofs:
            self._proofs[key] = make()
        return self._proofs[key]

    def forget(self) -> None:
        """Drops proofs, so that the next query makes its own; publications stay."""
        self._proofs.clear()


def public_key() -> PublicKey:
    return make_signer().public


def state_of(spark: SparkSession, at: str) -> str:
    """Names, sizes and times of the files under a folder, by Spark's file systems."""
    path = spark._jvm.org.apache.hadoop.fs.Path(at)
    fs = path.getFileSystem(spark._jsc.hadoopConfiguration())
    found = [f"{x.getPath().getName()}:{x.getLen()}:{x.getModificationTime()}" for x in fs.listStatus(path)]
    return ",".join(sorted(found))


@lru_cache(maxsize=8)
def _owner(application: str, at: str, fanout: int, state: str) -> Owner:
    return Owner(SparkSession.getActiveSession(), at, fanout)


def owner(spark: SparkSession, at: str, fanout: int = FANOUT) -> Owner:
    """The owner of a folder of tables; another one once its files change."""
    return _owner(f"{spark.sparkContext.applicationId}", at, fanout, state_of(spark, at))


def padding(width: int, columns: int):
    """A filler that brings a row of so many 8-byte columns to ``width`` bytes."""
    return F.rpad(F.lit("x"), max(1, width - 8 * columns), "x").alias("pad")


def _draw(seed: int):
    """A standard normal value of each id, from hashes alone: the same however the rows are split or made anew."""
    even = lambda salt: (F.shiftrightunsigned(F.xxhash64("id", F.lit(seed), F.lit(salt)), 11) + 0.5) / float(1 << 53)
    return F.sqrt(-2 * F.log(even(1))) * F.cos(2 * 3.141592653589793 * even(2))


def _normal(mean: float, seed: int):
    return F.round(mean + 1e6 * _draw(seed)).cast("long")


def _foreign(n_s: int, seed: int):
    """A normal value snapped to a primary key that ``_primary`` makes."""
    step = 10_000_000 / n_s
    return (F.least(F.greatest(F.round((5e6 + 1e6 * _draw(seed)) / step), F.lit(1)), F.lit(n_s)) * step).cast("long")


def _primary(n: int):
    """Distinct and even over 1 .. 10^7."""
    return (F.col("id") * (10_000_000 / n)).cast("long")


def synthetic(spark: SparkSession, n_r: int, n_s: int, width: int = 128, seed: int = 11) -> dict[str, DataFrame]:
    """R and S as the binary experiments draw them: S.a1 a primary key, R.a1 a foreign key, R.a2 and S.a2 normal
    around 3 and 7 million. Rows are ``width`` bytes."""
    s = spark.range(1, n_s + 1).select("id", _primary(n_s).alias("a1"), _normal(7e6, seed).alias("a2"), padding(width, 3))
    r = spark.range(1, n_r + 1).select("id", _foreign(n_s, seed + 1).alias("a1"), _normal(3e6, seed + 2).alias("a2"), padding(width, 3))
    return {"r": r, "s": s}


def synthetic_three(spark: SparkSession, n_r: int, n_s: int, width: int = 128, seed: int = 21) -> dict[str, DataFrame]:
    """R, S and T of the three-way experiments: R.a1 and T.b1 primary keys that S.a1 and S.b1 refer to; R.a2 and S.b2
    normal around 4 million, S.a2 and T.b2 around 7. T is as large as R."""
    end = lambda c, mean, at: spark.range(1, n_r + 1).select("id", _primary(n_r).alias(f"{c}1"), _normal(mean, at).alias(f"{c}2"), padding(width, 3))
    s = spark.range(1, n_s + 1).select("id", _foreign(n_r, seed + 1).alias("a1"), _normal(7e6, seed + 2).alias("a2"), _foreign(n_r, seed + 3).alias("b1"), _normal(4e6, seed + 4).alias("b2"), padding(width, 5))
    return {"r": end("a", 4e6, seed), "s": s, "t": end("b", 7e6, seed + 5)}
