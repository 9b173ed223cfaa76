"""Tables that an owner or server has written: they end lineage and fix an order once sampled."""

from __future__ import annotations

import tempfile
import threading
import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. A temporary one only where driver and executors are one process."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isDefined():
            return held.get()
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        at = tempfile.mkdtemp(prefix="shared-")
        spark.sparkContext.setCheckpointDir(at)
    return at


_FREED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_writers: dict[SparkSession, list] = {}
_lock = threading.Lock()


@contextmanager
def freeing(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of a write go at its end, not when the driver next happens to collect its garbage. The setting is
    put back by the last of the writes that overlap."""
    with _lock:
        held = _writers.setdefault(spark, [0, spark.conf.get(_FREED, "false")])
        held[0] += 1
        spark.conf.set(_FREED, "true")
    try:
        yield
    finally:
        with _lock:
            held[0] -= 1
            if not held[0]:
                spark.conf.set(_FREED, _writers.pop(spark)[1])


#: Lists of what is kept inside ``passing``, the innermost last.
_passing: list[list[DataFrame]] = []


def keep(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` under the shared folder and read it back. Digests are hex, which zstd packs to half."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    with freeing(spark):
        df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_at = path
    if _passing:
        _passing[-1].append(out)
    return out


@contextmanager
def passing() -> Iterator[None]:
    """Deletes at its end what is kept inside it. Publications are to be made before."""
    _passing.append([])
    try:
        yield
    finally:
        discard(*_passing.pop())


def discard(*tables: DataFrame) -> None:
    """Delete kept tables that no later plan reads."""
    for df in tables:
        path = getattr(df, "_written_at", None)
        if path:
            p = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(p, True)


@dataclass
class Tables:
    """The driver's tables in one folder."""

    spark: SparkSession
    at: str

    def __getattr__(self, name: str) -> DataFrame:
        if name.startswith("_"):
            raise AttributeError(name)
        return self.spark.read.parquet(f"{self.at}/{name}.parquet")
