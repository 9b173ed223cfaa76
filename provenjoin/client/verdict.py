"""A verdict, and a result that stays shut until the verdict is in."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class Rejected(Exception):
    """The proof does not hold; ``failed`` names the checks."""

    def __init__(self, failed: list[str]):
        super().__init__(f"proof rejected: {', '.join(failed)}")
        self.failed = failed


@dataclass
class Verdict:
    """Counts of violations by check; signature checks are counted on the driver, the rest in one job."""

    found: dict[str, int]
    _result: DataFrame | None = None
    handed: DataFrame | None = None
    costs: dict[str, float] = field(default_factory=dict)

    @property
    def failed(self) -> list[str]:
        return [k for k, n in self.found.items() if n]

    @property
    def accepted(self) -> bool:
        return not self.failed

    def result(self) -> DataFrame:
        if self.failed:
            raise Rejected(self.failed)
        return self._result


def judge(signatures: dict[str, bool], rules: dict[str, DataFrame], result: DataFrame | None = None, handed: DataFrame | None = None) -> Verdict:
    """``costs`` has the signature checks made and the seconds that the rules took."""
    began = time.monotonic()
    found = {k: int(not ok) for k, ok in signatures.items()}
    if rules and not any(found.values()):
        parts = [df.select(F.lit(k).alias("k"), F.col("bad").cast("long").alias("bad")) for k, df in rules.items()]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        found |= {r.k: r.bad for r in out.collect()}
    costs = {"signatures": sum(k.startswith("signature") for k in signatures), "rules": len(rules), "seconds": round(time.monotonic() - began, 3)}
    return Verdict(found, result, handed, costs)
