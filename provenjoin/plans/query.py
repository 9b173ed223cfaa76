"""A small query builder: what is joined on what, under which selections. It picks the method with the least
estimated proof among those that the published structures allow, proves, and checks against its own question."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame

from provenjoin.client import check as K
from provenjoin.client.question import KINDS, Asked, Question
from provenjoin.client.verdict import Verdict
from provenjoin.functions.canon import digest_bytes
from provenjoin.functions.signing import PublicKey
from provenjoin.owner.trees import Sealed
from provenjoin.plans import planner
from provenjoin.proof import Proof
from provenjoin.server import prove as P


@dataclass(frozen=True)
class Query:
    """Query((orders_seal, orders_tree)).join((customer_tree,), on=(r_key, s_key)).where(...).select(...).

    Each side is everything published of the relation: a sealed relation, key trees, or both. matched: the shares of
    either side's rows that have a partner, if known; widths: bytes a row. least: the oldest versions that will do."""

    r: tuple[Sealed, ...]
    s: tuple[Sealed, ...] = ()
    on: tuple[str, str] | None = None
    band: int = 0
    conditions: tuple[str, ...] = ()
    columns: tuple[str, ...] = ()
    widths: tuple[int, int] = (128, 128)
    matched: tuple[float, float] = (1.0, 1.0)
    least: tuple[int, int] = (1, 1)
    method: str | None = None

    def join(self, s: tuple[Sealed, ...], on: tuple[str, str], band: int = 0) -> Query:
        return replace(self, s=s, on=on, band=band)

    def where(self, condition: str) -> Query:
        return replace(self, conditions=(*self.conditions, condition))

    def select(self, *columns: str) -> Query:
        return replace(self, columns=columns)

    def using(self, method: str) -> Query:
        """By a given method instead of the cheapest."""
        return replace(self, method=method)

    def expecting(self, matched: tuple[float, float], widths: tuple[int, int] = (128, 128)) -> Query:
        return replace(self, matched=matched, widths=widths)

    def published(self, side: str, kind: str) -> Sealed | None:
        """The side's tree on its join key, or its seal."""
        key = self.on[0 if side == "r" else 1]
        for x in self.r if side == "r" else self.s:
            if (x.is_tree and kind == "tree" and x.header["key"] == key) or (kind == "seal" and not x.is_tree):
                return x
        return None

    def methods(self) -> dict[str, float]:
        """Estimated proof bytes of the methods that the published structures allow."""
        some = lambda side: self.published(side, "tree") or self.published(side, "seal")
        if some("r") is None or some("s") is None:
            return {}
        a, b = (planner.Side(some(x).n, w, m) for x, w, m in zip("rs", self.widths, self.matched, strict=True))
        tree = self.published("s", "tree") or self.published("r", "tree")
        fanout, digest = (tree.fanout, digest_bytes(tree.header["hash"])) if tree else (2, 32)
        costs = planner.binary_costs(a, b, fanout, digest) | {"hash": planner.index_free(a, b) - planner.RANK * (a.n + b.n)}
        needs = {"two_index": ("tree", "tree"), "one_index": ("seal", "tree"), "probe_loop": ("seal", "tree"), "index_free": ("seal", "seal"), "hash": ("seal", "seal"), "ship_all": ("seal", "seal")}
        banded = {"two_index", "one_index", "index_free"}
        return {k: costs[k] for k, (x, y) in needs.items() if self.published("r", x) and self.published("s", y) and (not self.band or k in banded)}

    def chosen(self) -> str:
        allowed = self.methods()
        if not allowed or (self.method and self.method not in allowed):
            raise ValueError(f"no published structures for {self.method or 'any method'}")
        return self.method or planner.cheapest(allowed)

    def explain(self) -> str:
        mine = self.chosen()
        return "\n".join(f"{'*' if k == mine else ' '} {k}: {v:,.0f} bytes" for k, v in sorted(self.methods().items(), key=lambda x: x[1]))

    def question(self) -> Question:
        method = self.chosen()
        sides = {x: Asked(self.published(x, kind).header["relation"], self.on[i], self.least[i]) for i, (x, kind) in enumerate(KINDS[method].items())}
        return Question(method, sides, self.band)

    def prove(self) -> Proof:
        method, (a, b) = self.chosen(), self.on
        tree, seal = (lambda x: self.published(x, "tree")), (lambda x: self.published(x, "seal"))
        if method == "two_index":
            return P.prove_two_index(tree("r"), tree("s"), self.band)
        if method == "one_index":
            return P.prove_one_index(seal("r"), a, tree("s"), self.band)
        if method == "probe_loop":
            return P.prove_probe_loop(seal("r"), a, tree("s"))
        if method == "ship_all":
            return P.prove_ship_all(seal("r"), a, seal("s"), b)
        return P.prove_index_free(seal("r"), a, seal("s"), b, self.band, ranks=method == "index_free")

    def answer(self, key: PublicKey) -> tuple[Verdict, DataFrame]:
        verdict = K.check(self.prove().sent(), key, self.question())
        out = verdict.result()
        for c in self.conditions:
            out = out.where(c)
        return verdict, out.select(*self.columns) if self.columns else out
