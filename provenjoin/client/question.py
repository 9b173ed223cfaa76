"""What a client asks.

The client makes it, and every check takes keys, ranges, bands, predicates, kept attributes and
the number of inputs from it alone. What a server says it answered (``Proof.method``, ``Proof.terms``)
is compared with the question and used for nothing else.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, replace

from provenjoin.functions.signing import PublicKey
from provenjoin.proof import Proof

#: How each method's inputs must be signed, by side, and the sections that a proof of it must have.
KINDS: dict[str, dict[str, str]] = {
    "range": {"s": "tree"},
    "one_index": {"r": "seal", "s": "tree"},
    "two_index": {"r": "tree", "s": "tree"},
    "index_free": {"r": "seal", "s": "seal"},
    "hash": {"r": "seal", "s": "seal"},
    "theta": {"r": "seal", "s": "seal"},
    "ship_all": {"r": "seal", "s": "seal"},
    "probe_loop": {"r": "seal", "s": "tree"},
    "theta_projected": {"r": "tree", "s": "tree"},
    "projected": {"r": "tree", "s": "tree"},
    "two_index_on_demand": {"r": "tree", "s": "tree"},
    "one_index_on_demand": {"r": "tree", "s": "seal"},
    "index_free_on_demand": {"r": "seal", "s": "seal"},
    "last_one_index": {"t": "tree"},
    "last_index_free": {"t": "seal"},
    "ranked": {"r": "tree", "s": "tree"},
    "whole": {"s": "seal"},
}
EXTRA = {"one_index": ("ranks",), "index_free": ("ranks", "marks_r", "marks_s"), "hash": ("marks_r", "marks_s"), "theta": ("marks_r", "marks_s"), "one_index_on_demand": ("ranks",), "index_free_on_demand": ("ranks", "marks_r", "marks_s"), "last_index_free": ("ranks", "ranks_t", "marks_t"), "last_one_index": ("ranks",), "sync": ("ranks", "marks_s"), "ranked": ("ranks", "marks_r", "marks_s")}


@dataclass(frozen=True)
class Asked:
    """One input: the signed name of the relation, the attribute it is joined by, and the oldest version that will do."""

    relation: str
    key: str
    version: int = 1


def plain(value):
    """The form that a value has after JSON."""
    return json.loads(json.dumps(value))


@dataclass(frozen=True)
class Question:
    """method, and an ``Asked`` for each side; the rest as the method needs."""

    method: str
    sides: dict[str, Asked]
    band: int = 0
    key_range: tuple | None = None
    reach: tuple[str, str] | None = None
    predicate: str | None = None
    kept: dict[str, tuple[str, ...]] | None = None
    ranges: dict[str, tuple] | None = None
    join: dict[str, str] | None = None

    def key(self, side: str) -> str:
        return self.sides[side].key

    def kind(self, side: str) -> str:
        if self.method == "sync":
            return "seal" if side == "s" else "tree"
        return KINDS[self.method][side]

    def at_least(self, **versions: int) -> Question:
        """The same question of newer versions."""
        return replace(self, sides={k: replace(v, version=versions.get(k, v.version)) for k, v in self.sides.items()})

    def sections(self) -> set[str]:
        """Sections without which the proof is none."""
        shown = {f"rows_{x}" for x in self.sides}
        return shown | {f"digests_{x}" for x in self.sides if self.kind(x) == "tree"} | set(EXTRA.get(self.method, ()))

    def said(self) -> dict:
        """What an honest server repeats of the question."""
        out = {f"{x}_key": a.key for x, a in self.sides.items() if self.kind(x) == "seal"}
        return out | {"band": self.band, "key_range": self.key_range, "reach": self.reach, "predicate": self.predicate, "kept": self.kept, "ranges": self.ranges, "join": self.join}

    def answered_by(self, proof: Proof, key: PublicKey) -> dict[str, bool]:
        """Whether the proof is of this question and its headers are the owner's, of the relations, keys and versions asked for."""
        own = plain(self.said())
        out = {"method": proof.method == self.method, "sides": set(proof.headers) == set(self.sides), "sections": self.sections() <= set(proof.sections)}
        out["terms"] = all(own.get(k) == plain(v) for k, v in proof.terms.items())
        for side, asked in self.sides.items():
            header, signature = proof.headers.get(side, ({}, ""))
            ok = bool(header) and key.accepts(header, signature, header.get("hash", "sha256"))
            ok = ok and header["kind"] == self.kind(side) and header["relation"] == asked.relation and header["version"] >= asked.version
            if ok and header["kind"] == "tree":
                ok = header.get("attribute_key", header["key"]) == asked.key
            rows = proof.sections.get(f"rows_{side}")
            if ok and rows is not None and "attributes" not in header:
                # rows of another shape than the signed one are not hashed at all
                ok = "row" in rows.columns and rows.schema["row"].dataType.simpleString() == header["schema"]
            out[f"signature_{side}"] = ok
        return out
