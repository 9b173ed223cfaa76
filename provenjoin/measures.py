"""Cost measures of a proof besides its size: the client's and the server's work, as counts and as seconds.

Counts follow from what a proof shows, so they are the same on every machine; seconds are taken by ``timed``.
"""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provenjoin.client.check import check
from provenjoin.client.question import Question
from provenjoin.client.verdict import Verdict
from provenjoin.functions.signing import PublicKey
from provenjoin.owner.trees import height
from provenjoin.proof import Proof, measured_size

#: Bytes of what a client keeps of a row that has no partner.
KEY_BYTES = 8


def path_nodes(header: dict, rows: DataFrame, place: str) -> int:
    """Nodes above the shown rows, from the lowest level to the root: what the client hashes and the server visits.
    A probe loop's rounds are walks of their own."""
    n, f = header["n"], header["fanout"]
    top = height(n, f)
    if not top:
        return 0
    own = ["round"] if "round" in rows.columns else []
    level = rows.select(*own, (F.col(place) - 1).alias("idx"))
    parts = None
    for _ in range(top):
        level = level.select(*own, F.floor(F.col("idx") / f).alias("idx")).distinct()
        one = level.agg(F.count(F.lit(1)).alias("n"))
        parts = one if parts is None else parts.unionByName(one)
    return sum(r.n for r in parts.collect())


def whole_nodes(header: dict) -> int:
    """The same where every row is shown."""
    n, f = header["n"], header["fanout"]
    return sum(-(-n // f**k) for k in range(1, height(n, f) + 1))


def proof_work(proof: Proof, question: Question) -> dict[str, int]:
    """hashes: two a shown row and one a node; signatures checked; keys_ordered: ranks whose order the client checks;
    rows_full and rows_key_only that a client spools; nodes_visited and rows_sorted by the server."""
    out = dict.fromkeys(("hashes", "signatures", "keys_ordered", "rows_full", "rows_key_only", "nodes_visited", "rows_sorted"), 0)
    out["signatures"] = len(proof.headers)
    for x in question.sides:
        rows, h, is_tree = proof.sections[f"rows_{x}"], proof.headers[x][0], question.kind(x) == "tree"
        n = rows.count() if is_tree else h["n"]
        nodes = path_nodes(h, rows, "pos") if is_tree else whole_nodes(h)
        out["hashes"] += 2 * n + nodes
        out["nodes_visited"] += nodes * is_tree
        full = n
        if f"marks_{x}" in proof.sections:
            full = proof.sections[f"marks_{x}"].where("mark").count()
        out["rows_full"] += full
        out["rows_key_only"] += n - full
    if "ranks" in proof.sections:
        out["keys_ordered"] = out["rows_sorted"] = proof.sections["ranks"].count()
    return out


def timed(prove: Callable[[], Proof], question: Question, key: PublicKey, run_result: bool = True) -> tuple[dict[str, float], Proof, Verdict]:
    """server_seconds: making and sending the proof; client_seconds: checking it and making the result; their shares."""
    began = time.monotonic()
    proof = prove().sent()
    server = time.monotonic() - began
    began = time.monotonic()
    verdict = check(proof, key, question)
    rows = verdict.result().count() if run_result else 0
    client = time.monotonic() - began
    out = {"server_seconds": round(server, 2), "client_seconds": round(client, 2), "server_share": round(server / (server + client), 3), "result_rows": rows}
    return out, proof, verdict


def floor_bytes(r: DataFrame, s: DataFrame, r_key: str, s_key: str, widths: tuple[int, int]) -> int:
    """Bytes of each matching row once: what any distributed join has to send."""
    a, b = r.select(F.expr(r_key).alias("k")), s.select(F.expr(s_key).alias("k"))
    n = [x.join(y.select("k").distinct(), "k", "left_semi").count() for x, y in ((a, b), (b, a))]
    return sum(x * w for x, w in zip(n, widths, strict=True))


def overhead(proof: Proof, floor: int) -> float:
    """Bytes of the proof over the floor."""
    return measured_size(proof) / max(floor, 1)


def exponent(sizes: dict[float, float]) -> float:
    """The power of x that a measure grows with, by least squares on logarithms; 1 is linear."""
    from math import log

    points = [(log(x), log(y)) for x, y in sizes.items() if x > 0 and y > 0]
    n, mx, my = len(points), sum(x for x, _ in points) / len(points), sum(y for _, y in points) / len(points)
    spread = sum((x - mx) ** 2 for x, _ in points)
    return sum((x - mx) * (y - my) for x, y in points) / spread if n > 1 and spread else 0.0
