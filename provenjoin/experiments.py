"""The published experiments on generated relations: sizes and seconds of every method, as tables in Markdown.

    python -m provenjoin.experiments --rows 20000 --out REPORT.md

Relations, queries, record sizes and ratios are those of the literature at ``--rows`` rows; digests are of 20 bytes and
a node has as many children as a 4 KB page holds. The probe loop is estimated, as its proofs are hundreds of times
the data. Seconds of the server are proving and sending, seconds of the client checking and making the result.
"""

from __future__ import annotations

import argparse
import sys
import time
from collections.abc import Iterator

from pyspark.sql import SparkSession

from provenjoin import queries as Q
from provenjoin.client.multiway import check_plan
from provenjoin.client.question import Asked, Question
from provenjoin.measures import exponent, floor_bytes, proof_work, timed
from provenjoin.plans import planner
from provenjoin.proof import Proof, measured_size
from provenjoin.server import prove as P
from provenjoin.sources.workloads import Owner, public_key, synthetic, synthetic_three

FANOUT, HOW = 146, "sha1"
WIDTHS, RATIOS = (32, 64, 128, 256, 512), (0.1, 0.5, 1.0, 2.0, 5.0)
BINARY = {"FK": ("r", "a1", "s", "a1"), "EQ": ("r", "a2", "s", "a2")}
THREE = {"FK": ("r", "a1", "s", "a1", "b1", "t", "b1", None), "EQ": ("r", "a2", "s", "a2", "b1", "t", "b1", None)}
METHODS = ("two_index", "one_index", "index_free", "ship_all")
COMBINATIONS = ("two_one", "one_one", "free_free")


def binary(spark: SparkSession, n_r: int, n_s: int, width: int, names: tuple[str, ...]) -> Iterator[dict]:
    """One row for each query and method."""
    tables = synthetic(spark, n_r, n_s, width)
    o = Owner(spark, "", FANOUT, HOW, tables)
    for name in names:
        spec = BINARY[name]
        r, rk, s, sk = spec
        for x, k in ((r, rk), (s, sk)):
            o.seal(x), o.tree(x, k)
        low = floor_bytes(tables[r], tables[s], rk, sk, (width, width))
        for m in METHODS:
            question = Q.asking(m, spec)
            seconds, proof, verdict = timed(lambda m=m, spec=spec: Q.METHODS[m](o, *spec), question, public_key())
            assert verdict.accepted, verdict.failed
            size = measured_size(proof)
            yield {"query": name, "method": m, "bytes": size, "over floor": round(size / low, 3) if low else "no match", **seconds, **proof_work(proof, question)}
            o.forget()
        hits = floor_bytes(tables[r], tables[s], rk, sk, (1, 0)) / n_r
        yield {"query": name, "method": "probe_loop (estimate)", "bytes": round(planner.probe_loop(planner.Side(n_r, width), planner.Side(n_s, width), FANOUT, 20, hits))}


def three(spark: SparkSession, n_r: int, n_s: int, width: int, names: tuple[str, ...]) -> Iterator[dict]:
    o, key = Owner(spark, "", FANOUT, HOW, synthetic_three(spark, n_r, n_s, width)), public_key()
    for name in names:
        spec = THREE[name]
        r, ra, s, sa, sb, t, tb, _ = spec
        for x, k in ((r, ra), (s, sa), (t, tb)):
            o.seal(x), o.tree(x, k)
        for c in COMBINATIONS:
            began = time.monotonic()
            proofs = Q.three_way(o, spec, c)
            server, began = time.monotonic() - began, time.monotonic()
            first, last = c.split("_")
            verdict = check_plan(proofs[0], proofs[1:], key, Q.asking(Q.FIRST[first], spec[:4]), [(sb, Q.next_question(o, last, t, tb))])
            n = verdict.result().count()
            yield {"query": name, "method": c, "bytes": sum(map(measured_size, proofs)), "server_seconds": round(server, 2), "client_seconds": round(time.monotonic() - began, 2), "result_rows": n}
            o.forget()
        began = time.monotonic()
        whole = [P.prove_ship_all(o.seal(r), ra, o.seal(s), sa).sent(), P.prove_whole(o.seal(t)).sent()]
        server, began = time.monotonic() - began, time.monotonic()
        n = _ship_all(whole, spec, key)
        yield {"query": name, "method": "ship_all", "bytes": sum(map(measured_size, whole)), "server_seconds": round(server, 2), "client_seconds": round(time.monotonic() - began, 2), "result_rows": n}


def _ship_all(proofs: list[Proof], spec: tuple, key) -> int:
    r, ra, s, sa, sb, t, tb, _ = spec
    left = Q.K.check(proofs[0], key, Q.asking("ship_all", (r, ra, s, sa))).result()
    right = Q.K.check(proofs[1], key, Question("whole", {"s": Asked(t, "pos")})).result()
    return left.withColumnRenamed(sb, "_b").select("_b").join(right.withColumnRenamed(tb, "_k").select("_k"), Q.F.expr("_b = _k")).count()


def table(rows: list[dict], x: str) -> str:
    cols = [x, *dict.fromkeys(c for r in rows for c in r if c != x)]
    lines = ["| " + " | ".join(cols) + " |", "|" + "---|" * len(cols)]
    return "\n".join([*lines, *("| " + " | ".join(str(r.get(c, "")) for c in cols) + " |" for r in rows)])


def orders(rows: list[dict], x: str, measure: str) -> str:
    """Methods from best to worst at every point."""
    out = []
    for q in dict.fromkeys(r["query"] for r in rows):
        for at in dict.fromkeys(r[x] for r in rows):
            line = sorted((r[measure], r["method"]) for r in rows if r["query"] == q and r[x] == at and measure in r and "estimate" not in r["method"])
            out.append(f"* {q}, {x} {at}: " + " < ".join(m for _, m in line))
    return "\n".join(out)


def main() -> None:
    parse = argparse.ArgumentParser()
    parse.add_argument("--rows", type=int, default=20_000)
    parse.add_argument("--widths", type=int, nargs="*", default=WIDTHS)
    parse.add_argument("--ratios", type=float, nargs="*", default=RATIOS)
    parse.add_argument("--queries", nargs="*", default=tuple(BINARY))
    parse.add_argument("--parts", nargs="*", default=("width", "ratio", "three_width", "three_ratio"))
    parse.add_argument("--seconds", type=float, default=1e9, help="no new point is begun after so many")
    parse.add_argument("--out", default="REPORT.md")
    a = parse.parse_args()
    spark = SparkSession.builder.appName("experiments").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    began, n, names = time.monotonic(), a.rows, tuple(a.queries)
    runs = {
        "width": ("Binary joins by record size", "record bytes", a.widths, lambda w: binary(spark, n, n, w, names)),
        "ratio": ("Binary joins by size of S over R", "S / R", a.ratios, lambda x: binary(spark, n, max(1, round(n * x)), 128, names)),
        "three_width": ("Three-way joins by record size", "record bytes", a.widths, lambda w: three(spark, n // 2, n // 2, w, names)),
        "three_ratio": ("Three-way joins by size of R and T over S", "R / S", a.ratios, lambda x: three(spark, max(1, round(n // 2 * x)), n // 2, 128, names)),
    }
    out = [f"# Experiments on generated relations of {n:,} rows", "", "Methods, sizes and ratios are those of `provenjoin/experiments.py`; sizes count rows at their own widths. Seconds are of one run in one process, with jobs of a few megabytes, so they show the number of small jobs more than the work in them.", ""]
    for part in a.parts:
        title, x, points, run = runs[part]
        rows: list[dict] = []
        for p in points:
            if time.monotonic() - began > a.seconds:
                break
            for row in run(p):
                rows.append({x: p, **row})
                print(part, row, file=sys.stderr, flush=True)
        if not rows:
            continue
        out += [f"## {title}", "", table(rows, x), "", "Proof bytes, least first:", "", orders(rows, x, "bytes"), "", "Client seconds, least first:", "", orders(rows, x, "client_seconds"), "", "Server seconds, least first:", "", orders(rows, x, "server_seconds"), ""]
        grow = {(r["query"], r["method"]) for r in rows if "estimate" not in r["method"]}
        powers = [f"{q} {m} {exponent({r[x]: r['bytes'] for r in rows if (r['query'], r['method']) == (q, m)}):.2f}" for q, m in sorted(grow)]
        out += [f"Power of {x} that proof bytes grow with: " + ", ".join(powers) + ".", ""]
        with open(a.out, "w") as f:
            f.write("\n".join(out))


if __name__ == "__main__":
    main()
