"""Choice of method and plan by estimated proof bytes.

A relation may use one tree only, so selections and the join compete for it; pulling a
selection above the join keeps the join's tree, pushing it down uses the relation's tree
for the range and leaves the join an unindexed input. Estimates need only sizes, widths
and selectivities.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

RANK, MARK, SIGNATURE = 4, 1 / 8, 128


@dataclass(frozen=True)
class Side:
    """n rows of ``width`` bytes; matched: share with a join partner; selected: share that passes its selection."""

    n: int
    width: int
    matched: float = 1.0
    selected: float = 1.0


def tree_digests(n: int, shown: float, fanout: int) -> float:
    """Expected digests of a proof that shows ``shown`` of n rows, spread evenly."""
    if n <= 1 or shown <= 0:
        return 1.0
    out, size, seen = 0.0, n, min(shown, n)
    while size > 1:
        up = math.ceil(size / fanout)
        hit = up * (1 - (1 - min(seen / size, 1)) ** min(fanout, size / up))
        out += max(0.0, min(size, hit * fanout) - seen)
        size, seen = up, max(1.0, hit)
    return out


def ship_all(r: Side, s: Side) -> float:
    return r.n * r.width + s.n * s.width + 2 * SIGNATURE


def index_free(r: Side, s: Side) -> float:
    return r.n * (r.width + RANK + MARK) + s.n * (s.width + RANK + MARK) + 2 * SIGNATURE


def one_index(r: Side, s: Side, fanout: int, digest: int, ship_outer: bool = True) -> float:
    shown = min(s.n, s.matched * s.n + 2 * min((1 - r.matched) * r.n + 1, s.n))
    return r.n * ((r.width + MARK) * ship_outer + RANK) + shown * s.width + tree_digests(s.n, shown, fanout) * digest + 2 * SIGNATURE


def two_index(r: Side, s: Side, fanout: int, digest: int) -> float:
    def shown(a: Side, b: Side) -> float:
        return min(a.n, a.matched * a.n + 2 * min((1 - a.matched) * a.n, (1 - b.matched) * b.n + 1))

    x, y = shown(r, s), shown(s, r)
    return x * r.width + y * s.width + (tree_digests(r.n, x, fanout) + tree_digests(s.n, y, fanout)) * digest + 2 * SIGNATURE


def range_proof(a: Side, fanout: int, digest: int) -> float:
    shown = min(a.n, a.selected * a.n + 2)
    return shown * a.width + 2 * (fanout - 1) * math.ceil(math.log(max(a.n, 2), fanout)) * digest + SIGNATURE


def probe_loop(r: Side, s: Side, fanout: int, digest: int, hits: float | None = None) -> float:
    """The baseline's size without making it: two boundaries, the hits and the siblings of one path for every row of R."""
    hits = s.n * s.matched / max(r.n, 1) if hits is None else hits
    return r.n * (r.width + (2 + hits) * s.width + (fanout - 1) * math.ceil(math.log(max(s.n, 2), fanout)) * digest) + 2 * SIGNATURE


def binary_costs(r: Side, s: Side, fanout: int = 146, digest: int = 20) -> dict[str, float]:
    return {"ship_all": ship_all(r, s), "index_free": index_free(r, s), "one_index": one_index(r, s, fanout, digest), "two_index": two_index(r, s, fanout, digest), "probe_loop": probe_loop(r, s, fanout, digest)}


def selection_costs(r: Side, s: Side, fanout: int = 1024, digest: int = 32) -> dict[str, float]:
    """Plans for selections on both inputs, neither on the join key: a pulls both up, b1 pushes R's down, b2 S's, c both;
    a_demand is a with what fails S's selection left unprobed."""
    pushed = lambda x: Side(round(x.n * x.selected), x.width, x.matched)
    thin = lambda x, by: Side(x.n, x.width, x.matched * by)
    return {
        "a": two_index(r, s, fanout, digest),
        "a_demand": two_index(thin(r, s.selected), s, fanout, digest),
        "b1": range_proof(r, fanout, digest) + one_index(pushed(r), thin(s, r.selected), fanout, digest, False),
        "b2": range_proof(s, fanout, digest) + one_index(pushed(s), thin(r, s.selected), fanout, digest, False),
        "c": range_proof(r, fanout, digest) + range_proof(s, fanout, digest) + (pushed(r).n + pushed(s).n) * (RANK + MARK),
    }


def cheapest(costs: dict[str, float]) -> str:
    return min(costs, key=lambda k: (costs[k], k))


def three_way_orders(sizes: dict[str, int], joins: dict[tuple[str, str], float]) -> list[str]:
    """Left-deep order of up to ten relations with the least sum of intermediate sizes, by dynamic programming.
    joins: selectivity of the condition between two relations; no condition is a product and is avoided."""
    names = sorted(sizes)
    best: dict[frozenset, tuple[float, float, list[str]]] = {frozenset([x]): (0.0, sizes[x], [x]) for x in names}
    for _ in names[1:]:
        for group, (cost, rows, order) in list(best.items()):
            for x in names:
                if x in group:
                    continue
                share = [f for (a, b), f in joins.items() if (a == x and b in group) or (b == x and a in group)]
                if not share:
                    continue
                size = rows * sizes[x] * math.prod(share)
                key, entry = group | {x}, (cost + size, size, [*order, x])
                if key not in best or entry[0] < best[key][0]:
                    best[key] = entry
    return best[frozenset(names)][2]
