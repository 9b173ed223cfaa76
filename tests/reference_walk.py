"""One cursor, row by row: what a walk that never goes back shows. Tiny inputs only."""

from __future__ import annotations


class Walk:
    """Positions (from 0) of a sorted key list that have been shown, with a cursor."""

    def __init__(self, keys: list[int]):
        self.keys, self.at, self.shown = keys, -1, set()

    def show(self, i: int) -> None:
        if 0 <= i < len(self.keys):
            self.shown.add(i)
            self.at = max(self.at, i)

    def left_of(self, target: int) -> None:
        """To the last key below the target, unless the cursor is there or beyond."""
        i = sum(k < target for k in self.keys) - 1
        if i > self.at:
            self.show(i)

    def scan(self, target: int) -> tuple[bool, int | None]:
        """On to the first key above the target; tells whether a partner was met, and that right boundary."""
        hit = target in self.keys
        right = sum(k <= target for k in self.keys)
        for i in range(sum(k < target for k in self.keys), right + 1):
            if i > self.at or hit:
                self.show(i)
        return hit, self.keys[right] if right < len(self.keys) else None


def one_index(r: list[int], s: list[int]) -> set[int]:
    walk = Walk(sorted(s))
    for k in sorted(r):
        walk.left_of(k)
        walk.scan(k)
    return walk.shown


def two_index(r: list[int], s: list[int]) -> tuple[set[int], set[int]]:
    own, other = Walk(sorted(r)), Walk(sorted(s))
    swapped = False
    if not r:
        return set(), set()
    own.show(0)
    target = own.keys[0]
    while target is not None:
        other.left_of(target)
        hit, right = other.scan(target)
        if hit:
            own.scan(target)
        if right is None:
            break
        own, other, target, swapped = other, own, right, not swapped
    a, b = (other, own) if swapped else (own, other)
    return a.shown, b.shown


def shown_by_rule(keys: list[int], targets: set[int], seed: bool = False) -> set[int]:
    """The set rule, over sorted keys."""
    out = {0} if seed and keys else set()
    merged = sorted(set(keys) | targets)
    for i, k in enumerate(keys):
        at = merged.index(k)
        first, last = i == 0 or keys[i - 1] != k, i + 1 == len(keys) or keys[i + 1] != k
        before, after = at > 0 and merged[at - 1] in targets, at + 1 < len(merged) and merged[at + 1] in targets
        if k in targets or (first and before) or (last and after):
            out.add(i)
    return out
