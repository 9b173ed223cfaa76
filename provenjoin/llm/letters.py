"""Hashes of letter runs inside words, for models that are arrays of a fixed size."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np


def letter_runs(words: list[str], order: int) -> tuple[np.ndarray, Iterator[tuple[np.ndarray, np.ndarray]]]:
    """Word number of each letter (a word's end counts as one), and for 1 .. order letters the hashes of the runs of
    so many letters that end there, and of the same runs without their last letter. Runs do not leave the word."""
    text = np.frombuffer("".join("\0" * order + w + "\1" for w in words).encode("utf-32-le", "surrogatepass"), np.uint32)
    size = np.fromiter((len(w) + 1 for w in words), np.int64, len(words))
    word = np.repeat(np.arange(len(words), dtype=np.int32), size)
    at = np.arange(len(word)) + order * (word.astype(np.int64) + 1)

    def longer() -> Iterator[tuple[np.ndarray, np.ndarray]]:
        run, head = np.zeros(len(at), np.uint64), np.zeros(len(at), np.uint64)
        with np.errstate(over="ignore"):
            for k in range(1, order + 1):
                run = (run ^ (text[at - k + 1] + np.uint64(2)) * np.uint64(0x9E3779B97F4A7C15 + 2 * k)) * np.uint64(0xD6E8FEB86659FD93)
                run ^= run >> np.uint64(32)
                yield run, head
                # a head is hashed from the letter before the last one backwards
                head = (head ^ (text[at - k] + np.uint64(2)) * np.uint64(0xBF58476D1CE4E5B9 + 2 * k)) * np.uint64(0x94D049BB133111EB)
                head ^= head >> np.uint64(32)

    return word, longer()


def slot(h: np.ndarray, table: int) -> np.ndarray:
    """Places in a table of a power of two."""
    return (h & np.uint64(table - 1)).astype(np.int64)


def packed(x: np.ndarray) -> tuple:
    """A sparse array's filled places and values, compressed: what travels to workers."""
    flat = x.ravel()
    at = np.flatnonzero(flat)
    return x.shape, len(at), zlib.compress(np.diff(at, prepend=0).astype("<u4").tobytes() + flat[at].astype("<f4").tobytes(), 1)


def unpacked(state: tuple) -> np.ndarray:
    shape, n, data = state
    raw, x = zlib.decompress(data), np.zeros(shape, np.float32)
    x.reshape(-1)[np.cumsum(np.frombuffer(raw, "<u4", n))] = np.frombuffer(raw, "<f4", n, 4 * n)
    return x
