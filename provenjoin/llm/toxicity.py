"""Toxicity by class-conditional Kneser-Ney models.

Each class (toxic, ordinary) has its own counts of letter runs inside words. Both back off
to one shared Kneser-Ney model of shorter runs, whose counts are continuations over both
classes, so an expression that either class knows too rarely costs both about the same,
and an inflected or compounded form of a toxic word is still told by its stem. A text is
compared by its length-normalised log-likelihoods: the mean difference a word over the
whole text and the highest mean over any ``SPANS`` words, so that a passage in a long text
shows. A logistic curve over these, fitted on labelled documents that the counts did not
see, turns them into a score.

Runs are hashed, so the models are arrays of a fixed size whatever the corpus; they are
fitted on a bounded sample (``PER_CLASS`` labelled documents a class) and scored on all.

Defined cases: null and wordless texts score below one half; without labels of both
classes every score is 0; repeated rows score alike; other columns are ignored.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provenjoin.llm.letters import letter_runs, packed, slot, unpacked
from provenjoin.llm.sampling import labelled_sample

PER_CLASS = 3000
ORDER, TABLE = 6, 1 << 20
DISCOUNT, PRIOR = 0.75, 4.0
SPANS = (1, 20)

words_of = re.compile(r"\w+").findall


class KneserNey:
    """Letter models of two classes over shared lower orders, for words by themselves."""

    def __init__(self, words: list[str], counts: np.ndarray):
        """counts: [class, word]."""
        word, orders = letter_runs(words, ORDER)
        self.lower, self.top, shorter = [], [], None
        for run, head in orders:
            _, once = np.unique(run, return_index=True)
            if shorter is not None:
                # continuation counts: different runs, one letter longer, that end in this run
                run_below, head_below, kinds = shorter
                at = slot(head_below[once], TABLE)
                n = np.bincount(slot(run_below[once], TABLE), minlength=TABLE)
                self.lower.append(tuple(x.astype(np.float32) for x in (np.maximum(n - DISCOUNT, 0), np.bincount(at, minlength=TABLE), DISCOUNT * kinds)))
            shorter = run, head, np.bincount(slot(head[once], TABLE), minlength=TABLE)
        at, under = slot(run, TABLE), slot(head, TABLE)
        for c in counts:
            weight = c[word].astype(np.float64)
            seen = np.flatnonzero(weight)
            once = seen[np.unique(run[seen], return_index=True)[1]]
            kinds = np.bincount(under[once], minlength=TABLE)
            self.top.append(tuple(x.astype(np.float32) for x in (np.maximum(np.bincount(at, weight, TABLE) - DISCOUNT, 0), np.bincount(under, weight, TABLE), DISCOUNT * kinds)))

    def __getstate__(self) -> list:
        return [packed(x) for level in (*self.lower, *self.top) for x in level]

    def __setstate__(self, state: list) -> None:
        levels = [tuple(map(unpacked, state[i : i + 3])) for i in range(0, len(state), 3)]
        self.lower, self.top = levels[:-2], levels[-2:]

    def differences(self, words: list[str]) -> np.ndarray:
        """ln P(word | toxic) - ln P(word | ordinary) of each word."""
        if not words:
            return np.zeros(0)
        word, orders = letter_runs(words, ORDER)
        p = np.full(len(word), 1 / 256, np.float32)
        for k, (run, head) in enumerate(orders):
            run, head = slot(run, TABLE), slot(head, TABLE)
            if k < ORDER - 1:
                kept, total, rest = self.lower[k]
                n = total[head]
                p = np.where(n > 0, (kept[run] + rest[head] * p) / np.maximum(n, 1), p)
        logs = [np.log((kept[run] + (rest[head] + PRIOR) * p) / (total[head] + PRIOR)) for kept, total, rest in self.top]
        return np.bincount(word, logs[1] - logs[0], len(words))


class Scorer:
    """A text's features, with a bounded table of the words met so far."""

    def __init__(self, model: KneserNey, kept: int = 500_000):
        self.model, self.kept, self.known = model, kept, {}

    def __call__(self, texts: list[str | None]) -> np.ndarray:
        out, at = np.zeros((len(texts), 1 + len(SPANS))), 0
        while at < len(texts):
            words: list[list[str]] = []
            begin, size = at, 0
            while at < len(texts) and (not words or size < 200_000):
                words.append(words_of(texts[at].lower()) if isinstance(texts[at], str) else [])
                size += len(words[-1])
                at += 1
            if len(self.known) > self.kept:
                self.known = {}
            new = list({w for x in words for w in x if w not in self.known})
            self.known.update(zip(new, self.model.differences(new).tolist(), strict=True))
            for i, x in enumerate(words, begin):
                out[i] = features(np.fromiter(map(self.known.__getitem__, x), float, len(x)))
        return out


def features(d: np.ndarray) -> tuple[float, ...]:
    """Mean difference a word over the text, and the highest mean over each number of words in SPANS (shorter texts shrink to it)."""
    if not len(d):
        return (0.0,) * (1 + len(SPANS))
    up = np.concatenate([[0.0], np.cumsum(d)])
    return float(d.mean()), *(float((up[k:] - up[:-k]).max() / k) if len(d) >= k else float(up[-1] / k) for k in SPANS)


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, rounds: int = 50) -> np.ndarray:
    """Weights of a logistic curve with a constant term, by Newton steps. None is negative but the constant:
    more evidence never lowers a score; a feature that would is left out."""
    out, used = np.zeros(x.shape[1] + 1), np.ones(x.shape[1] + 1, bool)
    while True:
        a, b = np.column_stack([x, np.ones(len(x))])[:, used], np.zeros(used.sum())
        penalty = ridge * (np.arange(len(b)) < len(b) - 1)
        for _ in range(rounds):
            p = 1 / (1 + np.exp(-np.clip(a @ b, -30, 30)))
            g = a.T @ (y - p) - penalty * b
            h = (a * (p * (1 - p))[:, None]).T @ a + np.diag(penalty + 1e-9)
            step = np.linalg.solve(h, g)
            b += np.clip(step, -5, 5)
            if np.abs(step).max() < 1e-8:
                break
        bad = np.append(b[:-1] < 0, False)
        if not bad.any():
            out[used] = b
            return out
        used[np.flatnonzero(used)[bad]] = False


def count(texts: pd.Series, y: np.ndarray) -> KneserNey:
    counts = [Counter(w for t in texts[y == c] for w in words_of(t.lower())) for c in (0, 1)]
    words = sorted(counts[0].keys() | counts[1].keys()) or ["a"]
    return KneserNey(words, np.array([[c[w] for w in words] for c in counts]))


def fit(sample: pd.DataFrame, folds: int = 5) -> tuple[KneserNey, np.ndarray] | None:
    """The model and the curve. The curve is fitted on features from counts that did not see the document, fold by
    fold; the final counts are of all documents, whatever the size of the sample."""
    y, texts = sample["label"].to_numpy(int), sample["text"]
    if len(set(y)) < 2:
        return None
    fold = np.zeros(len(y), int)
    for c in (0, 1):
        fold[y == c] = np.arange((y == c).sum()) % folds
    xs, ys = [], []
    for f in range(folds):
        apart = fold == f
        model = count(texts[~apart], y[~apart])
        xs.append(Scorer(model)(list(texts[apart])))
        ys.append(y[apart])
    return count(texts, y), logistic(np.concatenate(xs), np.concatenate(ys))


def score(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> DataFrame:
    """(doc_id, score) of every row of ``docs``; ``labels`` has doc_id and label 0 or 1."""
    model = fit(labelled_sample(docs, labels.where("doc_id is not null and label in (0, 1)"), per_class, 2))
    held = docs.sparkSession.sparkContext.broadcast(model)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        model, weights = held.value or (None, None)
        scorer = Scorer(model) if model else None
        for b in batches:
            out = np.zeros(len(b))
            if scorer:
                x = scorer(list(b["text"]))
                out = 1 / (1 + np.exp(-np.clip(np.column_stack([x, np.ones(len(x))]) @ weights, -30, 30)))
                out = np.where(np.abs(x).sum(1) == 0, np.minimum(out, 0.49), out)
            yield pd.DataFrame({"doc_id": b["doc_id"], "score": out})

    return docs.select("doc_id", "text").mapInPandas(scan, f"doc_id {kind}, score double")
