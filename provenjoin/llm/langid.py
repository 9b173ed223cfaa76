"""Language ID by multilingual mixture inference.

Every language has a letter trigram model with interpolated lower orders, hashed to arrays
of a fixed size; a word's likelihood in a language is that of its letters. A document is a mixture: each of its
words comes from one of its languages. Expectation-maximisation estimates the proportions
for nested sets of languages (the likeliest one, the likeliest two, at most ``MOST``), and the set with
the highest likelihood less half a logarithm of the words per free proportion is chosen.
The prediction is the set's largest proportion.

Models are fitted on a bounded sample (``PER_LANGUAGE`` documents a language); a worker
keeps a bounded table of word likelihoods. Documents of a batch are estimated together.

Defined cases: null texts and texts without a letter are ``und`` with score 0; without
labelled documents everything with a letter is ``und`` too; ties go to the language first
in code-point order; repeated rows score alike; other columns are ignored.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from provenjoin.llm.common import give_back, give_up, unused
from provenjoin.llm.letters import letter_runs, packed, slot, unpacked
from provenjoin.llm.sampling import labelled_sample

PER_LANGUAGE = 500
UNKNOWN = "und"
ROUNDS, MOST = 6, 3
WORDS_KEPT = 500_000
TABLE = 1 << 17
#: Longer runs of letters (scripts without spaces) are cut to words of this many letters.
LONGEST = 24

_runs = re.compile(rf"[^\W\d_]{{1,{LONGEST}}}").findall


def letters(text: str) -> list[str]:
    return _runs(text.lower())


class Trigrams:
    """ln P(word | language) for all languages at once, from hashed counts of one, two and three letters."""

    def __init__(self, samples: dict[str, list[str]]):
        self.names = sorted(samples)
        counts = [Counter(w for t in samples[n] for w in letters(t)) for n in self.names]
        words = sorted(set().union(*counts)) or ["a"]
        weight = np.array([[c[w] for w in words] for c in counts], float)
        word, orders = letter_runs(words, 3)
        self.tables = []
        for longer, shorter in orders:
            run, head, rows = slot(longer, TABLE), slot(shorter, TABLE), []
            for w in weight:
                n = np.bincount(run, w[word], TABLE)
                total = np.bincount(head, w[word], TABLE)
                seen = np.flatnonzero(w[word] > 0)
                once = seen[np.unique(longer[seen], return_index=True)[1]]
                rows.append((n, total, np.bincount(head[once], minlength=TABLE)))
            self.tables.append(tuple(np.array([r[i] for r in rows], np.float32).T.copy() for i in range(3)))

    def __getstate__(self) -> tuple:
        return self.names, [[packed(x) for x in t] for t in self.tables]

    def __setstate__(self, state: tuple) -> None:
        self.names, self.tables = state[0], [tuple(map(unpacked, t)) for t in state[1]]

    def words(self, words: list[str]) -> np.ndarray:
        """[word, language]: Witten-Bell interpolation of three, two and one letters and an even chance."""
        word, orders = letter_runs(words, 3)
        p = np.full((len(word), len(self.names)), 1 / 512, np.float32)
        for k, (run, head) in enumerate(orders):
            n, total, kinds = (t[slot(h, TABLE)] for t, h in zip(self.tables[k], (run, head, head), strict=True))
            p = (n + (kinds + 1) * p) / (total + kinds + 1)
        starts = np.flatnonzero(np.append(True, word[1:] != word[:-1]))
        return np.add.reduceat(np.log(p), starts, axis=0)


def infer(like: np.ndarray, starts: np.ndarray, rounds: int = ROUNDS) -> tuple[np.ndarray, np.ndarray]:
    """Proportions [documents, languages] of the chosen sets, and the predicted language.

    like: ln P(word | language) [words, languages] of the documents' words one after another;
    starts: first word of each document, none of which is empty.
    """
    n_docs, n_langs = len(starts), like.shape[1]
    n = np.diff(np.append(starts, len(like)))
    like = np.ascontiguousarray(like.T)
    top = like.max(0)
    p = np.exp(like - top)
    shift = np.add.reduceat(top, starts, dtype=np.float64)
    single = np.array([np.add.reduceat(x, starts, dtype=np.float64) for x in like]).T
    first = single.argmax(1)
    best, best_value = np.zeros((n_docs, n_langs)), single.max(1)
    best[np.arange(n_docs), first] = 1.0
    # no mixture of a text is likelier than its words each in their own best language
    worth = np.flatnonzero(shift - best_value > 0.5 * np.log(n + 1) + 1)
    if n_langs < 2 or not len(worth):
        return best, best.argmax(1)
    mine = np.repeat(np.isin(np.arange(n_docs), worth), n)
    p, n = p[:, mine], n[worth]
    starts = np.cumsum(n) - n

    def improve(share: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        w = [x * np.repeat(share[:, i].astype(np.float32), n) for i, x in enumerate(p)]
        s = np.maximum(sum(w[1:], w[0]), np.float32(1e-30))
        return np.array([np.add.reduceat(x / s, starts, dtype=np.float64) / n for x in w]).T, s

    share = np.full((len(worth), n_langs), 1.0 / n_langs)
    for _ in range(rounds):
        share, _ = improve(share)
    rank = np.argsort(np.argsort(-share, axis=1, kind="stable"), axis=1, kind="stable")
    for size in range(2, min(n_langs, MOST) + 1):
        part = np.where(rank < size, share, 0)
        part /= np.maximum(part.sum(1, keepdims=True), 1e-300)
        for _ in range(2):
            part, s = improve(part)
        value = np.add.reduceat(np.log(s), starts, dtype=np.float64) + shift[worth] - (size - 1) * (0.5 * np.log(n + 1) + 1)
        better = value > best_value[worth]
        best[worth[better]], best_value[worth[better]] = part[better], value[better]
    return best, best.argmax(1)


def identify(docs: DataFrame, learn: DataFrame, per_language: int = PER_LANGUAGE) -> DataFrame:
    """``docs`` with its columns, _lang_pred and _score (with further underscores while ``docs`` has such a column).
    ``learn``: doc_id, label (a language) of documents to fit on."""
    sample = labelled_sample(docs, learn.where("doc_id is not null and label is not null"), per_language)
    model = Trigrams({k: list(g) for k, g in sample.groupby("label")["text"]}) if len(sample) else None
    held = docs.sparkSession.sparkContext.broadcast(model)

    def predict(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        give_up()
        known: dict[str, int] = {}
        table = np.zeros((0, 0), np.float32)
        for texts in batches:
            model = held.value
            names, score = np.full(len(texts), UNKNOWN, object), np.zeros(len(texts))
            at = 0
            while model and at < len(texts):
                # as many documents as hold about 200,000 words
                part, words, size = [], {}, 0
                while at < len(texts) and (not part or size < 200_000):
                    found = letters(texts[at].as_py() or "")
                    if found:
                        part.append(at)
                        words[at] = found
                        size += len(found)
                    at += 1
                if not part:
                    break
                if len(known) > WORDS_KEPT:
                    known, table = {}, np.zeros((0, 0), np.float32)
                new = list({w for i in part for w in words[i] if w not in known})
                if new:
                    known.update(zip(new, range(len(known), len(known) + len(new)), strict=True))
                    more = model.words(new)
                    table = np.concatenate([table, more]) if len(table) else more
                ids = np.fromiter((x for i in part for x in map(known.__getitem__, words[i])), np.int64, size)
                starts = np.cumsum([0, *(len(words[i]) for i in part[:-1])])
                share, best = infer(table[ids], starts)
                names[part] = np.array(model.names, object)[best]
                score[part] = np.clip(share[np.arange(len(part)), best], 0, 1)
                del words
            yield pa.StructArray.from_arrays([pa.array(names, pa.string()), pa.array(score)], ["lang_pred", "score"])
        del known, table
        give_back()

    udf = F.arrow_udf(predict, "lang_pred string, score double")
    own = [F.col(f"`{c}`") for c in docs.columns]
    both = docs.select(F.struct(*own).alias("_doc"), udf("text").alias("_found"))
    return both.select("_doc.*", F.col("_found.lang_pred").alias(unused(docs.columns, "_lang_pred")), F.col("_found.score").alias(unused(docs.columns, "_score")))
