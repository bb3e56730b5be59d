"""Toxicity: a chain of linear classifiers.

Categories are predicted one after the other. Each has a logistic model over the presence of words, found by hash,
and over the probabilities of the categories before it. In training those probabilities are out-of-fold: each comes
from a model that has not seen the text. The tables label toxicity as a whole, so the first categories learn from
weak labels that the labelled texts themselves give, in whatever language: a toxic text is `marked` if it holds a word that hardly any clean text
holds, and `severe` if it holds several. The last one, `toxic`, learns from the label itself.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import Naming, load, pieces, small_batches, text_buffer, texts, word_spans
from .labelled import sample

CHAIN = ("marked", "severe", "toxic")
#: A word marks if so large a share of the texts that hold it is toxic, at most MARKS words do, and a severe text holds SEVERE of them.
PURE, MARKS, SEVERE = 0.95, 256, 3
#: Labelled rows looked at, words kept, texts that must hold a word, folds, steps, penalty, and the rejecting probability.
ROWS, WORDS, SUPPORT, FOLDS, STEPS, PENALTY, REJECT = 6000, 1024, 5, 5, 120, 1e-3, 0.35
#: Bytes of the beginnings of longer words that count as words too.
STEMS = (4, 5)
#: Features must be the same in every job: their names have a fixed seed.
NAMES = Naming(6)

#: Words here are runs of letters: ASCII letters and every byte of a longer UTF-8 character.
APART = np.ones(256, dtype=bool)
APART[[*range(65, 91), *range(97, 123), *range(128, 256)]] = False


def presence(column: pa.Array) -> tuple[np.ndarray, np.ndarray, int]:
    """(text, hash) of the words of each text and of the beginnings of longer ones, and the number of texts."""
    buf, offs = text_buffer(column)
    starts, ends, before = word_spans(buf, offs, APART)
    doc = np.repeat(np.arange(len(offs) - 1), np.diff(before))
    docs, found = [doc], [NAMES.words(buf, starts, ends, lower=True)]
    for n in STEMS:
        long = ends - starts > n
        docs.append(doc[long])
        found.append(NAMES.words(buf, starts[long], starts[long] + n, lower=True) ^ np.uint64(n))
    return np.concatenate(docs), np.concatenate(found), len(offs) - 1


def slices(column: pa.Array) -> Iterator[pa.Array]:
    """A column in parts of a few MB, as the driver fits the chain on little memory."""
    for part in pieces(iter([pa.RecordBatch.from_arrays([column], names=["text"])]), most=2 << 20):
        yield part.column(0)


def matrix(column: pa.Array, known: np.ndarray) -> np.ndarray:
    """Which known words (sorted hashes) each text holds, as 0 and 1."""
    parts = [matrix_part(part, known) for part in slices(column)]
    return np.vstack(parts) if parts else np.zeros((0, len(known)), np.float32)


def matrix_part(column: pa.Array, known: np.ndarray) -> np.ndarray:
    doc, h, n = presence(column)
    out = np.zeros((n, len(known)), np.float32)
    if len(known) and len(h):
        at = np.minimum(np.searchsorted(known, h), len(known) - 1)
        hit = known[at] == h
        out[doc[hit], at[hit]] = 1
    return out


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def logistic(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Weights and, last, the intercept of a penalised logistic model, by accelerated gradient steps."""
    x, y = np.hstack([x, np.ones((len(x), 1), np.float32)]).astype(np.float32), y.astype(np.float32)
    top = np.ones(x.shape[1], np.float32)
    for _ in range(12):  # the largest curvature, by powers
        top = x.T @ (x @ (top / np.linalg.norm(top)))
    step = np.float32(3.6 / (np.linalg.norm(top) / len(x) + 4 * PENALTY))
    hold = np.r_[np.ones(x.shape[1] - 1), 0].astype(np.float32) * np.float32(PENALTY)
    w = v = np.zeros(x.shape[1], np.float32)
    for t in range(STEPS):
        new = v - step * (x.T @ (sigmoid(x @ v) - y) / np.float32(len(x)) + hold * v)
        v, w = new + np.float32(t / (t + 3)) * (new - w), new
    return w


class Chain:
    """The known words and the weights of each link."""

    def __init__(self, known: np.ndarray, links: list[np.ndarray]) -> None:
        self.known, self.links = known, links

    @classmethod
    def fit(cls, texts_: list[str], labels: list[int]) -> Chain:
        column, toxic = pa.array(texts_, pa.large_string()), np.array(labels, np.float64)
        if not len(toxic) or not 0 < toxic.sum() < len(toxic):  # nothing to tell apart: the one label seen, or clean
            only = float(len(toxic) > 0 and toxic[0] > 0)
            return cls(np.zeros(0, np.uint64), [np.r_[np.zeros(k), 20.0 * (2 * only - 1)] for k in range(len(CHAIN))])
        word, held, bad, n = np.zeros(0, np.uint64), np.zeros(0), np.zeros(0), 0
        for part in slices(column):
            doc, h, size = presence(part)
            by = np.lexsort((doc, h))
            doc, h = doc[by], h[by]
            once = np.concatenate([[True], (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])]) if len(h) else np.zeros(0, bool)
            word, which = np.unique(np.concatenate([word, h[once]]), return_inverse=True)
            held = np.bincount(which, np.concatenate([held, np.ones(once.sum())]), len(word))
            bad = np.bincount(which, np.concatenate([bad, toxic[n + doc[once]]]), len(word))
            n += size
        odds = np.log((bad + 0.5) / (toxic.sum() + 1)) - np.log((held - bad + 0.5) / (n - toxic.sum() + 1))
        odds[held < SUPPORT] = 0
        best = np.argsort(-np.abs(odds), kind="stable")[:WORDS]
        known = np.sort(word[best[odds[best] != 0]])
        pure = np.flatnonzero((held >= SUPPORT) & (bad >= PURE * held))
        marks = matrix(column, np.sort(word[pure[np.argsort(-bad[pure], kind="stable")[:MARKS]]])).sum(1)
        weak = {"marked": marks >= 1, "severe": marks >= SEVERE}
        x, links = matrix(column, known), []
        earlier = np.zeros((n, 0), np.float32)
        fold = np.random.default_rng(1).permutation(n) % FOLDS
        for name in CHAIN:
            y = toxic * weak.get(name, 1)
            full = np.hstack([x, earlier])
            out = np.zeros(n)
            for k in range(FOLDS):
                own = fold == k
                w = logistic(full[~own], y[~own])
                out[own] = sigmoid(full[own] @ w[:-1] + w[-1])
            links.append(logistic(full, y))
            earlier = np.hstack([earlier, out[:, None].astype(np.float32)])
        return cls(known, links)

    def score(self, column: pa.Array) -> np.ndarray:
        """The probability of each category of each text."""
        full = matrix(column, self.known)
        for w in self.links:
            full = np.hstack([full, sigmoid(full @ w[:-1] + w[-1])[:, None]])
        return full[:, len(self.known) :].astype(np.float64)


def fit_toxicity(docs: DataFrame, labels: DataFrame) -> Chain:
    """The chain, fitted on at most ROWS labelled documents, as many toxic as clean if there are enough. Without any label, a chain that finds nothing toxic."""
    return Chain.fit(*sample(docs, labels, "toxic", None, ROWS, even=True))


def score_toxicity(docs: DataFrame, chain: Chain, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of `docs`: doc_id, the probability of each category of CHAIN, and toxic (rejected or not).

    A null text is empty and has the probabilities of a text without words; a null id stays null; repeated rows are
    each scored; no rows give no rows; other columns are ignored.
    """

    def run(batches):
        for batch in pieces(batches, most=2 << 20):
            p = chain.score(batch.column("text"))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(p[:, k]) for k in range(len(CHAIN))), pa.array(p[:, -1] >= REJECT)], names=["doc_id", *(f"p_{c}" for c in CHAIN), "toxic"])

    return texts(docs, id_col, text_col).mapInArrow(run, "doc_id long, " + ", ".join(f"p_{c} double" for c in CHAIN) + ", toxic boolean")


def keep_clean(docs: DataFrame, chain: Chain, text_col: str = "text") -> DataFrame:
    """The rows of `docs`, all columns, that the chain does not reject."""
    small_batches(docs.sparkSession)

    def run(batches):
        for batch in pieces(batches, text_col, 2 << 20):
            yield batch.filter(pa.array(chain.score(batch.column(text_col).fill_null(""))[:, -1] < REJECT))

    return docs.mapInArrow(run, docs.schema)


def op6_toxicity(spark, sf_dir):
    docs = load(spark, sf_dir, "documents")
    return score_toxicity(docs, fit_toxicity(docs, load(spark, sf_dir, "labels")))
