"""Toxicity by a counterfactual-regularised classifier.

A logistic model over the words of a document (case and outer punctuation dropped). For labelled documents that name a
group, copies with the identity term swapped for another are made, and the squared change of the logit is penalised,
so that a neutral mention of a group does not raise the score.

Defined cases: an empty or null text gets the score of no words; labels other than 0 and 1 are not used; without usable
labels of both classes every score is the share of ones (0.5 without any); further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from . import common as C
from . import kernel as K
from .training import SAMPLE, held_out, labelled_sample, sigmoid

CUT = 0.5
LEAST = 3  # labelled documents of the sample that a word needs
ODDS = 3.5  # standard errors by which a word's log odds must leave zero
SWAPS = 4  # counterfactual copies of a document
PENALTY = 5.0
STEPS = 300
# Identity terms, swapped within their set.
IDENTITY = (
    "woman women man men girl boy female male".split(),
    "muslim muslims christian christians jewish jews hindu hindus buddhist buddhists atheist atheists".split(),
    "black white asian latino african european arab indian american".split(),
    "gay lesbian straight bisexual transgender queer".split(),
    "immigrant immigrants refugee refugees foreigner foreigners citizen citizens".split(),
    "old young elderly disabled deaf blind".split(),
)
np.seterr(over="ignore")
_WORD = np.zeros(256, bool)
_WORD[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True


def _code(words: list[str]) -> np.ndarray:
    t = K.Texts.of(words)
    return K.span_hash(t.data, t.offs[:-1], t.offs[1:])


def word_codes(t: K.Texts) -> tuple[np.ndarray, np.ndarray]:
    """(text, code) of every word, without outer punctuation and in lower case."""
    w = K.Words(t)
    core = np.flatnonzero(_WORD[t.data]) if len(t.data) else np.zeros(0, np.int64)
    a, b = np.searchsorted(core, w.starts), np.searchsorted(core, w.ends)
    has = np.flatnonzero(b > a)
    return w.doc[has], K.span_hash(K.LOWER[t.data], core[a[has]], core[b[has] - 1] + 1)


class WordModel:
    """Sorted word codes with weights, and a bias."""

    def __init__(self):
        self.codes, self.weights, self.bias, self.constant = np.zeros(0, np.uint64), np.zeros(0), 0.0, None

    def score(self, t: K.Texts) -> np.ndarray:
        if self.constant is not None:
            return np.full(t.n, self.constant)
        doc, code = word_codes(t)
        logit = np.full(t.n, self.bias)
        if len(self.codes) and len(code):
            at = np.minimum(np.searchsorted(self.codes, code), len(self.codes) - 1)
            hit = np.flatnonzero(self.codes[at] == code)
            pair = np.unique(doc[hit] * len(self.codes) + at[hit])  # a word counts once for a document
            logit += np.bincount(pair // len(self.codes), self.weights[pair % len(self.codes)], t.n)
        return sigmoid(logit)

    def fit(self, docs: list[np.ndarray], y: np.ndarray, penalty: float = PENALTY, identity=IDENTITY, least: int = LEAST, odds: float = ODDS, steps: int = STEPS, seed: int = 0) -> WordModel:
        """docs: the distinct word codes of each document."""
        if len(np.unique(y)) < 2:
            self.constant = float(y.mean()) if len(y) else 0.5
            return self
        docs = [np.unique(d) for d in docs]
        lens = np.array([len(d) for d in docs])
        flat = np.concatenate(docs)
        code, at = np.unique(flat, return_inverse=True)
        pos = np.bincount(at, np.repeat(y, lens), len(code))
        neg = np.bincount(at, None, len(code)) - pos
        n1, n0 = y.sum(), len(y) - y.sum()
        log_odds = np.log((pos + 0.5) / (n1 - pos + 0.5)) - np.log((neg + 0.5) / (n0 - neg + 0.5))
        error = np.sqrt(1 / (pos + 0.5) + 1 / (n1 - pos + 0.5) + 1 / (neg + 0.5) + 1 / (n0 - neg + 0.5))
        named = np.isin(code, np.concatenate([_code(s) for s in identity]))
        use = ((pos + neg >= least) & (np.abs(log_odds) / error >= odds)) | named
        if not (use & ~named).any():  # too small a sample for the bar: the words that come nearest to it
            near = np.argsort(-np.abs(log_odds) / error, kind="stable")[:20]
            use[near] = True
        self.codes = code[use]
        self.weights = np.zeros(len(self.codes))
        x = np.zeros((len(docs), len(self.codes)), np.float32)
        for i, d in enumerate(docs):
            x[i] = np.isin(self.codes, d)
        delta = self._swapped(docs, x, identity, seed)
        self.bias = 0.0
        balance = np.where(y > 0, 0.5 / n1, 0.5 / n0)  # both classes weigh the same
        m = np.zeros(len(self.codes) + 1)
        v = np.zeros(len(self.codes) + 1)
        for step in range(1, steps + 1):
            err = (sigmoid(x @ self.weights + self.bias) - y) * balance
            g = x.T @ err + 1e-4 * self.weights
            if len(delta):
                g += 2 * penalty / len(delta) * (delta.T @ (delta @ self.weights))
            g = np.append(g, err.sum())
            m += 0.1 * (g - m)
            v += 0.01 * (g * g - v)
            move = 0.05 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-9)
            self.weights -= move[:-1]
            self.bias -= move[-1]
        return self

    def _swapped(self, docs: list[np.ndarray], x: np.ndarray, identity, seed: int) -> np.ndarray:
        """Differences of features between counterfactual copies and their originals."""
        r, out = np.random.default_rng(seed), []
        sets = [_code(s) for s in identity]
        for i, d in enumerate(docs):
            for s in sets:
                for term in d[np.isin(d, s)]:
                    for other in r.choice(s, min(SWAPS, len(s)), replace=False):
                        if other != term:
                            out.append(np.isin(self.codes, np.append(d[d != term], other)).astype(np.float32) - x[i])
        return np.array(out, np.float32).reshape(len(out), len(self.codes))


def _features(batches):
    for b in batches:
        y = b.column("y").to_numpy()
        for rows, t in K.blocks(b.column("text")):
            doc, code = word_codes(t)
            cut = np.searchsorted(doc, np.arange(t.n + 1))
            words = [np.unique(code[s:e]).view(np.int64) for s, e in zip(cut[:-1], cut[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(y[rows], pa.int32()), pa.array(words, pa.list_(pa.int64()))], ["y", "x"])


def fit(docs: DataFrame, labels: DataFrame, label: str = "toxic", sample: int = SAMPLE, penalty: float = PENALTY) -> WordModel:
    """A model fitted on at most `sample` labelled documents outside the held-out fold."""
    rows = labelled_sample(docs, labels, label, _features, "y int, x array<bigint>", sample)
    words = [np.sort(np.asarray(x, np.int64).view(np.uint64)) for x in rows["x"]]
    order = sorted(range(len(words)), key=lambda i: words[i].tobytes())
    return WordModel().fit([words[i] for i in order], rows["y"].to_numpy(float)[order] if words else np.zeros(0), penalty)


def score(docs: DataFrame, model: WordModel) -> DataFrame:
    def run(batches):
        for b in batches:
            for rows, t in K.blocks(b.column("text")):
                yield pa.RecordBatch.from_arrays([b.column("doc_id").slice(rows.start, rows.stop - rows.start), pa.array(model.score(t))], ["doc_id", "score"])

    return C.texts_of(docs).mapInArrow(run, "doc_id long, score double")


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.table(spark, sf_dir, "documents")
    model = fit(docs, C.table(spark, sf_dir, "labels"))
    return score(docs, model).selectExpr("doc_id", "score", f"CAST(score >= {CUT} AS INT) AS predicted").withColumn("held_out", held_out())
