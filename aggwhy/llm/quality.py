"""Quality by attention-based multiple-instance learning.

A document is a bag of passages of 64 words. Each passage is encoded (form and repetition measures, then a tanh layer);
gated attention weights, learned from document labels alone, say how much a passage counts, and the weighted passage
representation is scored.

Defined cases: an empty or null text is one passage of zeros and gets the score that the model gives it; labels other
than 0 and 1 are not used; without usable labels of both classes every score is the share of ones (0.5 without any);
further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from . import common as C
from . import kernel as K
from .training import SAMPLE, Adam, held_out, labelled_sample, sigmoid

PASSAGE = 64  # words
HIDDEN = 16
ATTENTION = 8
EPOCHS = 60
CUT = 0.3
BAG = 512  # passages of a text that a fit uses at most, evenly spaced; a score uses all of them
# classes of bytes, in the order of the measures
_CLASSES = [np.isin(np.arange(256), x) for x in (np.arange(65, 91), np.arange(97, 123), np.arange(48, 58), np.frombuffer(b"#*$%&<>", np.uint8), np.frombuffer(b"|", np.uint8), np.frombuffer(b"!", np.uint8), np.frombuffer(b".,;:?'\"()-", np.uint8), np.arange(128, 256))]
MEASURES = 8 + 8


def encode(t: K.Texts) -> tuple[np.ndarray, np.ndarray]:
    """(passages x MEASURES, first passage of each text): every text has a passage at least."""
    w = K.Words(t)
    size = np.diff(w.first)
    n = np.maximum(1, -(-size // PASSAGE))
    first = np.concatenate([[0], np.cumsum(n)])
    of = first[w.doc] + w.index() // PASSAGE
    count = np.bincount(of, minlength=first[-1]).astype(float)
    lens = (w.ends - w.starts).astype(float)
    total = np.bincount(of, lens, first[-1])
    per, chars = np.maximum(count, 1), np.maximum(total, 1)
    out = np.zeros((first[-1], MEASURES))
    if len(w):
        for k, cls in enumerate(_CLASSES):
            run = np.concatenate([[0], np.cumsum(cls[t.data], dtype=np.int64)])
            out[:, k] = np.bincount(of, run[w.ends] - run[w.starts], first[-1]) / chars
        codes = w.hashes()
        same = np.zeros(len(w))
        same[1:] = (codes[1:] == codes[:-1]) & (of[1:] == of[:-1])
        by = np.lexsort((codes, of))
        new = np.concatenate([[True], (codes[by][1:] != codes[by][:-1]) | (of[by][1:] != of[by][:-1])])
        distinct = np.bincount(of[by], new, first[-1])
        grams = K.gram_hash(codes, 4)
        where = np.flatnonzero(w.doc[: len(grams)] == w.doc[3:]) if len(grams) else np.zeros(0, np.int64)
        key = grams[where]
        by = np.lexsort((key, w.doc[where]))
        k2, d2 = key[by], w.doc[where][by]
        eq = np.concatenate([[False], (k2[1:] == k2[:-1]) & (d2[1:] == d2[:-1])])[: len(by)]
        again = np.zeros(len(w))
        again[where[by]] = eq | np.append(eq[1:], False)
        capital = (t.data[w.starts] >= 65) & (t.data[w.starts] < 91)
        for k, x in enumerate((same, again, capital, lens <= 1, lens > 20)):
            out[:, 8 + k] = np.bincount(of, x, first[-1]) / per
        out[:, 13] = distinct / per
        out[:, 14] = total / per / 10
    out[:, 15] = np.log1p(count) / 5
    return out, first


class AttentionModel:
    """Gated attention over passages. Parameters are plain arrays, so that the model travels with the tasks."""

    def __init__(self, seed: int = 0):
        r = np.random.default_rng(seed)
        self.mean, self.scale = np.zeros(MEASURES), np.ones(MEASURES)
        self.constant: float | None = None
        self.p = {"W": r.normal(0, 0.3, (MEASURES, HIDDEN)), "b": np.zeros(HIDDEN), "V": r.normal(0, 0.3, (HIDDEN, ATTENTION)), "U": r.normal(0, 0.3, (HIDDEN, ATTENTION)), "a": r.normal(0, 0.3, ATTENTION), "o": r.normal(0, 0.3, HIDDEN), "c": np.zeros(1)}

    def forward(self, x: np.ndarray, first: np.ndarray) -> dict:
        p = self.p
        h = np.tanh((x - self.mean) / self.scale @ p["W"] + p["b"])
        v, u = np.tanh(h @ p["V"]), sigmoid(h @ p["U"])
        e = (v * u) @ p["a"]
        n = np.diff(first)
        e = np.exp(e - np.repeat(np.maximum.reduceat(e, first[:-1]), n))
        att = e / np.repeat(np.add.reduceat(e, first[:-1]), n)
        z = np.add.reduceat(h * att[:, None], first[:-1], axis=0)
        return {"h": h, "v": v, "u": u, "att": att, "z": z, "s": sigmoid(z @ p["o"] + p["c"])}

    def score(self, x: np.ndarray, first: np.ndarray) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(first) - 1, self.constant)
        return self.forward(x, first)["s"] if len(first) > 1 else np.zeros(0)

    def fit(self, x: np.ndarray, first: np.ndarray, y: np.ndarray, epochs: int = EPOCHS, seed: int = 0, decay: float = 1e-4) -> AttentionModel:
        if len(np.unique(y)) < 2:
            self.constant = float(y.mean()) if len(y) else 0.5
            return self
        self.mean, self.scale = x.mean(0), x.std(0) + 1e-3
        adam, r, size = Adam(self.p, 0.01), np.random.default_rng(seed), np.diff(first)
        for _ in range(epochs):
            order = r.permutation(len(y))
            for at in range(0, len(y), 64):
                bag = order[at : at + 64]
                n = size[bag]
                cut = np.concatenate([[0], np.cumsum(n)])
                xs = x[np.repeat(first[bag] - cut[:-1], n) + np.arange(cut[-1])]
                f, p = self.forward(xs, cut), self.p
                ds = (f["s"] - y[bag]) / len(bag)
                dz = ds[:, None] * p["o"]
                dzr = np.repeat(dz, n, axis=0)
                datt = (dzr * f["h"]).sum(1)
                de = f["att"] * (datt - np.repeat(np.add.reduceat(datt * f["att"], cut[:-1]), n))
                dv, du = de[:, None] * p["a"] * f["u"] * (1 - f["v"] ** 2), de[:, None] * p["a"] * f["v"] * f["u"] * (1 - f["u"])
                dh = (dzr * f["att"][:, None] + dv @ p["V"].T + du @ p["U"].T) * (1 - f["h"] ** 2)
                xn = (xs - self.mean) / self.scale
                g = {"W": xn.T @ dh, "b": dh.sum(0), "V": f["h"].T @ dv, "U": f["h"].T @ du, "a": (f["v"] * f["u"]).T @ de, "o": f["z"].T @ ds, "c": ds.sum(keepdims=True)}
                adam.step({k: v + decay * p[k] for k, v in g.items()})
        return self


def _features(batches):
    for b in batches:
        y = b.column("y").to_numpy()
        for rows, t in K.blocks(b.column("text")):
            x, first = encode(t)
            bags = [x[s:e] if e - s <= BAG else x[s + np.arange(BAG) * (e - s) // BAG] for s, e in zip(first[:-1], first[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(y[rows], pa.int32()), pa.array([x.ravel() for x in bags], pa.list_(pa.float64()))], ["y", "x"])


def fit(docs: DataFrame, labels: DataFrame, label: str = "quality", sample: int = SAMPLE) -> AttentionModel:
    """A model fitted on at most `sample` labelled documents outside the held-out fold."""
    rows: pd.DataFrame = labelled_sample(docs, labels, label, _features, "y int, x array<double>", sample)
    bags = [np.asarray(x, float).reshape(-1, MEASURES) for x in rows["x"]]
    order = sorted(range(len(bags)), key=lambda i: (bags[i].shape[0], bags[i].tobytes()))  # whatever order Spark gave
    x = np.concatenate([bags[i] for i in order]) if bags else np.zeros((0, MEASURES))
    first = np.concatenate([[0], np.cumsum([len(bags[i]) for i in order])]).astype(int)
    return AttentionModel().fit(x, first, rows["y"].to_numpy(float)[order] if bags else np.zeros(0))


def score(docs: DataFrame, model: AttentionModel) -> DataFrame:
    """docs with a column score: the chance of label 1. Every passage of every text counts."""

    def run(batches):
        for b in batches:
            for rows, t in K.blocks(b.column("text")):
                yield pa.RecordBatch.from_arrays([b.column("doc_id").slice(rows.start, rows.stop - rows.start), pa.array(model.score(*encode(t)))], ["doc_id", "score"])

    return C.texts_of(docs).mapInArrow(run, "doc_id long, score double")


def accepted(docs: DataFrame, model: AttentionModel, cut: float = CUT) -> DataFrame:
    """The documents that score `cut` or more; all columns and rows that repeat an id stay as they are."""
    names = docs.columns
    at = names.index("text")

    def run(batches):
        for b in batches:
            keep = np.concatenate([model.score(*encode(t)) for _, t in K.blocks(b.column(at))] or [np.zeros(0)]) >= cut
            yield b.filter(pa.array(keep))

    return docs.mapInArrow(run, docs.schema)


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.table(spark, sf_dir, "documents")
    model = fit(docs, C.table(spark, sf_dir, "labels"))
    return score(docs, model).selectExpr("doc_id", "score", f"CAST(score >= {CUT} AS INT) AS predicted").withColumn("held_out", held_out())
