"""Document quality by attention-based multiple-instance learning.

A document is a bag of passages.  Each passage is encoded by character-class
shares, hashed byte pairs and word repetition; gated attention, learnt from
document labels only, weighs the passages; the weighted representation is
scored.

Edge cases: null counts as empty; an empty text is one empty passage and gets a
score too; very long texts give more passages, all of which are read; repeated
rows score alike; without labels the score is 0.5; further columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import fold, labelled_sample, sliced, text_of

#: Labelled documents the model is fitted on, at most.
SAMPLE = 4000
PASSAGE = 600
#: Characters encoded together; on the way they take some forty bytes each.
PORTION = 750_000
PAIRS = 48
ACCEPT = 0.7

_CLASS = np.full(256, 11, np.int64)  # further punctuation
for _i, _s in enumerate(["abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", " ", "\n\t\r", ".", ",", "!", "|", "%&$#*^~@", "'\"-()"]):
    for _c in _s:
        _CLASS[ord(_c)] = _i
_CLASS[128:192] = 13
_CLASS[192:] = 12
CLASSES = 14
WIDTH = CLASSES + PAIRS + 6


def passages(text: str, size: int = PASSAGE) -> list[str]:
    """Cut at line ends, or at spaces in long lines, into parts of about ``size``."""
    out, held, load = [], [], 0
    for line in text.split("\n"):
        at = 0
        while len(line) - at > size:
            cut = line.rfind(" ", at + 1, at + size)
            cut = cut if cut > 0 else at + size
            held.append(line[at:cut])
            out.append("\n".join(held))
            held, load, at = [], 0, cut
        line = line[at:] if at else line
        if load + len(line) > size and held:
            out.append("\n".join(held))
            held, load = [], 0
        held.append(line)
        load += len(line) + 1
    out.append("\n".join(held))
    return out


def encode(parts: list[str]) -> np.ndarray:
    """One feature row per passage."""
    raws = [p.encode("utf-8", "surrogatepass") for p in parts]
    sizes = np.array([len(r) for r in raws])
    whole = np.frombuffer(b"".join(raws), dtype=np.uint8).astype(np.int64)
    owner = np.repeat(np.arange(len(parts)), sizes)
    n = len(parts)
    x = np.zeros((n, WIDTH))
    per = np.maximum(sizes, 1)[:, None]
    x[:, :CLASSES] = np.bincount(owner * CLASSES + _CLASS[whole], minlength=n * CLASSES).reshape(n, CLASSES) / per
    if whole.size > 1:
        pair = (whole[:-1] * 31 + whole[1:] * 17) % PAIRS
        inside = owner[:-1] == owner[1:]
        x[:, CLASSES : CLASSES + PAIRS] = (
            np.bincount(owner[:-1][inside] * PAIRS + pair[inside], minlength=n * PAIRS).reshape(n, PAIRS) / per
        )
    at = CLASSES + PAIRS
    for i, p in enumerate(parts):
        words = p.split()
        k = len(words)
        if k:
            x[i, at] = sum(a == b for a, b in zip(words, words[1:])) / k
            x[i, at + 1] = len(set(words)) / k
            x[i, at + 2] = min(len(p) / k, 40) / 10
            x[i, at + 3] = sum(w.isupper() for w in words) / k
            x[i, at + 4] = sum(not w[-1].isalnum() for w in words) / k
        x[i, at + 5] = np.log1p(k) / 5
    return x


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


@dataclass
class BagModel:
    """Encoder, gated attention and scorer."""

    mean: np.ndarray
    spread: np.ndarray
    p: dict

    def forward(self, x: np.ndarray, starts: np.ndarray):
        p = self.p
        sizes = np.diff(np.r_[starts, len(x)])
        h = np.tanh(x @ p["We"] + p["be"])
        t, g = np.tanh(h @ p["Va"]), _sigmoid(h @ p["Ua"])
        e = (t * g) @ p["wa"]
        e = np.exp(e - np.repeat(np.maximum.reduceat(e, starts), sizes))
        a = e / np.repeat(np.add.reduceat(e, starts), sizes)
        z = np.add.reduceat(a[:, None] * h, starts)
        return h, t, g, a, z, _sigmoid(z @ p["c"] + p["c0"]), sizes

    def score(self, texts: list[str]) -> np.ndarray:
        if not texts:
            return np.zeros(0)
        bags = [passages(t) for t in texts]
        starts = np.r_[0, np.cumsum([len(b) for b in bags])[:-1]].astype(int)
        x = (encode([p for b in bags for p in b]) - self.mean) / self.spread
        return self.forward(x, starts)[5]


def gradients(model: BagModel, x: np.ndarray, starts: np.ndarray, y: np.ndarray) -> dict[str, np.ndarray]:
    """Gradient of the mean log loss over bags in every parameter."""
    p, grad = model.p, {}
    h, t, g, a, z, q, sizes = model.forward(x, starts)
    out = (q - y) / len(y)
    grad["c"], grad["c0"] = z.T @ out, out.sum(keepdims=True)
    dz = np.repeat(out[:, None] * p["c"], sizes, 0)
    da = (dz * h).sum(1)
    de = a * (da - np.repeat(np.add.reduceat(a * da, starts), sizes))
    grad["wa"] = (t * g).T @ de
    dt, dg = de[:, None] * p["wa"] * g * (1 - t * t), de[:, None] * p["wa"] * t * g * (1 - g)
    grad["Va"], grad["Ua"] = h.T @ dt, h.T @ dg
    dh = (a[:, None] * dz + dt @ p["Va"].T + dg @ p["Ua"].T) * (1 - h * h)
    grad["We"], grad["be"] = x.T @ dh, dh.sum(0)
    return grad


def fit(rows: list, hidden: int = 16, gate: int = 8, steps: int = 260, rate: float = 0.02, seed: int = 9) -> BagModel:
    """Fit on (doc_id, text, label) rows by full-batch adaptive gradient steps."""
    rng = np.random.default_rng(seed)
    p = {
        "We": rng.standard_normal((WIDTH, hidden)) / np.sqrt(WIDTH), "be": np.zeros(hidden),
        "Va": rng.standard_normal((hidden, gate)) / 4, "Ua": rng.standard_normal((hidden, gate)) / 4,
        "wa": rng.standard_normal(gate) / 4, "c": np.zeros(hidden), "c0": np.zeros(1),
    }
    model = BagModel(np.zeros(WIDTH), np.ones(WIDTH), p)
    if not rows:
        return model
    bags = [passages(t) for _, t, _ in rows]
    starts = np.r_[0, np.cumsum([len(b) for b in bags])[:-1]].astype(int)
    x = np.vstack([encode([q for b in bags[i : i + 100] for q in b]) for i in range(0, len(bags), 100)])
    model.mean, model.spread = x.mean(0), x.std(0) + 1e-3
    x = (x - model.mean) / model.spread
    y = np.array([float(v) for *_, v in rows])
    first = {k: np.zeros_like(v) for k, v in p.items()}
    second = {k: np.zeros_like(v) for k, v in p.items()}
    for step in range(1, steps + 1):
        grad = gradients(model, x, starts, y)
        grad["c"], grad["We"] = grad["c"] + 1e-4 * p["c"], grad["We"] + 1e-4 * p["We"]
        for k in p:
            first[k] = 0.9 * first[k] + 0.1 * grad[k]
            second[k] = 0.999 * second[k] + 0.001 * grad[k] ** 2
            p[k] = p[k] - rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)
    return model


def learnt(docs: DataFrame, labels: DataFrame, most: int = SAMPLE) -> BagModel:
    """The model from at most ``most`` labelled rows whose fold is not 2."""
    return fit(labelled_sample(docs, labels, "quality", fold(F.col("doc_id"), 4) != 2, most, 91))


def scores(texts: list[str], model: BagModel) -> np.ndarray:
    """Scores of whole texts, a portion at a time."""
    parts = [model.score(list(p)) for _, p in sliced(range(len(texts)), texts, PORTION)]
    return np.concatenate(parts) if parts else np.zeros(0)


def score_column(text: Column, model: BagModel) -> Column:
    """Score of whole texts as a column expression (Arrow batches)."""

    def run(series: pd.Series) -> pd.Series:
        return pd.Series(scores(series.tolist(), model))

    return F.pandas_udf(run, "double")(text)


def quality(docs: DataFrame, labels: DataFrame, most: int = SAMPLE) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every document."""
    model = learnt(docs, labels, most)
    slim = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"))
    out = slim.select("doc_id", score_column(F.col("text"), model).alias("score"))
    return out.select(
        "doc_id", (fold(F.col("doc_id"), 4) == 2).alias("held_out"), "score",
        (F.col("score") >= ACCEPT).cast("int").alias("predicted"),
    )
