"""Toxicity by maximum-scoring segment search over token log-odds.

Tokens are words and their leading letters, so that inflected forms share
evidence.  Token log-odds between toxic and other training documents carry an
informative Dirichlet prior; tokens whose deviance chance could explain count for nothing,
and the others are shrunk by it.  A linear-time scan
finds all maximal scoring segments of a text; segment scores are calibrated by
the extreme-value law of random segments of clean text, and the calibrated
evidence of all significant segments becomes a probability.

Edge cases: null counts as empty; an empty text has no segment and gets the
base rate; very long texts take linear time; words never seen score the drift;
an empty table, or one without labels, gives scores from the prior alone;
further columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fold, labelled_sample, sliced, text_of

#: Labelled documents the model is fitted on, at most.
SAMPLE = 5000
DRIFT = 0.2
PRIOR = 500.0
SIGNIFICANT = 0.05
#: Expected chance count under which a segment adds to the document's evidence.
COUNTED = 0.5
#: Word scores a worker remembers.
MEMO = 400_000
_WORD = re.compile(r"[^\W\d_]+")


def words_of(text: str) -> list[str]:
    return _WORD.findall(text.lower())


def tokens_of(word: str) -> list[str]:
    """The word, and its first three to six letters where it is longer."""
    return [word, *[word[:k] + "*" for k in range(3, min(7, len(word)))]]


def maximal_segments(scores) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (start, end, score), in linear time.

    Keeps a stack of disjoint candidate segments with the running total at both
    ends; a new positive score merges with the latest candidate whose left total
    is lower, as long as that candidate's right total is not above the new one.
    """
    stack: list[list] = []  # left total, right total, start, end, link to lower candidate
    total = 0.0
    for i, s in enumerate(scores):
        if s > 0:
            left, right, start = total, total + s, i
            at = len(stack) - 1
            while True:
                while at >= 0 and stack[at][0] >= left:
                    at = stack[at][4]
                if at < 0 or stack[at][1] >= right:
                    stack.append([left, right, start, i + 1, at])
                    break
                left, start, below = stack[at][0], stack[at][2], stack[at][4]
                del stack[at:]
                at = below
        total += s
    return [(s[2], s[3], s[1] - s[0]) for s in stack]


@dataclass
class ToxicModel:
    weights: dict[str, tuple[float, float]]  # token: (score, deviance)
    drift: float
    rate: float  # decay of the extreme-value law
    scale: float  # its scale per word
    intercept: float
    slope: float
    memo: dict[str, float] = field(default_factory=dict)

    def __getstate__(self):
        return self.__dict__ | {"memo": {}}

    def word_score(self, word: str) -> float:
        """Score of the word's most telling token; the drift where none tells."""
        known = self.memo.get(word)
        if known is None:
            if len(self.memo) > MEMO:
                self.memo.clear()
            found = [self.weights[t] for t in tokens_of(word) if t in self.weights]
            known = self.memo[word] = max(found, key=lambda x: x[1])[0] if found else -self.drift
        return known

    def segments(self, words: list[str]) -> list[tuple[int, int, float, float]]:
        """(first word, word after the last, score, expected number of such by chance)."""
        scores = list(map(self.memo.get, words))
        if None in scores:
            scores = [self.word_score(w) if x is None else x for w, x in zip(words, scores)]
        if not scores or max(scores) <= 0:
            return []
        n = len(words)
        return [(a, b, s, self.scale * n * math.exp(-self.rate * s)) for a, b, s in maximal_segments(scores)]

    def evidence(self, words: list[str]) -> float:
        """Sum of -log chance over the segments that chance seldom makes, tempered."""
        return self.evidence_of(self.segments(words))

    @staticmethod
    def evidence_of(segments: list) -> float:
        return math.log1p(sum(-math.log(max(e, 1e-300)) for *_, e in segments if e < COUNTED))

    def score(self, text: str) -> float:
        x = self.intercept + self.slope * self.evidence(words_of(text))
        return 1 / (1 + math.exp(-max(-500.0, min(500.0, x))))


def _without_copies(rows: list) -> list:
    """Drop training texts that share half of their least word hashes with an earlier one."""
    seen: set = set()
    shared: dict[str, str] = {}  # one object per distinct word keeps the sample small
    out = []
    for doc_id, text, y in rows:
        listed = [shared.setdefault(w, w) for w in words_of(text)]
        words = set(listed)
        marks = [(k, min((xxhash.xxh32_intdigest(w, k) for w in words), default=-1)) for k in range(4)]
        if sum(m in seen for m in marks) < 2:
            out.append((doc_id, listed, y))
        seen.update(marks)
    return out


def fit(rows: list) -> ToxicModel:
    """Fit on (doc_id, text, label) rows."""
    rows = _without_copies(rows)
    bad, good = Counter(), Counter()
    for _, words, y in rows:
        (bad if y else good).update({t for w in set(words) for t in tokens_of(w)})
    n_bad, n_good = sum(bad.values()), sum(good.values())
    every = n_bad + n_good
    weights: dict[str, tuple[float, float]] = {}
    known = [w for w in bad.keys() | good.keys() if bad[w] + good[w] > 1]
    needed = 2 * math.log(max(1, len(known)) / 0.05)  # deviance that chance alone rarely reaches in any word
    for w in known if n_bad and n_good else ():
        both = bad[w] + good[w]
        deviance = 2 * sum(n * math.log(n * every / (both * of)) for n, of in ((bad[w], n_bad), (good[w], n_good)) if n)
        if deviance <= needed:
            continue
        prior = PRIOR * both / every
        b, g = bad[w] + prior, good[w] + prior
        odds = math.log(b / (n_bad + PRIOR - b)) - math.log(g / (n_good + PRIOR - g))
        weights[w] = odds * (1 - math.sqrt(needed / deviance)) - DRIFT, deviance
    weights = {w: s for w, s in weights.items() if s[0] > 0 or s[0] < -DRIFT}
    model = ToxicModel(weights, DRIFT, 1.0, 0.1, -2.0, 3.0)
    if not rows:
        return model
    # clean words' score distribution fixes the decay; one more clean word per token is assumed
    clean = Counter()
    for _, words, y in rows:
        if not y:
            clean.update(words)
    chance: Counter = Counter({s: 1 for s, _ in weights.values()})
    for w, n in clean.items():
        chance[model.word_score(w)] += n
    v, p = np.array(list(chance)), np.array(list(chance.values()), float)
    p /= p.sum()
    if (v > 0).any() and (v < 0).any():
        lo, hi = 1e-6, 20.0
        for _ in range(80):
            mid = (lo + hi) / 2
            lo, hi = (lo, mid) if float(p @ np.exp(np.minimum(mid * v, 600))) > 1 else (mid, hi)
        model.rate = max(lo, 0.05)
        # scale from the clean texts: expected number of segments above nothing is matched
        count = sum(len(model.segments(words)) for _, words, y in rows if not y)
        length = sum(len(words) for _, words, y in rows if not y)
        model.scale = min(1.0, max((count + 1) / (length + 1), 1e-6) * math.exp(model.rate * float(v[v > 0].min())))
    x = np.array([model.evidence(words) for _, words, _ in rows])
    y = np.array([float(y) for *_, y in rows])
    a, b = math.log((y.mean() + 0.01) / (1.01 - y.mean())), 1.0
    for _ in range(50):  # Newton steps on the two calibration numbers, lightly penalised
        q = 1 / (1 + np.exp(-np.clip(a + b * x, -30, 30)))
        w = q * (1 - q) + 1e-9
        g = np.array([(q - y).sum() + 1e-3 * a, ((q - y) * x).sum() + 1e-1 * b])
        h = np.array([[w.sum() + 1e-3, (w * x).sum()], [(w * x).sum(), (w * x * x).sum() + 1e-1]])
        step = np.linalg.solve(h, g)
        a, b = a - float(step[0]), b - float(step[1])
        if abs(step).max() < 1e-9:
            break
    model.intercept, model.slope = a, max(b, 0.0)
    return model


def scored(docs: DataFrame, model: ToxicModel) -> DataFrame:
    """(doc_id, score, passages): passages are the significant segments as word ranges."""

    def run(batches):
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for some, part in sliced(ids, texts):
                scores, spans = [], []
                for text in part:
                    words = words_of(text)
                    found = model.segments(words)
                    spans.append(",".join(f"{a}:{b}" for a, b, _, e in found if e < SIGNIFICANT))
                    x = model.evidence_of(found)
                    scores.append(1 / (1 + math.exp(-max(-500.0, min(500.0, model.intercept + model.slope * x)))))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(some, pa.int64()), pa.array(scores, pa.float64()), pa.array(spans, pa.string())],
                    names=["doc_id", "score", "passages"],
                )

    slim = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"))
    return slim.mapInArrow(run, "doc_id long, score double, passages string")


def toxicity(docs: DataFrame, labels: DataFrame, most: int = SAMPLE) -> DataFrame:
    """(doc_id, held_out, score, predicted, passages) of every document."""
    rows = labelled_sample(docs, labels, "toxic", fold(F.col("doc_id"), 5) != 0, most, 51)
    out = scored(docs, fit(rows))
    return out.select(
        "doc_id", (fold(F.col("doc_id"), 5) == 0).alias("held_out"), "score",
        (F.col("score") >= 0.5).cast("int").alias("predicted"), "passages",
    )
