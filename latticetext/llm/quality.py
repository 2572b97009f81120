"""Quality by Bradley-Terry ranking: scores learned from pairs, one document liked better than the other.

A score is linear in FEATURES of the whole text. For pairs of a liked and a disliked document it minimises the logistic loss of
the difference of their features. The threshold is the quantile of scores below which the share of disliked labels falls;
a logistic curve puts that quantile at 0.7, so a prediction of 1 is a score above the quantile.

A text is read once: featured() keeps its features, about 140 bytes a document, and both fitting and scoring go on from there, so no
text travels to its label.

The weights are fitted on about PER_CLASS labelled documents of each class, by a hash of the id, and PAIRS seeded pairs of them; the
mean and spread of each feature and the threshold are those of all labelled documents allowed.

Cases: null and empty texts are the text without words and get a score like any other; a very long text is one row whose words and
pairs of words are counted in memory in proportion to it; ties in score go to 1; labels of one kind
only, or none, give every text 0.7 or, if all are disliked, 0.3; repeated rows give equal rows; an empty table gives an empty
table; other columns are ignored.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticetext.llm.common import Stage
from latticetext.llm.langid import sample_of

PER_CLASS, PAIRS, THRESHOLD = 3000, 60_000, 0.7
_UPPER, _LOWER, _DIGIT = (bytes(range(a, b)) for a, b in ((65, 91), (97, 123), (48, 58)))
_PLAIN = bytes(range(128, 256)) + _UPPER + _LOWER + _DIGIT + b" \n\t\r\x0b\x0c.,;:'-"


def features(text: str | None) -> list[float]:
    """What a text looks like, each part between 0 and about 1."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    words = raw.split()
    n, size = max(len(words), 1), max(len(raw), 1)
    upper, lower = size - len(raw.translate(None, _UPPER)), size - len(raw.translate(None, _LOWER))
    often = Counter(words)
    again = sum(a == b for a, b in zip(words, words[1:]))
    pairs = Counter(zip(words, words[1:]))
    lines = [x for x in raw.split(b"\n") if x.strip()]
    odd = sum(not w[-1:].isalnum() and len(w) > 2 and w[-1:] == w[-2:-1] and w[-1] < 128 for w in words)
    lone = sum(len(w) == 1 and not w.isalnum() and w[0] < 128 for w in words)
    caps = sum(w.isupper() and len(w) > 1 for w in words)
    ends = raw.count(b". ") + raw.count(b".\n") + raw.rstrip().endswith(b".")
    return [
        1.0 if not words else 0.0, min(1.0, math.log1p(len(words)) / 10), math.sqrt(upper / max(upper + lower, 1)), caps / n, odd / n, lone / n,
        math.sqrt(len(raw.translate(None, _PLAIN)) / size), again / n, 1 - len(often) / n, math.sqrt(max(often.values(), default=0) / n),
        1 - len(pairs) / max(len(words) - 1, 1) if len(words) > 1 else 0.0, math.sqrt((size - len(raw.translate(None, _DIGIT))) / size) if raw else 0.0,
        1 - len(set(lines)) / max(len(lines), 1), min(1.0, len(raw) / n / 20), min(1.0, ends / n * 5), min(1.0, raw.count(b"!") / n), min(1.0, raw.count(b"|") / n),
    ]


@dataclass
class Ranking:
    weights: np.ndarray
    mean: np.ndarray
    spread: np.ndarray
    cut: float

    def score(self, x: np.ndarray) -> np.ndarray:
        raw = ((x - self.mean) / self.spread) @ self.weights
        return 1 / (1 + np.exp(-np.clip(raw - self.cut + math.log(THRESHOLD / (1 - THRESHOLD)), -30, 30)))


def bradley_terry(x: np.ndarray, liked: np.ndarray, mean: np.ndarray, spread: np.ndarray, seed: int = 42, ridge: float = 1e-3) -> np.ndarray:
    """Weights by Newton steps on the logistic loss of pair differences; none where one kind is missing."""
    up, down, w = np.flatnonzero(liked), np.flatnonzero(~liked), np.zeros(x.shape[1])
    if not len(up) or not len(down):
        return w
    z = (x - mean) / spread
    rng = np.random.default_rng(seed)
    d = z[rng.choice(up, PAIRS)] - z[rng.choice(down, PAIRS)]
    for _ in range(25):
        p = 1 / (1 + np.exp(-np.clip(d @ w, -30, 30)))
        step = np.linalg.solve((d * (p * (1 - p))[:, None]).T @ d / len(d) + ridge * np.eye(len(w)), d.T @ (1 - p) / len(d) - ridge * w)
        w += step * min(1.0, 3.0 / max(np.abs(step).max(), 1e-12))
        if np.abs(step).max() < 1e-6:
            break
    return w


def featured(docs: DataFrame) -> DataFrame:
    """(doc_id, x) of every row (doc_id, text): its features, staged. Rows that have them already stay as they are."""
    if "x" in docs.columns:
        return docs

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for at in range(0, len(f), 512):
                part = f.iloc[at : at + 512]
                yield pd.DataFrame({"doc_id": part["doc_id"], "x": [features(t) for t in part["text"]]})

    kind = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, x array<double>"
    return Stage(docs.sparkSession, "features").keep(docs.select("doc_id", "text").mapInPandas(work, kind))


def fit(docs: DataFrame, labels: DataFrame, allowed: Column) -> Ranking:
    """Learns from labels (doc_id, quality) of allowed ids and the texts of docs, or what featured() gave of them."""
    known = labels.filter(allowed & F.col("quality").isin(0, 1)).select("doc_id", F.col("quality").cast("int").alias("label"))
    rows = featured(docs).join(known, "doc_id").select("doc_id", "label", "x")
    rows = Stage(docs.sparkSession, "quality").keep(rows)
    k = len(features(""))
    each = [F.col("x")[i] for i in range(k)]
    sums = rows.agg(F.count("*"), F.sum("label"), *[F.avg(c) for c in each], *[F.stddev_pop(c) for c in each]).first()
    n, liked = sums[0], sums[1] or 0
    if not n:
        return Ranking(np.zeros(k), np.zeros(k), np.ones(k), 0.0)
    mean, spread = np.array(sums[2 : 2 + k], float), np.array(sums[2 + k :], float)
    spread[spread < 1e-9] = 1.0
    if liked in (0, n):
        return Ranking(np.zeros(k), mean, spread, 0.0 if liked else 2 * math.log(THRESHOLD / (1 - THRESHOLD)))
    sample = rows.join(F.broadcast(sample_of(rows.select("doc_id", "label"), PER_CLASS, 2 * PER_CLASS)), ["doc_id", "label"]).toPandas()
    sample = sample.sort_values(["doc_id", "label"], kind="stable")
    w = bradley_terry(np.stack(sample["x"].to_numpy()), sample["label"].to_numpy() == 1, mean, spread)
    raw = sum((((c - float(m)) / float(s)) * float(v) for c, m, s, v in zip(each, mean, spread, w)), F.lit(0.0))
    share = 1 - liked / n
    low, high = rows.agg(F.percentile_approx(raw, [max(0.0, share - 1e-4), min(1.0, share + 1e-4)], 100_000)).first()[0]
    return Ranking(w, mean, spread, float((low + high) / 2))


def score_quality(docs: DataFrame, ranking: Ranking) -> DataFrame:
    """(doc_id, score, predicted) of every row of texts, or of what featured() gave of them."""

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for at in range(0, len(f), 512):
                part = f.iloc[at : at + 512]
                s = ranking.score(np.stack(part["x"].to_numpy()))
                yield pd.DataFrame({"doc_id": part["doc_id"], "score": s, "predicted": (s >= THRESHOLD).astype(int)})

    rows = featured(docs).select("doc_id", "x")
    return rows.mapInPandas(work, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, score double, predicted int")
