"""Language identification by the nearest of several centroids of each language.

A text is the counts of its two- and three-byte runs, lower-cased, all but letters blank, hashed into DIMS places, times their
inverse document frequency, scaled to length one. Each language has CENTROIDS means of such vectors, from spherical k-means;
the language is that of the centroid of largest cosine. A text further from every centroid than its language's reach is rejected.

Document frequencies are counted over all documents allowed, and a language's reach is the distance that REACH of all its allowed
documents keep within, plus MARGIN, but FLOOR at least, which is for languages of few documents. Only the centroids are fitted on a
sample: of each language about PER_LANGUAGE of the documents allowed, and about SAMPLE in all, by a hash of the id (five a language
where there are more than SAMPLE / 5 of them). Everything else reads every row whole.

Cases: null texts and texts without a letter are `und` with score 0; ties go to the language first in code points; a table
without any labelled row gives `und` throughout; a very long text is counted whole, in memory in proportion to it; repeated rows give
equal rows; an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticetext.llm.common import giving_back

DIMS, CENTROIDS, PER_LANGUAGE, SAMPLE, SMALL = 4096, 4, 500, 6000, 0.1
REACH, MARGIN, FLOOR, BINS = 0.999, 0.05, 0.4, 1000
_LETTER = re.compile(r"[^\W\d_]")
_BLANKED = np.array([i if i >= 128 or 97 <= i <= 122 else 32 for i in range(256)], np.uint32)


def counts(text: str | None) -> np.ndarray:
    """How often each hashed run of two or three bytes occurs."""
    b = _BLANKED[np.frombuffer(f" {(text or '').lower()} ".encode("utf-8", "surrogatepass"), np.uint8)]
    b = b[np.append(True, (b[1:] != 32) | (b[:-1] != 32))]  # a run of blanks is one
    two = b[:-1] * np.uint32(0x9E3779B1) + b[1:] * np.uint32(0x85EBCA77)
    three = two[:-1] * np.uint32(0xC2B2AE3D) + b[2:] * np.uint32(0x27D4EB2F)
    shift = np.uint32(32 - DIMS.bit_length() + 1)
    both = np.concatenate([(two * np.uint32(0x165667B1)) >> shift, ((three ^ (three >> np.uint32(15))) * np.uint32(0x165667B1)) >> shift])
    return np.bincount(both, minlength=DIMS).astype(np.float32)


def _scaled(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.sqrt((x * x).sum(1, keepdims=True)), 1e-12)


@dataclass
class Model:
    languages: list[str]  # of each centroid
    centroids: np.ndarray
    idf: np.ndarray
    reach: dict[str, float]  # the distance from its nearest centroid within which a text is the language's

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float], list[bool]]:
        known = [bool(t and _LETTER.search(t)) and bool(self.languages) for t in texts]
        names, scores, rejected = ["und"] * len(texts), [0.0] * len(texts), [True] * len(texts)
        at = [i for i, k in enumerate(known) if k]
        if at:
            x = _scaled(np.stack([counts(texts[i]) for i in at]) * self.idf)
            near = x @ self.centroids.T
            best = near.argmax(1)
            for i, c, s in zip(at, best.tolist(), near.max(1).tolist()):
                names[i] = self.languages[c]
                scores[i] = min(1.0, max(0.0, s))
                rejected[i] = 1 - s > self.reach[names[i]]
        return names, scores, rejected


def _means(x: np.ndarray, k: int, seed: int) -> np.ndarray:
    """Spherical k-means. A cluster of less than SMALL of the rows is no centroid: mislabelled texts would make one of their own."""
    rng = np.random.default_rng(seed)
    c = x[rng.choice(len(x), min(k, len(x)), replace=False)]
    for _ in range(12):
        own = (x @ c.T).argmax(1)
        many = np.bincount(own, minlength=len(c))
        c = _scaled(np.stack([x[own == j].mean(0) for j in range(len(c)) if many[j] >= max(SMALL * len(x), many.max() if many.max() < SMALL * len(x) else 0)]))
    return c


def sample_of(rows: DataFrame, per: int, most: int) -> DataFrame:
    """(doc_id, label) of rows with these columns: of each label the share, by a hash of the id, that makes about `per` rows.

    With many labels the share is less, so that about `most` rows come in all. Nothing is sorted, and no label goes to one task; the
    labels and their counts are what reaches the driver.
    """
    rows = rows.filter("doc_id is not null and label is not null")
    n = {r["label"]: r["count"] for r in rows.groupBy("label").count().collect()}
    per = max(5, min(per, most // max(len(n), 1)))
    shares = rows.sparkSession.createDataFrame([(k, min(1.0, per / v)) for k, v in n.items()], f"label {rows.schema['label'].dataType.simpleString()}, share double")
    place = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 40)) / float(1 << 40)
    return rows.join(F.broadcast(shares), "label").filter(place < F.col("share")).select("doc_id", "label").distinct()


def fit(docs: DataFrame, allowed: Column, seed: int = 42) -> Model:
    ids = sample_of(docs.filter(allowed).select("doc_id", F.col("lang").alias("label")), PER_LANGUAGE, SAMPLE)

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            yield pd.DataFrame({"label": f["label"], "doc_id": f["doc_id"], "x": [counts(t).tobytes() for t in f["text"]]})

    rows = docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id").filter("text is not null")
    got = rows.mapInPandas(giving_back(work), "label string, doc_id long, x binary").toPandas().sort_values(["label", "doc_id", "x"])
    if not len(got):
        return Model([], np.zeros((0, DIMS), np.float32), np.ones(DIMS, np.float32), {})
    known = docs.filter(allowed & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("lang", "text")
    idf = _idf(known)
    x = _scaled(np.frombuffer(b"".join(got["x"]), np.float32).reshape(-1, DIMS) * idf)
    names, parts = [], []
    for name, at in got.reset_index(drop=True).groupby("label").indices.items():
        c = _means(x[at], CENTROIDS, seed)
        names += [name] * len(c)
        parts.append(c)
    model = Model(names, np.concatenate(parts).astype(np.float32), idf, dict.fromkeys(names, FLOOR))
    return _reached(known, model)


def _idf(known: DataFrame) -> np.ndarray:
    """Inverse document frequencies over all rows; a task gives its DIMS counters, and they are summed by place."""

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen, n = np.zeros(DIMS, np.int64), 0
        for f in frames:
            for t in f["text"]:
                seen += counts(t) > 0
            n += len(f)
        yield pd.DataFrame({"place": np.arange(-1, DIMS), "n": np.concatenate([[n], seen])})

    rows = known.select("text").mapInPandas(giving_back(work), "place int, n long").groupBy("place").agg(F.sum("n").alias("n")).orderBy("place").toPandas()
    n = rows["n"].to_numpy()
    return (np.log((1 + n[0]) / (1 + n[1:])) + 1).astype(np.float32) if len(n) else np.ones(DIMS, np.float32)


def _reached(known: DataFrame, model: Model) -> Model:
    """The model with the reach of each language: a quantile of the distances of all its rows, in steps of 1 / BINS."""
    sent = known.sparkSession.sparkContext.broadcast(model)
    own = {name: np.array([n == name for n in model.languages]) for name in set(model.languages)}

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        m = sent.value
        for f in frames:
            for at in range(0, len(f), 256):
                part = f.iloc[at : at + 256]
                part = part[part["lang"].isin(own.keys())]
                if len(part):
                    near = _scaled(np.stack([counts(t) for t in part["text"]]) * m.idf) @ m.centroids.T
                    mine = np.stack([own[name] for name in part["lang"]])
                    away = 1 - np.where(mine, near, -1).max(1)
                    yield pd.DataFrame({"lang": part["lang"].to_numpy(), "bin": np.ceil(np.clip(away, 0, 1) * BINS).astype(np.int32)})

    rows = known.mapInPandas(giving_back(work), "lang string, bin int").groupBy("lang", "bin").count().toPandas()
    for name, g in rows.sort_values("bin").groupby("lang"):
        total = np.cumsum(g["count"].to_numpy())
        model.reach[name] = max(FLOOR, float(g["bin"].to_numpy()[np.searchsorted(total, REACH * total[-1])]) / BINS + MARGIN)
    return model


def identify(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, lang_pred, score, rejected) of every row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)  # DIMS floats for each centroid, and the fit has bounded those

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for at in range(0, len(f), 256):
                part = f.iloc[at : at + 256]
                names, scores, rejected = sent.value.predict(part["text"].tolist())
                yield pd.DataFrame({"doc_id": part["doc_id"], "lang_pred": names, "score": scores, "rejected": rejected})

    return docs.select("doc_id", "text").mapInPandas(giving_back(work), "doc_id long, lang_pred string, score double, rejected boolean")


def accepted(docs: DataFrame, model: Model) -> DataFrame:
    """The documents that aren't rejected, with their own columns."""
    sent, names = docs.sparkSession.sparkContext.broadcast(model), docs.columns

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for at in range(0, len(f), 256):
                part = f.iloc[at : at + 256]
                yield part[[not r for r in sent.value.predict(part["text"].tolist())[2]]]

    return docs.mapInPandas(giving_back(work), docs.schema).select(*names)


def crc(column: str = "doc_id") -> Column:
    """crc32 of the id as text."""
    return F.crc32(F.col(column).cast("string").cast("binary"))


def held_out(folds: int, fold: int) -> Column:
    return F.coalesce(crc() % folds == fold, F.lit(False))
