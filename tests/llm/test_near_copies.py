"""Near copies against all pairs of exact similarities."""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pytest

import corpus_pipeline
from latticetext.llm import near_copies, simhash
from tests.llm.test_texts import KIND, words


@lru_cache(None)
def plain_shingles(text, k=5):
    w = words(text.lower())
    return frozenset(tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1)))


def plain_similarity(x, y):
    a, b = plain_shingles(x), plain_shingles(y)
    return len(a & b) / len(a | b)


def check_whole(texts, kept):
    """No two that stay are near copies, and whatever went has one that it is a near copy of."""
    near = {(i, j) for i in texts for j in texts if i < j and plain_similarity(texts[i], texts[j]) >= 0.8}
    assert near and not [p for p in near if set(p) <= kept]
    assert all(any(i in p for p in near) for i in set(texts) - kept)


@pytest.mark.parametrize("block", [256, 2])
def test_no_near_copies_stay(spark, block, monkeypatch):
    monkeypatch.setattr(near_copies, "BLOCK", block)
    rng, texts = np.random.default_rng(3), {}
    for c in range(12):  # groups of one text with few words changed, near and less near
        base = [f"w{x}" for x in rng.integers(0, 5000, 150)]
        for _ in range(12):
            t = list(base)
            for at in rng.choice(150, rng.integers(0, 8), replace=False):
                t[at] = f"v{rng.integers(0, 10**6)}"
            texts[len(texts)] = " ".join(t).upper() if c % 2 else " ".join(t)
    df = spark.createDataFrame([*texts.items(), (None, texts[0]), (900, ""), (901, None), (902, "two words")], "doc_id long, text string").repartition(5)
    kept = [r["doc_id"] for r in near_copies.without_near_copies(df).collect()]
    assert {900, 901, 902} <= set(kept) and None not in kept and len(kept) == len(set(kept))
    check_whole(texts, {i for i in kept if i in texts})


def test_the_stage_leaves_no_near_copies(spark, sf):
    docs = corpus_pipeline.language_id(spark, spark.read.parquet(f"{sf}/documents.parquet"), sf)
    texts = {r["doc_id"]: r["text"] for r in simhash.one_of_each(docs).collect()}
    check_whole(texts, {r["doc_id"] for r in corpus_pipeline.near_dedup(spark, docs, sf).collect()})


def test_odd_tables(spark):
    assert near_copies.without_near_copies(spark.createDataFrame([], KIND)).count() == 0
