"""What the registered experiments ask for, and byte pairs of a whole vocabulary."""

from __future__ import annotations

import random

import numpy as np
import pytest

from latticetext.config import Config
from latticetext.operators import dictionary, lattice, nets, subword
from latticetext.plans import catalog_more, workloads


@pytest.fixture
def asked(monkeypatch):
    """What a query hands to score_table()."""
    out = {}
    monkeypatch.setattr(workloads, "score_table", lambda spark, d, tasks, methods, config, runs=None: out.update(methods=methods, config=config, runs=runs or config.train.runs))
    return out


def test_byte_pairs_have_a_whole_vocabulary(asked):
    catalog_more.baseline_scores(None, "")
    assert "byte_pair" in asked["methods"] and asked["config"].subword.vocab_size == Config().subword.vocab_size


def test_speakers_are_scored_in_all_runs(asked):
    catalog_more.scores_role(None, "")
    assert asked["runs"] == Config().train.runs == 5 and asked["methods"] == ["dictionary", "subword", "subword_samp", "joint_sp", "joint_unsp"]


def _plain_cut(chunk: str, merges: list[tuple[str, str]]) -> list[str]:
    out = list(chunk)
    for pair in merges:
        i = 0
        while i < len(out) - 1:
            if (out[i], out[i + 1]) == pair:
                out[i : i + 2] = ["".join(pair)]
            i += 1
    return out


def test_held_byte_pairs_are_those_of_the_joins(spark):
    rng = random.Random(3)
    rows = {"".join(rng.choices("aab😀", k=rng.randint(1, 9))): rng.randint(1, 9) for _ in range(40)}
    df = spark.createDataFrame([*rows.items(), ("", 2), (None, 1)], "chunk string, n long").cache()
    merges = subword.fit_byte_pair(df, 8)
    assert len(merges) == 8 and merges == subword.fit_byte_pair(df, 8, most=-1)
    whole = subword.merged_pairs(rows.items(), 10_000)
    assert whole[:8] == merges and all(len(_plain_cut(c, whole)) == 1 for c in rows)  # until no pair is left
    assert {r["chunk"]: r["cut"] for r in subword.cut_byte_pair(df, merges).collect()} == {**{c: _plain_cut(c, merges) for c in rows}, "": [], None: None}


def test_byte_pairs_that_come_again():
    """bcd is made by b+cd, joined to abcd, and made anew by bc+d: merges hold a+bcd twice, and a cut takes it at both places."""
    merges = [("c", "d"), ("b", "cd"), ("a", "bcd"), ("b", "c"), ("bc", "d"), ("a", "bcd")]
    rng = random.Random(5)
    for _ in range(300):
        order = [rng.choice(merges) for _ in range(6)]
        at = {}
        for k, m in enumerate(order):
            at.setdefault(m, []).append(k)
        chunk = "".join(rng.choices("abcd", k=12)) + "abcd"
        assert subword.joined(chunk, order, at) == _plain_cut(chunk, order)


def test_held_cuts_are_those_of_the_joins(spark, monkeypatch):
    rng = random.Random(7)
    chunks = {"".join(rng.choices("abé😀", k=rng.randint(1, 14))) for _ in range(60)}
    df = spark.createDataFrame([(c,) for c in [*chunks, "", None]], "chunk string").cache()
    words = spark.createDataFrame([("ab", 3), ("abé", 2), ("b", 1), ("é😀a", 4), ("😀😀", 2), (None, 1)], "token string, n long").cache()
    model = subword.SubwordModel(words.filter("token is not null").selectExpr("token", "n / 12.0 AS p"), 8, [])
    rows = lambda cut: {r["chunk"]: r["cut"] for r in cut.collect()}
    longest, best = rows(dictionary.cut_longest_match(df, words, 8, -1)), rows(subword.cut_subword(df, model, -1))
    spans, long = lattice.candidate_spans, []
    monkeypatch.setattr(lattice, "candidate_spans", lambda chunks, max_len=8: long.extend([max_len] * (max_len > 1)) or spans(chunks, max_len))
    assert rows(dictionary.cut_longest_match(df, words)) == longest and set(longest) == chunks | {""}
    assert rows(subword.cut_subword(df, model)) == best and set(best) == chunks
    assert not long  # spans of all lengths were joined before


def test_masks_of_a_mini_batch_are_those_of_its_sentences():
    shapes, keys = [(3, 4), (0, 4), (5, 4)], [(0, 1, k, "token") for k in (7, 8, 9)]
    each = np.concatenate([nets.keep_mask(s, 0.5, k).ravel() for s, k in zip(shapes, keys)])
    assert (nets.keep_masks(shapes, 0.5, keys) == each).all() and len(nets.keep_masks([], 0.5, [])) == 0
