"""Many draws and best cuts at once, against the same one by one."""

from __future__ import annotations

import random
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

from latticetext.config import SmoothingPriors
from latticetext.operators import blocks, gibbs, kernel, lattice, lm
from latticetext.operators.chunks import distinct_chunks

WORDS = ["the", "quick", "fox", "a", "lazy", "transmission", "internationalisation", "日本語テキスト", "naïve", "😀x"]


def sentences(n, seed=1):
    rng = random.Random(seed)
    return [[rng.choice(WORDS) for _ in range(rng.randint(0, 12))] for _ in range(n)]


def counts_of(cuts, **options):
    c = kernel.Counts(SmoothingPriors(0.7, 1.3, 2.0), **{k: v for k, v in options.items() if k != "frozen_bigrams"})
    for t in cuts:
        c.add(t)
    c.frozen_bigrams = bool(options.get("frozen_bigrams"))
    return c


@pytest.mark.parametrize("options", [{}, {"end_symbol": True}, {"frozen_bigrams": True}, {"flat_over_types": 40}])
@pytest.mark.parametrize("single", [False, True])
def test_sentences_at_once_are_drawn_as_one_by_one(options, single, monkeypatch):
    chunks = sentences(200)
    old = [list("".join(s)) if single else s for s in chunks]
    c = counts_of(old, **options)
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(chunks))), pa.array(chunks, pa.list_(pa.string())), pa.array(old, pa.list_(pa.string()))], ["sent_id", "chunks", "tokens"])
    want = [gibbs.redraw(c, t, s, (1, 2, i), 8) for i, (s, t) in enumerate(zip(chunks, old))]
    for cells in (8_000_000, 10):
        monkeypatch.setattr(blocks, "CELLS", cells)
        assert blocks.redrawn(batch, blocks.Known(c), (1, 2), 8).column("tokens").to_pylist() == want
    monkeypatch.setattr(blocks, "CHARS", 50)
    assert blocks.redrawn(batch.slice(3, 90), blocks.Known(c), (1, 2), 8).column("tokens").to_pylist() == want[3:93]


def test_best_cuts_and_spans_at_once():
    c = counts_of(sentences(100))
    known, words = blocks.Known(c), [*WORDS, "thequickfox", "unseen", "zz日本the" * 9]
    assert blocks.best_cuts(words, known) == [kernel.best(w, kernel.span_probs(w, c.prob, 8)) for w in words]
    rows = [r for w in words for r in kernel.span_probs(w, c.prob, 8)]
    assert [list(p[: len(r)]) for p, r in zip(known.spans(blocks.Text(pa.array(words)), 8), rows)] == rows
    assert kernel.Spans(c).probs("thequickfox", 8) == kernel.span_probs("thequickfox", c.prob, 8)


def test_places_draw_alike_by_lattices_and_by_held_counts(spark):
    rows = [(i, k, w) for i, s in enumerate(sentences(60, 5)) for k, w in enumerate(s)]
    places = spark.createDataFrame(rows, "sent_id long, pos int, chunk string")
    model = lm.NestedUnigramModel.from_counts(lm.token_counts(places.select(lm.F.col("chunk").alias("token"))))
    lats = lattice.model_lattices(distinct_chunks(places), model)
    want = lattice.sample_cut(places.join(lattice.forward_table(lats), "chunk"), 7, 1, ["sent_id", "pos"])
    got = [blocks.sample_places(places, lats, 7, 1, ["sent_id", "pos"], 8, 5), gibbs.sampled_places(places, model, 7, 1, ["sent_id", "pos"]), gibbs.sampled_places(places, model, 7, 1, ["sent_id", "pos"], most=1)]
    key = lambda df: sorted((r["sent_id"], r["pos"], r["chunk"], "/".join(r["cut"])) for r in df.select("sent_id", "pos", "chunk", "cut").collect())
    assert all(key(df) == key(want) for df in got) and len(rows) == len(key(want))


def test_sentence_pairs_are_counted_by_token_and_by_border(spark):
    """A line of many tokens costs its length, not its square."""
    cuts = [["ab", "c", "", "de"], [], ["x"], ["é日", "😀"], ["ab", "ab"], ["a" * 300] * 300]
    got = lm.sentence_bigram_counts(spark.createDataFrame([(c,) for c in cuts], "tokens array<string>")).collect()
    want = Counter(p for c in cuts for s in ["".join(c)] for p in zip(s, s[1:]))
    assert {(r["prev"], r["ch"]): r["n"] for r in got} == want


def test_stream_best_cuts_with_more_tokens_than_a_worker_holds(spark, sf, monkeypatch):
    """Beyond the bound the same cuts come from joins; it was an error."""
    from latticetext.plans import catalog_more

    held = sorted(map(tuple, catalog_more.stream_best_cuts(spark, sf).collect()))
    monkeypatch.setattr(catalog_more, "ARRAY_TOKENS", 1)
    assert sorted(map(tuple, catalog_more.stream_best_cuts(spark, sf).collect())) == held


def test_a_long_epoch_is_not_a_job_for_each_step(spark, monkeypatch):
    """More sentences than a task once took whole: its steps still come one after another in one task, a batch at a time."""
    from latticetext.config import small
    from latticetext.plans import joint

    monkeypatch.setattr(joint, "ROWS_HERE", 20)
    monkeypatch.setattr(joint, "run_spread", lambda *_: pytest.fail("a job for each step"))
    df = spark.createDataFrame([(i, WORDS[i % 4] + " " + WORDS[i // 4 % 4], i % 2) for i in range(120)], "sent_id long, text string, label int")
    model = joint.fit_joint(df, df, small().with_(train={"epochs": 1, "batch_size": 16}), 2)
    assert model.epoch == 1 and model.history[0][1] > 0


def test_batches_may_go_on_in_the_next_frame():
    import pandas as pd

    from latticetext.plans import joint

    rows = pd.DataFrame({"batch": [0, 0, 1, 2, 2, 2, 5], "sent_id": range(7)})
    for cuts in ((0, 7), (0, 1, 4, 5, 7), (0, 2, 2, 3, 7)):
        got = list(joint._batches(rows.iloc[a:b] for a, b in zip(cuts, cuts[1:])))
        assert [g["sent_id"].tolist() for g in got] == [[0, 1], [2], [3, 4, 5], [6]]


@pytest.mark.parametrize("options", [{}, {"end_symbol": True}, {"frozen_bigrams": True}, {"flat_over_types": 40}])
def test_a_chain_on_moving_counts_draws_as_one_by_one(options):
    chunks, old = sentences(64), [[w[k : k + 8] for w in s for k in range(0, len(w), 8)] for s in sentences(64)]
    c = counts_of(old, **options)
    lists = lambda x: pa.array(x, pa.list_(pa.string()))
    moving = blocks.Moving(blocks.Known(c), 8)
    for epoch in (1, 2):
        for k in range(0, 64, 4):
            batch = pa.RecordBatch.from_arrays([pa.array(range(k, k + 4)), lists(chunks[k : k + 4]), lists(old[k : k + 4])], ["sent_id", "chunks", "tokens"])
            new = blocks.redrawn(batch, moving, (1, epoch), 8).column("tokens")
            moving.add(batch.column("tokens"), -1)
            moving.add(new)
            want = [gibbs.redraw(c, t, s, (1, epoch, i), 8, 8) for i, (s, t) in enumerate(zip(chunks[k : k + 4], old[k : k + 4]), k)]
            for was, now in zip(old[k : k + 4], want):
                c.add(was, -1)
                c.add(now)
            assert new.to_pylist() == want
            old[k : k + 4] = want
    held = {t: n for t, n in c.tokens.items() if n}
    assert moving.tokens.tally.get(blocks.whole(blocks.Text(pa.array(list(held))))).tolist() == list(held.values())


def test_a_tally_holds_keys_that_meet_at_one_place():
    tally = blocks.Tally(np.zeros(0, np.uint64), np.zeros(0, np.int64))
    want, rng = Counter(), np.random.default_rng(1)
    for _ in range(40):
        keys, values = rng.integers(0, 3_000, 700).astype(np.uint64), rng.integers(-2, 3, 700)
        tally.add(keys, values)
        for k, v in zip(keys.tolist(), values.tolist()):
            want[k] += v
    assert tally.get(np.arange(4_000).astype(np.uint64)).tolist() == [want[k] for k in range(4_000)]


def test_best_cuts_held_equal_the_native_ones(spark):
    words = [*WORDS, "thequickfox", "unseen", "zz日本the" * 9, "thelazyfox" * 200]
    model = lm.NestedUnigramModel.from_counts(lm.token_counts(spark.createDataFrame([(t,) for s in sentences(100) for t in s], "token string")))
    chunks = spark.createDataFrame([(w,) for w in words], "chunk string")
    want = {r["chunk"]: r["cut"] for r in lattice.best_cut(lattice.model_lattices(chunks, model)).collect()}
    assert {r["chunk"]: r["cut"] for r in blocks.best_held(chunks, gibbs.known(model.tokens, SmoothingPriors())).collect()} == want


def test_long_tokens_are_cut_again_without_joins(spark, monkeypatch):
    counts = lm.token_counts(spark.createDataFrame([(t,) for s in sentences(100) for t in s], "token string"))
    model = lm.NestedUnigramModel.from_counts(counts, SmoothingPriors(0.7, 1.3, 2.0), end_symbol=True)
    rows = lambda df: sorted((r["chunk"], r["cut"]) for r in df.collect())
    want = rows(gibbs.retokenized(counts, model, 5, 0))
    monkeypatch.setattr(lattice, "model_lattices", None)
    assert rows(gibbs.retokenized(counts, model, 5)) == want and len(want) == 3
