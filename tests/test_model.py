"""The model, the lattice and draws: worked values, exact enumeration, and invariants."""

from __future__ import annotations

import math
from collections import Counter

import pytest
from pyspark.sql import functions as F

from latticetext.config import SmoothingPriors
from latticetext.functions.keyed import keyed_uniform, uniform
from latticetext.operators import gibbs, kernel, lattice, lm
from latticetext.sources import store


def model_of(spark, cuts, **options):
    rows = spark.createDataFrame([(i, list(c)) for i, c in enumerate(cuts)], "sent_id long, tokens array<string>")
    return lm.NestedUnigramModel.fit(rows, **options)


def chunks(spark, *words):
    return spark.createDataFrame([(w,) for w in words], "chunk string")


def test_first_worked_example(spark):
    m = model_of(spark, [["ab"], ["a"]])
    assert (m.total, m.total_chars, m.types) == (2, 3, 2)
    uni = {r["ch"]: r["p"] for r in m.char_unigrams().collect()}
    assert uni == pytest.approx({"a": 7 / 12, "b": 1 / 3}) and m.char_bigrams().first()["p"] == pytest.approx(4 / 9)
    lat = lattice.forward_table(lattice.model_lattices(chunks(spark, "ab"), m)).first()
    assert lat["ps"] == pytest.approx([0.527777778, 0.111111111, 0.419753086]) and math.exp(lat["a"][2]) == pytest.approx(0.478395062)
    shares = {"/".join(r["cut"]): r["weight"] / math.exp(lat["a"][2]) for r in lattice.enumerate_cuts(lattice.model_lattices(chunks(spark, "ab"), m)).collect()}
    assert shares == pytest.approx({"ab": 0.877419, "a/b": 0.122581}, abs=1e-6)
    z = m.token_probs(spark.createDataFrame([("z",)], "token string")).first()["p"]
    assert z == pytest.approx(1 / 36)


def test_second_worked_example(spark):
    m = model_of(spark, [["ab", "c"], ["a", "bc"], ["ab"]])
    lats = lattice.model_lattices(chunks(spark, "abc"), m, 2)
    p = {r["token"]: r["p"] for r in m.token_probs(lattice.candidate_spans(chunks(spark, "abc"), 2).select("token").distinct()).collect()}
    assert p == pytest.approx({"a": 0.224537037, "b": 0.057870370, "ab": 0.367291988, "c": 0.206018519, "bc": 0.184550219})
    assert [math.exp(x) for x in lattice.forward_table(lats, 2).first()["a"]] == pytest.approx([1, 0.224537037, 0.380286030, 0.119784324])
    cuts = {"/".join(r["cut"]): r["weight"] / 0.119784324 for r in lattice.enumerate_cuts(lats, 2).collect()}
    assert cuts == pytest.approx({"ab/c": 0.631710, "a/bc": 0.345941, "a/b/c": 0.022349}, abs=1e-5)
    assert lattice.best_cut(lats, 2).first()["cut"] == ["ab", "c"]


WORDS = ["a", "ab", "abcabca", "zzz", "bcab😀é", "a\"b\\c", "abababababab"]


@pytest.fixture(scope="module")
def lats(spark):
    m = model_of(spark, [["ab", "c", "abc"], ["a", "bc", "ab"], ["ca"]])
    return lattice.model_lattices(chunks(spark, *WORDS), m, 4).cache()


def test_folds_equal_enumeration(spark, lats):
    every = {}
    for r in lattice.enumerate_cuts(lats, 4).collect():
        every.setdefault(r["chunk"], []).append((r["weight"], r["cut"]))
    fwd = {r["chunk"]: r for r in lattice.scaled_forward(lattice.forward_table(lats, 4), 4).collect()}
    best, long = ({r["chunk"]: r["cut"] for r in f(lats, 4).collect()} for f in (lattice.best_cut, lattice.best_cut))
    top = {}
    for r in lattice.n_best_cuts(lats, 3, 4).orderBy("chunk", "rank").collect():
        top.setdefault(r["chunk"], []).append(r["weight"])
    post, cover = {}, Counter()
    for r in lattice.span_marginals(lats, 4).collect():
        post[r["chunk"], r["i"], r["j"]] = r["posterior"]
        for k in range(r["i"] - r["j"], r["i"]):
            cover[r["chunk"], k] += r["posterior"]
    for w in WORDS:
        z = sum(p for p, _ in every[w])
        assert math.exp(fwd[w]["a"][-1]) == pytest.approx(z) and fwd[w]["ln_z"] == pytest.approx(math.log(z))
        assert long[w] == best[w] and all("".join(c) == w for _, c in every[w])
        assert top[w] == pytest.approx(sorted((p for p, _ in every[w]), reverse=True)[:3])
        want = Counter()
        for p, c in every[w]:
            i = 0
            for t in c:
                i += len(t)
                want[i, len(t)] += p / z
        for (i, j), q in want.items():
            assert post[w, i, j] == pytest.approx(q)
        assert all(cover[w, k] == pytest.approx(1) for k in range(len(w)))


def test_draws_follow_the_distribution(spark):
    m = model_of(spark, [["ab", "c", "abc"], ["a", "bc", "ab"], ["ca"]])
    lat = lattice.forward_table(lattice.model_lattices(chunks(spark, "abca"), m, 4), 4)
    z = math.exp(lat.first()["a"][-1])
    exact = {"/".join(r["cut"]): r["weight"] / z for r in lattice.enumerate_cuts(lat, 4).collect()}
    n = 20_000
    rows = spark.range(n).select(F.col("id").alias("sent_id"), F.lit(0).alias("pos")).crossJoin(lat)
    got = Counter("/".join(r["cut"]) for r in lattice.sample_cut(rows, 1, 1, ["sent_id", "pos"], 4).collect())
    chi = sum((got[c] - n * p) ** 2 / (n * p) for c, p in exact.items())
    assert len(exact) == 8 and chi < 26  # 7 degrees of freedom, one in two thousand
    a = lattice.sample_cut(rows.repartition(13), 1, 1, ["sent_id", "pos"], 4).orderBy("sent_id").limit(500).collect()
    assert a == lattice.sample_cut(rows.repartition(3), 1, 1, ["sent_id", "pos"], 4).orderBy("sent_id").limit(500).collect()


def test_kernel_equals_native(spark, lats):
    counts = kernel.Counts(SmoothingPriors())
    for s in [["ab", "c", "abc"], ["a", "bc", "ab"], ["ca"]]:
        counts.add(s)
    rows = {r["chunk"]: r for r in lattice.forward_table(lats, 4).collect()}
    drawn = {r["chunk"]: r["cut"] for r in lattice.sample_cut(lattice.forward_table(lats, 4).withColumn("k", F.lit(5)), 3, 2, ["k"], 4).collect()}
    best = {r["chunk"]: r["cut"] for r in lattice.best_cut(lats, 4).collect()}
    for w in WORDS:
        p = kernel.span_probs(w, counts.prob, 4)
        assert [x for row in p for x in row] == pytest.approx(rows[w]["ps"], rel=1e-12)
        assert kernel.forward(p)[1] == pytest.approx(rows[w]["a"][-1])
        assert kernel.best(w, p) == best[w] and kernel.sample(w, p, (3, 2, 5)) == drawn[w]


def test_long_line_does_not_underflow(spark):
    m = model_of(spark, [["ab", "c"], ["a", "bc", "ab"]])
    line = "abcab" * 6000
    lat = lattice.scaled_forward(lattice.model_lattices(chunks(spark, line), m, 4), 4).first()
    counts = kernel.Counts(SmoothingPriors())
    for s in [["ab", "c"], ["a", "bc", "ab"]]:
        counts.add(s)
    known = {}
    p = kernel.span_probs(line, lambda t: known.setdefault(t, counts.prob(t)), 4)
    assert lat["ln_z"] == pytest.approx(kernel.forward(p)[1], rel=1e-9) and lat["ln_z"] < -10_000


def test_uniforms_agree(spark):
    got = spark.range(50).select(keyed_uniform(3, "x", F.col("id"))).collect()
    assert [r[0] for r in got] == [uniform(3, "x", i) for i in range(50)] and 0 <= min(r[0] for r in got)


def test_probabilities_are_proper(spark):
    m = model_of(spark, [["ab", "c"], ["a", "bc"]])
    strange = spark.createDataFrame([("z",), ("日本",), ("abz",), ("c" * 40,)], "token string")
    assert all(0 < r["p"] < 1 for r in m.token_probs(strange).collect())
    ended = model_of(spark, [["ab", "c"], ["a", "bc"]], end_symbol=True)
    plain, stopped = ({r["token"]: r["g"] for r in x.spelling(strange).collect()} for x in (m, ended))
    assert all(stopped[t] < plain[t] for t in plain)
    types = model_of(spark, [["ab", "c"], ["a", "bc"]], char_base="one_over_types")
    assert sum(r["p"] for r in types.char_unigrams().collect()) + types.priors.beta * types.flat() / (types.total_chars + 1) == pytest.approx(1)
    empty = model_of(spark, [[]])
    assert empty.token_probs(strange).count() == 4 and empty.flat() == 1.0


def test_sentence_bigrams_cross_borders(spark):
    rows = spark.createDataFrame([(0, ["ab", "c"])], "sent_id long, tokens array<string>")
    assert {(r["prev"], r["ch"]) for r in lm.sentence_bigram_counts(rows).collect()} == {("a", "b"), ("b", "c")}
    assert {(r["prev"], r["ch"]) for r in lm.bigram_counts(lm.token_counts(rows)).collect()} == {("a", "b")}


CORPUS = [(1, "abab abc"), (2, "abab"), (3, "bcab ab"), (4, "cc"), (5, "abab abc"), (6, "")]


@pytest.fixture(scope="module")
def start(spark):
    corpus = spark.createDataFrame(CORPUS, "sent_id long, text string")
    state = store.staged(gibbs.seed_cut(gibbs.with_chunks(corpus), "characters"))
    return state, store.staged(lm.token_counts(state))


def as_dict(df):
    return {r["token"]: r["n"] for r in df.collect()}


def test_batches_of_one_are_the_chain(start):
    state, counts = start
    for epoch in (1, 2):
        a, ca = gibbs.gibbs_epoch(state, counts, mode="sequential", epoch=epoch)
        b, cb = gibbs.gibbs_epoch(state, counts, mode="minibatch", batches=0, epoch=epoch)
        assert {r["sent_id"]: r["tokens"] for r in a.collect()} == {r["sent_id"]: r["tokens"] for r in b.collect()}
        assert as_dict(ca) == as_dict(cb)
        state, counts = store.staged(a), ca


@pytest.mark.parametrize("batches", [1, 3])
def test_counts_stay_those_of_the_cuts(start, batches):
    state, counts = start
    before = as_dict(lm.char_counts(counts).withColumnRenamed("ch", "token"))
    new, after = gibbs.gibbs_epoch(state, counts, batches=batches)
    assert as_dict(after) == as_dict(lm.token_counts(new)) and min(as_dict(after).values()) > 0
    assert as_dict(lm.char_counts(after).withColumnRenamed("ch", "token")) == before
    text = {r["sent_id"]: "".join(r["tokens"]) for r in new.collect()}
    assert text == {i: t.replace(" ", "") for i, t in CORPUS if t}
    same, still = gibbs.gibbs_epoch(state, counts, batches=batches, update=False)
    assert as_dict(still) == as_dict(counts)


def test_retract_and_admit_cancel(start):
    state, counts = start
    assert as_dict(gibbs.admit(gibbs.retract(counts, state.limit(2)), state.limit(2))) == as_dict(counts)
    assert as_dict(gibbs.retract(counts, state)) == {}


def test_drawing_by_join_is_the_same(start):
    """Counts joined to each row instead of sent whole: the same draws, own counts left out."""
    state, counts = start
    for df in (state, state.repartition(3)):
        a, b = (gibbs.drawn(df, counts, SmoothingPriors(), 1, 0, 8, most=m) for m in (10**6, 0))
        assert {r["sent_id"]: r["tokens"] for r in a.collect()} == {r["sent_id"]: r["tokens"] for r in b.collect()}
    chunks = state.select(F.explode("chunks").alias("chunk")).groupBy("chunk").agg(F.count("*").alias("n"))
    assert as_dict(gibbs.collapsed_epoch(chunks, counts)) == as_dict(gibbs.collapsed_epoch(chunks, counts, most=0))
    _, after = gibbs.gibbs_epoch(state, counts, mode="collapsed")
    assert as_dict(after) == as_dict(gibbs.collapsed_epoch(chunks, counts))


def test_collapsed_draws_keep_all_characters(spark, start):
    _, counts = start
    chunk = spark.createDataFrame([("abab", 1000), ("cc", 1)], "chunk string, n long")
    new = as_dict(gibbs.collapsed_epoch(chunk, counts))
    assert sum(n * len(t) for t, n in new.items()) == 4002
    p = kernel.span_probs("abab", gibbs.collected(counts, SmoothingPriors()).prob, 8)
    z = math.exp(kernel.forward(p)[1])
    assert abs(new.get("abab", 0) / 1000 - p[3][3] / z) < 0.05


@pytest.mark.parametrize("kind", ["characters", "whitespace", "random", "whole_chunk"])
def test_starts_and_pretraining(spark, kind):
    corpus = spark.createDataFrame([*CORPUS, (7, "abcabcabcabc")], "sent_id long, text string")
    m, state = gibbs.pretrain_unsupervised(corpus, epochs=2, start=kind, batches=2)
    assert all(len(t) <= 8 for r in state.collect() for t in r["tokens"]) and as_dict(m.tokens) == as_dict(lm.token_counts(state))


def test_dictionary_start_recuts_long_words(spark):
    corpus = spark.createDataFrame([(1, "abcd abcdabcdab ab"), (2, "abcd abcd")], "sent_id long, text string")
    from latticetext.operators.dictionary import cut_whitespace

    for strict in (False, True):
        m, cuts = gibbs.init_from_dictionary(corpus, cut_whitespace(corpus), strict=strict)
        got = {r["sent_id"]: r["tokens"] for r in cuts.collect()}
        assert got[2] == ["abcd", "abcd"] and "".join(got[1]) == "abcdabcdabcdabab" and max(map(len, got[1])) <= 8 - strict
        assert as_dict(m.tokens) == as_dict(lm.token_counts(cuts))


def test_limits_of_length(spark):
    m = model_of(spark, [["ab"] * 50])
    one = lattice.best_cut(lattice.model_lattices(chunks(spark, "abab"), m, 1), 1).first()["cut"]
    assert one == list("abab")
    whole = model_of(spark, [["abab"] * 500], priors=SmoothingPriors(alpha=1e-6))
    assert lattice.best_cut(lattice.model_lattices(chunks(spark, "abab"), whole)).first()["cut"] == ["abab"]


def test_larger_priors_draw_more_unseen_tokens(spark, sf):
    from latticetext.plans import workloads
    from latticetext.sources.tables import benchmark_corpus

    share = [r["unseen"] for r in workloads.prior_sweep(benchmark_corpus(spark, sf), (0.01, 1.0, 100.0)).collect()]
    assert share == sorted(share) and share[0] < share[-1]


def test_models_are_saved_and_loaded(spark, tmp_path):
    m = model_of(spark, [["ab", "c"], ["a"]])
    for epoch in (0, 1):
        store.save_model(m, f"{tmp_path}/m", epoch)
    again = store.load_model(spark, f"{tmp_path}/m", 1)
    assert as_dict(again.tokens) == as_dict(m.tokens) and again.total == m.total and again.priors == m.priors
    store.write_tokens(spark.createDataFrame([(1, ["a"])], "sent_id long, tokens array<string>"), f"{tmp_path}/t", 2)
    assert spark.read.parquet(f"{tmp_path}/t").count() == 1


def test_long_chunks_are_cut_right(spark):
    """33,047 characters without a blank: masses of some 1e-60000. All four folds agree with the kernel."""
    words = ["the", "quick", "brown", "fox", "jumps", "over", "a", "lazy", "dog"]
    m = model_of(spark, [words] * 50)
    text = ("".join(words) * 2000)[:33_047]
    lat = lattice.model_lattices(chunks(spark, text, "thelazydog"), m).cache()
    best = {r["chunk"]: r["cut"] for r in lattice.best_cut(lat).collect()}
    assert best["thelazydog"] == ["the", "lazy", "dog"] and best[text][:18] == words * 2 and "".join(best[text]) == text
    fwd = {r["chunk"]: r for r in lattice.scaled_forward(lattice.forward_table(lat)).collect()}
    p = [fwd[text]["ps"][k] for k in range(len(fwd[text]["ps"]))]
    rows, at = [], 0
    for i in range(1, len(text) + 1):
        rows.append(p[at : at + min(i, 8)])
        at += min(i, 8)
    z = kernel.forward(rows)[1]
    assert z < -50_000 and fwd[text]["a"][-1] == pytest.approx(z) and fwd[text]["ln_z"] == pytest.approx(z)
    drawn = {r["chunk"]: r["cut"] for r in lattice.sample_cut(lattice.forward_table(lat), 1, 1, ["chunk"]).collect()}
    assert "".join(drawn[text]) == text and sum(t in words for t in drawn[text]) > 0.9 * len(drawn[text])
    ends = lattice.span_marginals(lat).filter(F.length("chunk") > 100).groupBy("i").agg(F.sum("posterior").alias("q")).agg(F.min("q"), F.max("q"), F.avg("q")).first()
    assert 0 <= ends[0] and ends[1] == pytest.approx(1, abs=1e-6) and 0.2 < ends[2] < 0.5
