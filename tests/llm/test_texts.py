"""Operators on documents against plain versions, and the cases that each docstring names."""

from __future__ import annotations

import hashlib
import re
from collections import Counter

import numpy as np
import pytest
import xxhash

from latticetext.llm import langid, mixing, quality, queries, sentencepiece_codec, simhash, substring_dedup

KIND = "doc_id long, text string, lang string, source string, n_chars long, fp string, label int"
LONG = " ".join(f"word{i % 997}x{i}" for i in range(30_000))
ODD = [
    (0, None, None, None, None, "x", 1), (1, "", "en", "a", 0, None, None), (2, " \t\n ", "en", "b", 4, "x", 1), (3, "one two", "en", None, 7, "x", 1),
    (4, "one two", "en", "a", 7, "x", 1), (4, "one two", "en", "a", 7, "x", 1), (5, LONG, None, "c", len(LONG), "x", 1), (None, "no id here at all", "fr", "c", 5, "x", 1),
    (6, "日本語 テキスト 😀 naïve Straße", "de", "a", 9, "x", 1), (7, "x" * 5000, "en", "a", 5000, "x", 1), (8, "▁odd  spaces   here ", "en", "a", 1, "x", 1),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, KIND)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], KIND)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


# --- 1: pieces ---
def test_agenda_is_the_library(spark, docs, odd, empty):
    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=queries.piece_model())
    for df in (docs, odd):
        rows = sentencepiece_codec.encode_documents(df, queries.piece_model()).collect()
        texts = Counter((r["doc_id"], r["text"] or "") for r in df.collect())
        got = Counter()
        for r in rows:
            want = {t for (i, t) in texts if i == r["doc_id"]}
            match = [t for t in want if lib.encode(t, add_bos=True, add_eos=True) == r["ids"]]
            assert match
            assert r["decoded"] == lib.decode(r["ids"]) and r["n_tokens"] == len(r["ids"]) and r["n_mended"] == 0
            assert r["ids_sha256"] == hashlib.sha256(np.asarray(r["ids"], "<u4").tobytes()).hexdigest()
            assert r["decoded_sha256"] == hashlib.sha256(r["decoded"].encode()).hexdigest()
            got[r["doc_id"], match[0]] += 1
        assert got == texts
    assert sentencepiece_codec.encode_documents(empty, queries.piece_model()).count() == 0


def test_agenda_and_decoding_without_library_check():
    codec = sentencepiece_codec.PieceCodec(queries.piece_model())
    rng = np.random.default_rng(0)
    texts = ["", " ", "  a", "a  b ", "▁▁a▁b", "\x00", "é" * 40, "<s></s><0x41>"] + ["".join(rng.choice(list(" \n\tabéß😀日the,.▁"), 60)) for _ in range(500)]
    ids, mended = codec.encode(texts, check=False)
    assert ids == codec.library.encode(texts) and not any(mended)
    assert [codec.decode(i) for i in ids] == codec.library.decode(ids)
    bad = [[3 + 0xE2, 3 + 0x82], [3 + 0xFF, 300], [0, 5000], [1, 2]]
    assert [codec.decode(i) for i in bad] == [codec.library.decode(i) for i in bad]


def test_a_wrong_word_is_mended_by_the_library():
    codec = sentencepiece_codec.PieceCodec(queries.piece_model())
    codec.word = lambda w: [5]
    ids, mended = codec.encode(["hello world", ""])
    assert ids == codec.library.encode(["hello world", ""]) and mended == [2, 0]
    long = "y" * 100
    assert codec.encode([long, "hello " + long])[0] == codec.library.encode([long, "hello " + long])


# --- 3: mixing ---
def check_mix(rows, docs):
    size = Counter()
    for r in docs:
        size[r["source"]] += len(words(r["text"]))
    order = sorted((s for s in size if s is not None)) + ([None] if None in size else [])
    weight = {s: (5, 2, 1)[k % 3] for k, s in enumerate(order)}
    target, open_, left = {}, {s for s in order}, 1.5 * sum(size.values())
    while open_:
        level = left / sum(weight[s] for s in open_)
        over = {s for s in open_ if weight[s] * level > 2 * size[s]}
        if not over:
            target |= {s: weight[s] * level for s in open_}
            break
        for s in over:
            target[s] = 2.0 * size[s]
            left -= target[s]
        open_ -= over
    assert len(rows) == len(docs)
    of = {r["doc_id"]: r["source"] for r in docs}
    taken, most = Counter(), Counter()
    for r in rows:
        s = of[r["doc_id"]]
        assert r["target"] == pytest.approx(target[s]) and r["source_size"] == size[s] and 0 <= r["taken"] <= 2 * r["size"]
        taken[s] += r["taken"]
        most[s] = max(most[s], r["size"])
    for s in order:
        assert abs(taken[s] - target[s]) <= max(most[s] / 2, 1)


def test_mixing_is_water_filling(docs, odd, empty):
    a = mixing.mix_counts(docs).collect()
    check_mix(a, docs.collect())
    assert sorted(a) == sorted(mixing.mix_counts(docs.repartition(7)).collect())
    check_mix(mixing.mix_counts(odd).collect(), odd.collect())
    assert mixing.mix_counts(empty).count() == 0 and mixing.mixed_documents(empty).count() == 0


def test_many_equal_rows_stay_near_the_target(spark):
    """100 equal rows without id and 100 others of ten words: parts of the equal ones are taken once more."""
    rows = [(None, "a b c d e f g h i j", "x", 1)] * 100 + [(i, f"{i} b c d e f g h i j k l m n o p q r s t", "y", 1) for i in range(50)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, row long")
    got = mixing.mix_counts(df).collect()
    x = [r for r in got if r["doc_id"] is None]
    assert len(x) == 100 and abs(sum(r["taken"] for r in x) - x[0]["target"]) <= 5 and x[0]["target"] % 1000 > 100
    assert mixing.mixed_documents(df).filter("doc_id is null").count() * 10 == sum(r["taken"] for r in x)


def test_mixed_documents_are_as_often_as_taken(docs):
    want = {r["doc_id"]: r["copies"] * r["many"] + r["plus"] for r in mixing.mix_plan(docs).collect()}
    got = Counter(r["doc_id"] for r in mixing.mixed_documents(docs).collect())
    assert got == Counter({k: v for k, v in want.items() if v})
    assert mixing.mixed_documents(docs).columns == docs.columns


def test_mixing_beyond_the_broadcast_bound(docs, monkeypatch):
    want = sorted(mixing.mix_counts(docs).collect())
    monkeypatch.setattr(mixing, "BROADCAST_SOURCES", 0)
    assert sorted(mixing.mix_counts(docs).collect()) == want


# --- 4: repeated windows ---
def plain_removal(texts, window):
    where = Counter(tuple(w[i : i + window]) for w in map(words, texts) for i in range(len(w) - window + 1))
    out = []
    for t in texts:
        w = words(t)
        gone = {k for i in range(len(w) - window + 1) if where[tuple(w[i : i + window])] > 1 for k in range(i, i + window)}
        out.append((len(w), len(gone), " ".join(x for k, x in enumerate(w) if k not in gone)))
    return out


@pytest.mark.parametrize("window,chunk", [(35, 1_000_000), (35, 500), (7, 200), (2, 50), (1, 50)])
def test_repeated_windows_by_brute_force(spark, docs, window, chunk, monkeypatch):
    monkeypatch.setattr(substring_dedup, "CHUNK_BYTES", chunk)
    rng = np.random.default_rng(window)
    base = [" ".join(rng.choice(list("abc"), rng.integers(0, 60))) for _ in range(30)]
    texts = base + ["same " * 90, base[0], None, "", "x y z"] + [r["text"] for r in docs.limit(60).collect()]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(5)
    got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept"]) for r in substring_dedup.remove_repeats(df, window).collect()}
    want = plain_removal(texts, window)
    assert [got[i] for i in range(len(texts))] == want


def test_levels_double_until_none_survive(spark):
    """A passage of 40 words in two texts: windows of 5, 10, 20 and 40 words repeat, and none of 80; the green removal rests on both levels."""
    passage = " ".join(f"p{i}" for i in range(40))
    df = spark.createDataFrame([(0, f"a b c {passage} d e"), (1, f"f {passage} g h i j"), (2, "k l m n o p q")], "doc_id long, text string")
    assert substring_dedup.repeat_lengths(df, 5) == [(5, 36), (10, 31), (20, 21), (40, 1)]
    halves, whole = substring_dedup._repeated(substring_dedup._chunked(df), 35)
    assert 0 < halves.select("key").distinct().count() < 23 and whole.select("key").distinct().count() == 6


def test_repeats_in_odd_tables(odd, empty):
    rows = substring_dedup.removal_digest(odd).collect()
    assert len(rows) == len(ODD) and substring_dedup.removal_digest(empty).count() == 0
    by = {r["doc_id"]: r for r in rows}
    assert by[5]["n_words"] == 30_000 and by[5]["n_removed"] == 0 and by[0]["kept_sha256"] == hashlib.sha256(b"").hexdigest()


# --- 5: SimHash ---
def plain_fingerprint(text, k=3):
    w = ["".join(c.lower() if "A" <= c <= "Z" else c for c in x) for x in words(text)]
    if not w:
        return 0
    s = [" ".join(w[i : i + k]) for i in range(max(1, len(w) - k + 1))]
    h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in s]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def plain_classes(ids, fps, d):
    up = list(range(len(ids)))

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(ids)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= d:
                up[top(i)] = top(j)
    least = {}
    for i, x in enumerate(ids):
        if x is not None:
            least[top(i)] = min(least.get(top(i), x), x)
    return [least.get(top(i)) for i in range(len(ids))]


def test_fingerprints_and_classes(docs, odd, empty):
    for df in (docs, odd):
        src = df.select("doc_id", "text").collect()
        fps = [plain_fingerprint(r["text"]) for r in src]
        want = Counter((r["doc_id"], f"{f:016x}", c) for r, f, c in zip(src, fps, plain_classes([r["doc_id"] for r in src], fps, 3)))
        got = Counter((r["doc_id"], r["fingerprint"], r["component_id"]) for r in simhash.simhash_classes(df).collect())
        assert got == want
    assert simhash.simhash_classes(empty).count() == 0


@pytest.mark.parametrize("distance", [1, 2, 3, 5])
@pytest.mark.parametrize("finish", [1_000_000, 3])
def test_links_of_dense_fingerprints(spark, distance, finish):
    """Chains and clouds of near fingerprints; finish=3 makes the rounds of hooking do the work."""
    from latticetext.llm.components import connected_components

    rng = np.random.default_rng(distance)
    fps = {int(x) for x in rng.integers(-(1 << 63), 1 << 63, 40)}
    for c in rng.integers(-(1 << 63), 1 << 63, 6).tolist():
        x = c & ((1 << 64) - 1)
        for _ in range(40):
            for b in rng.choice(64, rng.integers(1, 5)):
                x ^= 1 << int(b)
            fps.add(x - (1 << 64) if x >> 63 else x)
    fps = sorted(fps)
    df = spark.createDataFrame([(f,) for f in fps], "fp long")
    found = connected_components(simhash.fingerprint_links(df, distance), finish)
    root = {r["node"]: r["root"] for r in found.collect()}
    bits = [f & ((1 << 64) - 1) for f in fps]
    want = plain_classes(list(range(len(fps))), bits, distance)
    groups = {}
    for f, c in zip(fps, want):
        groups.setdefault(root.get(f, f), set()).add(c)
    assert all(len(g) == 1 for g in groups.values()) and len(groups) == len(set(want))


@pytest.mark.parametrize("block", [8, 50])
def test_crowded_buckets_meet_in_blocks(spark, block):
    """200 fingerprints of one half and some near pairs: buckets of more than `block` are cut, and links are those of all pairs."""
    from latticetext.llm.components import connected_components

    rng = np.random.default_rng(block)
    low = rng.integers(0, 1 << 32, 150).tolist()
    fps = sorted({(7 << 32) + x for x in low} | {(7 << 32) + (x ^ 5) for x in low[:50]})
    df = spark.createDataFrame([(f,) for f in fps], "fp long")
    root = {r["node"]: r["root"] for r in connected_components(simhash.fingerprint_links(df, 3, block)).collect()}
    groups = {}
    for f, c in zip(fps, plain_classes(list(range(len(fps))), fps, 3)):
        groups.setdefault(root.get(f, f), set()).add(c)
    assert all(len(g) == 1 for g in groups.values()) and len(groups) == len({c for g in groups.values() for c in g})


def test_one_of_each_class_stays(spark, docs, odd, empty):
    for df in (docs, odd):
        rows = [tuple(r) for r in df.collect()]
        classes = plain_classes(list(range(len(rows))), [plain_fingerprint(r[1]) for r in rows], 3)
        want = Counter()
        for c in set(classes):
            mine = [r for r, d in zip(rows, classes) if d == c]
            want[min((r[0] is None, r[0] if r[0] is not None else 0) for r in mine)] += 1
        kept = simhash.one_of_each(df)
        got = Counter((r["doc_id"] is None, r["doc_id"] if r["doc_id"] is not None else 0) for r in kept.collect())
        assert got == want and kept.columns == df.columns
    assert simhash.one_of_each(empty).count() == 0


def test_rows_of_one_id_are_judged_by_their_texts(spark):
    a, b, c = ("one text about a river and its bridge", "another text, on mountains and on snow", "a third of no likeness to them")
    rows = [(3, a, 1), (5, a, 1), (5, b, 1), (None, b, 1), (None, c, 1), (7, c, None), (8, a, 2), (8, a, 2)]
    kept = simhash.one_of_each(spark.createDataFrame(rows, "doc_id long, text string, row int"))
    assert sorted(tuple(r)[:2] for r in kept.collect()) == [(3, a), (5, b), (7, c)]


def test_xxhash_agrees_with_spark(spark):
    from pyspark.sql import functions as F

    t = "naïve shingle 日本"
    got = spark.createDataFrame([(t,)], "t string").select(F.xxhash64("t")).first()[0]
    assert got & ((1 << 64) - 1) == xxhash.xxh64_intdigest(t.encode(), 42)


# --- 6: quality ---
def test_quality_on_held_out_documents(spark, docs, odd, empty):
    big = "/root/testdata/sf0.01"
    rows = queries.op6_quality(spark, big).collect()
    label = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{big}/labels.parquet").collect()}
    held = [(r["predicted"], label[r["doc_id"]], r["score"]) for r in rows if r["held_out"] and r["doc_id"] in label]
    assert np.mean([p == q for p, q, _ in held]) > 0.95
    assert all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.7) for r in rows)
    known = spark.read.parquet(f"{big}/labels.parquet")
    model = quality.fit(docs, known, langid.held_out(4, 2))
    assert quality.score_quality(odd, model).count() == len(ODD) and quality.score_quality(empty, model).count() == 0
    for q, want in ((1, 1), (0, 0)):
        one = quality.fit(docs, known.filter(f"quality = {q}"), langid.held_out(1, 0))
        assert {r["predicted"] for r in quality.score_quality(odd, one).collect()} == {want}
    none = quality.fit(empty, known.limit(0), langid.held_out(1, 0))
    assert {round(r["score"], 6) for r in quality.score_quality(odd, none).collect()} == {0.7}


def test_bradley_terry_orders_pairs():
    rng = np.random.default_rng(1)
    x = rng.normal(size=(400, 3))
    liked = x @ [2.0, -1.0, 0.0] + rng.logistic(size=400) > 0
    w = quality.bradley_terry(x, liked, x.mean(0), x.std(0)) / x.std(0)
    assert w[0] > 0 > w[1] and abs(w[2]) < 0.4


def test_quality_by_a_plain_version(spark):
    """Statistics and threshold of all labelled rows, by numpy on the same features and weights."""
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    model = quality.fit(docs, labels, ~langid.held_out(4, 2))
    text = {r["doc_id"]: r["text"] for r in docs.collect()}
    rows = [(r["doc_id"], r["quality"]) for r in labels.filter(~langid.held_out(4, 2)).collect() if r["doc_id"] in text]
    x = np.array([quality.features(text[i]) for i, _ in rows])
    std = x.std(0)
    std[std < 1e-9] = 1.0
    assert np.allclose(model.mean, x.mean(0)) and np.allclose(model.spread, std)
    raw = np.sort(((x - model.mean) / model.spread) @ model.weights)
    share = np.mean([q == 0 for _, q in rows])
    at = share * len(raw)
    assert raw[max(0, int(at) - 2)] <= model.cut <= raw[min(len(raw) - 1, int(at) + 2)]
    got = {r["doc_id"]: r["score"] for r in quality.score_quality(docs, model).collect()}
    assert all(got[i] == pytest.approx(float(model.score(np.array([quality.features(t)]))[0])) for i, t in text.items())


# --- 7: language ---
def test_language_on_held_out_documents(spark, odd, empty):
    big = "/root/testdata/sf0.01"
    lang = {r["doc_id"]: r["lang"] for r in spark.read.parquet(f"{big}/documents.parquet").select("doc_id", "lang").collect()}
    rows = queries.op7_language_id(spark, big).collect()
    held = [r["lang_pred"] == lang[r["doc_id"]] for r in rows if r["held_out"]]
    assert len(rows) == len(lang) and np.mean(held) > 0.97 and all(0 <= r["score"] <= 1 for r in rows)
    model = langid.fit(spark.read.parquet(f"{big}/documents.parquet"), ~langid.held_out(5, 0))
    out = {r["doc_id"]: r for r in langid.identify(odd, model).collect()}
    assert out[0]["lang_pred"] == out[1]["lang_pred"] == out[2]["lang_pred"] == "und" and out[3]["lang_pred"] in set(lang.values())
    assert langid.identify(empty, model).count() == 0
    kept = langid.accepted(odd, model)
    assert kept.columns == odd.columns and not {0, 1, 2} & {r["doc_id"] for r in kept.collect()}
    assert {r["lang_pred"] for r in langid.identify(odd, langid.fit(empty, langid.held_out(1, 0))).collect()} == {"und"}


def test_language_by_a_plain_version(spark):
    """Document frequencies and reaches of all allowed rows, and the nearest centroid, by numpy on the same counts."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = langid.fit(docs, ~langid.held_out(5, 0))
    rows = [(r["lang"], r["text"]) for r in docs.filter(~langid.held_out(5, 0)).collect()]
    x = np.stack([langid.counts(t) for _, t in rows])
    idf = np.log((1 + len(x)) / (1 + (x > 0).sum(0))) + 1
    assert np.allclose(model.idf, idf, rtol=1e-6)
    z = x * idf
    near = z / np.sqrt((z * z).sum(1, keepdims=True)) @ model.centroids.T
    for name in set(model.languages):
        mine = np.array([n == name for n in model.languages])
        away = np.sort(1 - near[[lang == name for lang, _ in rows]][:, mine].max(1))
        at = away[int(np.ceil(langid.REACH * len(away))) - 1]
        assert model.reach[name] == pytest.approx(max(langid.FLOOR, at + langid.MARGIN), abs=2 / langid.BINS)
    got = {r["doc_id"]: (r["lang_pred"], r["score"], r["rejected"]) for r in langid.identify(docs, model).collect()}
    for r in docs.collect():
        z = langid.counts(r["text"]) * model.idf
        cos = model.centroids @ (z / max(np.sqrt((z * z).sum()), 1e-12))
        assert got[r["doc_id"]][0] == model.languages[int(cos.argmax())] and got[r["doc_id"]][1] == pytest.approx(float(cos.max()), abs=1e-4)


def test_far_texts_are_rejected(spark, docs):
    model = langid.fit(docs, ~langid.held_out(5, 0))
    far = spark.createDataFrame([(1, "日本語のテキスト " * 30), (2, "the of and " + docs.filter("lang = 'en'").first()["text"])], "doc_id long, text string")
    assert {r["doc_id"]: r["rejected"] for r in langid.identify(far, model).collect()} == {1: True, 2: False}


def test_quality_reads_each_text_once(spark, docs):
    """Fitting and scoring go on from kept features, so no text travels to its label."""
    from pyspark.sql import functions as F

    labels = spark.read.parquet("/root/testdata/sf0.001/labels.parquet")
    kept = quality.featured(docs)
    assert kept.columns == ["doc_id", "x"] and kept.count() == docs.count() and quality.featured(kept) is kept
    one, two = quality.fit(kept, labels, F.lit(True)), quality.fit(docs, labels, F.lit(True))
    assert np.allclose(one.weights, two.weights) and one.cut == pytest.approx(two.cut)
    scores = [sorted((r["doc_id"], r["score"]) for r in quality.score_quality(df, one).collect()) for df in (kept, docs)]
    assert scores[0] == scores[1]

def test_words_and_anchors_of_a_chunk_by_a_plain_version():
    texts = [None, "", " \n\t", " a b ", "x" * 3000 + " y " + "é" * 9, "\x0b\x0cq\rz", *[" ".join(str(k * k % 7) * (k % 19 + 1) for k in range(n)) for n in range(0, 90, 7)]]
    c = substring_dedup._Chunk(texts)
    words = [w for t in c.texts for w in t.split()]
    raw = b"\n".join(c.texts)
    starts, ends = substring_dedup._words(raw)
    assert [raw[a:b] for a, b in zip(starts, ends)] == words and c.sizes.tolist() == [len(t.split()) for t in c.texts]
    known: dict[bytes, int] = {}
    assert all(known.setdefault(w, h) == h for w, h in zip(words, substring_dedup._hashes(raw, starts, ends).tolist())) and len(set(known.values())) == len(known)
    p, at, halves = c.anchors(35, 18)
    assert len(p) and [a - q for q, a in zip(p, at)] == [int(np.argmin(halves[q : q + 18])) for q in p]
