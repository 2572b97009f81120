"""The pipeline against its stages' plain versions."""

from __future__ import annotations

from collections import Counter

import corpus_pipeline
from latticetext.llm import langid, queries
from tests.llm.test_near_copies import check_whole
from tests.llm.test_texts import KIND, ODD, plain_classes, plain_fingerprint


def test_stages_step_by_step(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept, at = docs, {}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, kept, sf)
        out.write.parquet(f"{tmp_path}/{k}")
        kept = at[k] = spark.read.parquet(f"{tmp_path}/{k}")
        if k < 4:
            assert kept.columns == docs.columns, name
    first = at[0].collect()
    model = langid.fit(docs, ~langid.held_out(5, 0))
    assert {r["doc_id"] for r in first} == {r["doc_id"] for r in docs.collect() if not model.predict([r["text"]])[2][0]} and len(first) == docs.count()
    ids, fps = [r["doc_id"] for r in first], [plain_fingerprint(r["text"]) for r in first]
    one = {i for i, c in zip(ids, plain_classes(ids, fps, 3)) if i == c}
    check_whole({r["doc_id"]: r["text"] for r in first if r["doc_id"] in one}, {r["doc_id"] for r in at[1].collect()})
    assert {r["doc_id"] for r in at[2].collect()} == {r["doc_id"] for r in at[1].collect()} and all(r["n_chars"] == len(r["text"]) for r in at[2].collect())
    copies = Counter(r["doc_id"] for r in at[3].collect())
    assert max(copies.values()) <= 2 and set(copies) <= {r["doc_id"] for r in at[2].collect()}
    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=queries.piece_model())
    text = {r["doc_id"]: r["text"] for r in at[3].collect()}
    last = at[4].collect()
    assert Counter(r["doc_id"] for r in last) == copies
    assert all(r["ids"] == lib.encode(text[r["doc_id"]], add_bos=True, add_eos=True) for r in last)
    assert Counter((r["doc_id"], r["ids_sha256"]) for r in corpus_pipeline.run(spark, sf).collect()) == Counter((r["doc_id"], r["ids_sha256"]) for r in last)


def test_odd_tables(spark, sf):
    for rows in (ODD, []):
        kept = spark.createDataFrame(rows, KIND)
        for _, stage in corpus_pipeline.STAGES:
            kept = stage(spark, kept, sf)
            kept.collect()
