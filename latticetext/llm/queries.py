"""The queries of the operators, each over its whole table, and DuckDB SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticetext.llm import embed_dedup, hnsw, langid, mixing, pii, quality, sentencepiece_codec, simhash, substring_dedup, wrapper_html


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def piece_model() -> str:
    """The place of the public vocabulary that the contract names."""
    from latticetext import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


#: The key of the registered query; a deployment passes its own secret.
SURROGATE_KEY = "surrogates-of-the-registered-query"


def op1_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sentencepiece_codec.encode_documents(table(spark, sf_dir, "documents"), piece_model(), with_ids=False, with_text=False)


def op2_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wrapper_html.extract_text(table(spark, sf_dir, "pages"))


def op3_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_counts(table(spark, sf_dir, "documents"))


def op4_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.removal_digest(table(spark, sf_dir, "documents"))


def op5_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.simhash_classes(table(spark, sf_dir, "documents"))


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, out = quality.featured(table(spark, sf_dir, "documents")), langid.held_out(4, 2)
    ranking = quality.fit(docs, table(spark, sf_dir, "labels"), ~out & F.col("doc_id").isNotNull())
    return quality.score_quality(docs, ranking).select("doc_id", out.alias("held_out"), "score", "predicted")


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, out = table(spark, sf_dir, "documents"), langid.held_out(5, 0)
    model = langid.fit(docs, ~out)
    return langid.identify(docs, model).select("doc_id", out.alias("held_out"), "lang_pred", "score", "rejected")


def op8_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return hnsw.nearest(vectors, vectors.filter(F.col("vec_id") % 50 == 0))


def op9_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embed_dedup.embedding_classes(table(spark, sf_dir, "embeddings"))


def op10_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return pii.replace_personal_data(docs, SURROGATE_KEY)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = (op1_sentencepiece, op2_html_extraction, op3_mixing, op4_substring_dedup, op5_simhash, op6_quality, op7_language_id, op8_nearest_neighbours, op9_embedding_dedup, op10_pii_surrogates)
    return {f.__name__: f for f in found}


_OP4 = r"""
WITH words AS (
  SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents
), starts AS (
  SELECT doc_id, i, count(*) OVER (PARTITION BY md5(array_to_string(list_slice(ws, i, i + 34), ' '))) AS n
  FROM words, unnest(range(1, len(ws) - 33)) AS t(i)
), gone AS (
  SELECT DISTINCT doc_id, k FROM starts, unnest(range(i, i + 35)) AS t(k) WHERE n > 1
), each AS (
  SELECT doc_id, k, ws[k] AS w FROM words, unnest(range(1, len(ws) + 1)) AS t(k)
), kept AS (
  SELECT each.doc_id, string_agg(w, ' ' ORDER BY each.k) AS kept, count(*) AS n
  FROM each ANTI JOIN gone ON each.doc_id = gone.doc_id AND each.k = gone.k GROUP BY each.doc_id
)
SELECT words.doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(len(ws) - coalesce(kept.n, 0) AS BIGINT) AS n_removed,
       sha256(coalesce(kept.kept, '')) AS kept_sha256
FROM words LEFT JOIN kept ON words.doc_id = kept.doc_id
"""

_OP9 = """
WITH RECURSIVE good AS (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0
    AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), links AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM good a JOIN good b ON a.vec_id <> b.vec_id AND len(a.v) = len(b.v)
  WHERE list_cosine_similarity(a.v, b.v) >= 0.95
), reach(a, b) AS (
  SELECT vec_id, vec_id FROM embeddings UNION SELECT reach.a, links.b FROM reach JOIN links ON reach.b = links.a
), named AS (SELECT a AS vec_id, min(b) AS component_id FROM reach GROUP BY a),
counted AS (SELECT a AS vec_id, count(*) AS n FROM links GROUP BY a)
SELECT named.vec_id, CAST(coalesce(n, 0) AS BIGINT) AS n_links, component_id, named.vec_id = component_id AS kept
FROM named LEFT JOIN counted ON named.vec_id = counted.vec_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op4_substring_dedup": _OP4, "op9_embedding_dedup": _OP9}
