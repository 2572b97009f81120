"""A training corpus made from documents: language, near copies, personal data, mixture, tokens.

Each stage takes (spark, docs, sf_dir) and returns a table, which is written and read again as the next one's docs.

Cases: null texts go in the first stage; empty texts, repeated rows, ties, very long texts and null ids are what the operators'
docstrings say; an empty table gives an empty table; columns of other names are kept up to the last stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticetext.llm import langid, mixing, near_copies, pii, sentencepiece_codec, simhash
from latticetext.llm.common import Stage
from latticetext.llm.queries import SURROGATE_KEY, piece_model
from latticetext.shipping import shipped


@shipped
def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is known; null texts, texts without letters and those far from every language go."""
    return langid.accepted(docs, langid.fit(docs, ~langid.held_out(5, 0)))


@shipped
def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: SimHash classes first, then five-word similarity of 0.8, which SimHash can't reach."""
    stage = Stage(spark, "pipeline-near-dedup")
    return near_copies.without_near_copies(stage.keep(simhash.one_of_each(docs)))


@shipped
def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts with surrogates; n_chars counts the new text."""
    out = pii.replace_personal_data(docs, SURROGATE_KEY)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)


@shipped
def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mixture takes it."""
    return mixing.mixed_documents(docs)


@shipped
def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Ids with begin and end, and digests of the ids and of what they decode to."""
    out = sentencepiece_codec.encode_documents(docs, piece_model(), with_text=False, remember=200_000)
    return out.select("doc_id", "n_tokens", "ids", "ids_sha256", "decoded_sha256")


STAGES = [("language ID", language_id), ("SimHash near-dedup", near_dedup), ("PII surrogates", personal_data), ("mixing", mixing_stage), ("SentencePiece", tokens)]

#: SQL has neither the learned centroids nor XXH64; tests compare run() with a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    stage, docs = Stage(spark, "pipeline"), spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, step in STAGES[:-1]:
        docs = stage.keep(step(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
