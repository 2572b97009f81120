"""Chunks: what lies between hard borders. A text's cuts are the products of its chunks' cuts, so each different chunk is worked on once."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticetext.sources.tables import CHUNK


def to_chunks(corpus: DataFrame, boundary: str = "whitespace", key: str = "sent_id") -> DataFrame:
    """(sent_id, pos, chunk); boundary none: each sentence without its blanks is one chunk. Empty sentences have none."""
    words = F.regexp_extract_all(F.col("text"), F.lit(CHUNK), F.lit(0))
    if boundary == "none":
        words = F.filter(F.array(F.array_join(words, "")), lambda w: w != "")
    return corpus.select(key, F.posexplode(words).alias("pos", "chunk"))


def distinct_chunks(chunks: DataFrame) -> DataFrame:
    """(chunk, n)"""
    return chunks.groupBy("chunk").agg(F.count("*").alias("n"))


def reassemble(chunks: DataFrame, cuts: DataFrame, key: str = "sent_id") -> DataFrame:
    """(sent_id, tokens): the cuts (chunk, cut array) of a sentence's chunks, in order."""
    rows = chunks.join(cuts, "chunk").groupBy(key).agg(F.array_sort(F.collect_list(F.struct("pos", "cut"))).alias("c"))
    return rows.select(key, F.flatten(F.transform("c", lambda x: x["cut"])).alias("tokens"))
