"""Cuts that need no learning: blanks, characters, and a dictionary for text without blanks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticetext.operators import blocks, lattice
from latticetext.plans.rules import ARRAY_TOKENS, fits_broadcast, sized
from latticetext.sources.tables import CHUNK


def cut_whitespace(df: DataFrame, key: str = "sent_id") -> DataFrame:
    return df.select(key, F.regexp_extract_all(F.col("text"), F.lit(CHUNK), F.lit(0)).alias("tokens"))


def cut_characters(df: DataFrame, key: str = "sent_id") -> DataFrame:
    """Characters, blanks left out."""
    return df.select(key, F.filter(F.split("text", ""), lambda c: ~c.isin("", " ", "\t", "\n", "\x0b", "\f", "\r")).alias("tokens"))


def build_dictionary(counts: DataFrame, min_count: int = 2, max_len: int = 8) -> DataFrame:
    """(token, n): words of a training split that occur often enough and aren't too long."""
    return counts.filter((F.col("n") >= min_count) & (F.length("token") <= max_len))


def _known_lengths(chunks: DataFrame, words: DataFrame, max_len: int) -> DataFrame:
    """(chunk, longest): for each place, the length of the longest dictionary word that begins there, or 1."""
    spans = lattice.candidate_spans(chunks, max_len).join(sized(words.select("token")), "token", "left_semi")
    starts = spans.groupBy("chunk", (F.col("i") - F.col("j") + 1).alias("s")).agg(F.max("j").alias("j"))
    each = chunks.select("chunk", F.explode(F.sequence(F.lit(1), F.length("chunk"))).alias("s")).join(starts, ["chunk", "s"], "left")
    return each.groupBy("chunk").agg(F.array_sort(F.collect_list(F.struct("s", F.coalesce("j", F.lit(1)).alias("j")))).alias("l")).select("chunk", F.transform("l", lambda x: x["j"]).alias("longest"))


def cut_longest_match(chunks: DataFrame, words: DataFrame, max_len: int = 8, most: int = ARRAY_TOKENS) -> DataFrame:
    """(chunk, cut) of different chunks: from the left, always the longest word, or one character where none begins; by joins where there are
    more than `most` words."""
    if fits_broadcast(words, most):
        held = blocks.Tokens.of(words.filter("token is not null").select("token", F.lit(1).alias("n")), "n")
        return blocks.longest_held(chunks.select("chunk").distinct().filter("chunk is not null"), held, max_len)
    known = _known_lengths(chunks.select("chunk").distinct(), words, max_len)
    start = F.struct(F.lit(1).alias("i"), lattice.Empty("string").alias("t"))

    def step(s, _):
        j = F.element_at(F.col("longest"), s["i"])
        went = F.struct((s["i"] + j).alias("i"), F.array_append(s["t"], F.substring(F.col("chunk"), s["i"], j)).alias("t"))
        return F.when(s["i"] <= F.length("chunk"), went).otherwise(s)

    return known.select("chunk", F.aggregate("longest", start, step, lambda s: s["t"]).alias("cut"))


def dictionary_probs(words: DataFrame) -> DataFrame:
    """(token, p): a word's share of all words."""
    total = words.agg(F.sum("n")).first()[0] or 1
    return words.select("token", (F.col("n") / F.lit(float(total))).alias("p"))


def cut_dictionary_path(chunks: DataFrame, words: DataFrame, max_len: int = 8, unknown: float = 1e-7) -> DataFrame:
    """(chunk, cut): the best path over dictionary words by frequency; a single character out of the dictionary costs `unknown`."""
    spans = lattice.candidate_spans(chunks.select("chunk").distinct(), max_len).select("token").distinct()
    p = F.coalesce("p", F.when(F.length("token") == 1, F.lit(unknown)).otherwise(F.lit(0.0)))
    probs = spans.join(sized(dictionary_probs(words)), "token", "left").select("token", p.alias("p"))
    return lattice.best_cut(lattice.lattices(chunks.select("chunk").distinct(), probs, max_len), max_len, logs=True)
