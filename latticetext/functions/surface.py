"""The cutter and the classifier for SQL: temporary functions, pandas functions and a table function."""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from latticetext.operators import blocks, kernel, nets

_WORD = re.compile(r"[^ \t\n\x0B\f\r]+")  # as the engine cuts: blanks of ASCII alone
#: Words whose cuts a worker remembers.
REMEMBER = 200_000


def best_cut_udf(counts: kernel.Counts | blocks.Known, max_len: int = 8):
    """text -> its words' best cuts, under counts that the caller has found to fit a worker."""
    table = counts if isinstance(counts, blocks.Known) else blocks.Known(counts)

    @F.pandas_udf("array<string>")
    def best_cut(texts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        known: dict[str, list[str]] = {}
        for s in texts:
            words = [_WORD.findall(text or "") for text in s]
            new = {w for ws in words for w in ws if w not in known}
            if len(known) + len(new) > REMEMBER:
                known = {}
                new = {w for ws in words for w in ws}
            new = sorted(new)
            for at in range(0, len(new), 10_000):
                part = new[at : at + 10_000]
                known.update(zip(part, blocks.best_cuts(part, table, max_len)))
            yield pd.Series([[t for w in ws for t in known[w]] if text is not None else None for ws, text in zip(words, s)])

    return best_cut


def sample_cut_udf(counts: kernel.Counts, seed: int = 0, max_len: int = 8):
    """(text, epoch) -> a draw; keyed by the text, so equal texts draw alike."""

    @F.pandas_udf("array<string>")
    def sample_cut(texts: pd.Series, epochs: pd.Series) -> pd.Series:
        draw = lambda text, e: [t for k, w in enumerate(_WORD.findall(text)) for t in kernel.sample(w, kernel.span_probs(w, counts.prob, max_len), (seed, e, text, k))]
        return pd.Series([None if t is None else draw(t, e) for t, e in zip(texts, epochs)])

    return sample_cut


def token_prob_udf(counts: kernel.Counts):
    @F.pandas_udf("double")
    def token_prob(tokens: pd.Series) -> pd.Series:
        return tokens.map(counts.prob, na_action="ignore")

    return token_prob


def predict_label_udf(params: nets.Params, shape: nets.Shape, slots: dict[str, int], table):
    @F.pandas_udf("int")
    def predict_label(tokens: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for s in tokens:
            yield pd.Series(nets.run(params, table, slots, [list(t) for t in s], shape)[0].argmax(1))

    return predict_label


def token_counts_agg():
    """Grouped aggregate: a map of token counts, for groups known to be small; lm.token_counts() is for all others."""

    @F.pandas_udf("map<string,long>")
    def counts(tokens: pd.Series) -> dict:
        return dict(Counter(tokens))

    return counts


class Lattice:
    """lattice(text, max_len): the spans of one chunk."""

    def eval(self, text: str, max_len: int):
        for i in range(1, len(text or "") + 1):
            for j in range(1, min(i, max_len) + 1):
                yield i, j, text[i - j : i]


def keyed_uniform_sql(*parts: str) -> str:
    """keyed_uniform() as a Spark SQL expression."""
    return f"(CAST(conv(substring(md5(concat_ws('|', {', '.join(parts)})), 1, 13), 16, 10) AS DOUBLE) / 4503599627370496D)"


def register(spark: SparkSession, counts: kernel.Counts | None = None, max_len: int = 8) -> None:
    """lattice() and keyed_uniform() always; best_cut(), sample_cut() and token_prob() where counts are given."""
    spark.udtf.register("lattice", F.udtf(Lattice, returnType="i int, j int, token string"))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION keyed_uniform(seed STRING, epoch STRING, sent STRING, pos STRING, i STRING) RETURNS DOUBLE RETURN " + keyed_uniform_sql("seed", "epoch", "sent", "pos", "i"))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cut_characters(text STRING) RETURNS ARRAY<STRING> RETURN filter(split(text, ''), c -> trim(c) <> '')")
    if counts is not None:
        spark.udf.register("best_cut", best_cut_udf(counts, max_len))
        spark.udf.register("sample_cut", sample_cut_udf(counts, 0, max_len))
        spark.udf.register("token_prob", token_prob_udf(counts))


def softmax(vec: Column, weights: list[list[float]], bias: list[float]) -> Column:
    """A label distribution by native dot products: weights has a row for each label."""
    score = lambda w, b: F.aggregate(F.zip_with(vec, F.array(*[F.lit(float(x)) for x in w]), lambda x, y: x * y), F.lit(0.0), lambda a, x: a + x) + F.lit(float(b))
    scores = F.array(*[score(w, b) for w, b in zip(weights, bias)])
    e = F.transform(F.array(scores), lambda s: F.transform(s, lambda x: F.exp(x - F.array_max(s))))[0]
    return F.transform(F.array(e), lambda s: F.transform(s, lambda x: x / F.aggregate(s, F.lit(0.0), lambda a, y: a + y)))[0]
