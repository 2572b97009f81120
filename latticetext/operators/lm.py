"""The nested unigram model: token counts that back off to spellings by character bigrams.

Counts are tables. A token's probability is (n + alpha g) / (N + alpha), g being its spelling: the first character's smoothed share
times each further character's smoothed share after its predecessor. Character tables are small (squares of an alphabet) and are
looked up by broadcast while they are; token counts are joined.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticetext.config import SmoothingPriors
from latticetext.sources.store import staged

#: Character pairs up to this many are broadcast, about 40 bytes each.
BROADCAST_PAIRS = 1_000_000
END = "\x03"


def token_counts(tokens: DataFrame) -> DataFrame:
    """(token, n) of a table with column tokens (array) or token."""
    rows = tokens.select(F.explode("tokens").alias("token")) if "tokens" in tokens.columns else tokens.select("token")
    return rows.groupBy("token").agg(F.count("*").alias("n"))


def char_counts(counts: DataFrame) -> DataFrame:
    """(ch, n) from token counts: characters are counted once for each different token, times its count."""
    chars = counts.select(F.explode(F.split("token", "")).alias("ch"), "n").filter("ch <> ''")
    return chars.groupBy("ch").agg(F.sum("n").alias("n"))


def _pairs(word: Column) -> Column:
    return F.transform(F.when(F.length(word) > 1, F.sequence(F.lit(1), F.length(word) - 1)).otherwise(F.array().cast("array<int>")), lambda i: F.struct(F.substring(word, i, F.lit(1)).alias("prev"), F.substring(word, i + 1, F.lit(1)).alias("ch")))


def bigram_counts(counts: DataFrame, end_symbol: bool = False) -> DataFrame:
    """(prev, ch, n) inside tokens, from token counts; with end_symbol the end of a token counts as a character."""
    word = F.concat("token", F.lit(END)) if end_symbol else F.col("token")
    pairs = counts.select(F.explode(_pairs(word)).alias("b"), "n")
    return pairs.groupBy("b.prev", "b.ch").agg(F.sum("n").alias("n"))


def sentence_bigram_counts(tokens: DataFrame) -> DataFrame:
    """(prev, ch, n) along whole sentences (column tokens), across token borders.

    Pairs inside tokens are counted once for each different token, times its count; only those across a border are counted place by place.
    """
    rows = tokens.select(F.filter("tokens", lambda t: t != "").alias("tokens"))
    inside = bigram_counts(token_counts(rows))
    later = F.slice("tokens", 2, F.greatest(F.size("tokens") - 1, F.lit(0)))
    across = F.zip_with(F.transform(F.slice("tokens", 1, F.size(later)), lambda t: F.right(t, F.lit(1))), F.transform(later, lambda t: F.left(t, F.lit(1))), lambda a, b: F.struct(a.alias("prev"), b.alias("ch")))
    borders = rows.select(F.explode(across).alias("b")).groupBy("b.prev", "b.ch").agg(F.count("*").alias("n"))
    return inside.unionByName(borders).groupBy("prev", "ch").agg(F.sum("n").alias("n"))


@dataclass
class NestedUnigramModel:
    tokens: DataFrame  # token, n
    chars: DataFrame  # ch, n
    bigrams: DataFrame  # prev, ch, n
    total: int
    total_chars: int
    types: int  # different characters
    priors: SmoothingPriors
    char_base: str = "one_over_total"
    end_symbol: bool = False

    @classmethod
    def from_counts(cls, counts: DataFrame, priors: SmoothingPriors = SmoothingPriors(), bigrams: DataFrame | None = None, char_base: str = "one_over_total", end_symbol: bool = False, stage: bool = True) -> NestedUnigramModel:
        """stage=False leaves the tables as plans, where they stand on a table that is already staged."""
        keep = (lambda df, what: staged(df, what)) if stage else (lambda df, what: df)
        counts = keep(counts.filter("n > 0"), "tokens")
        chars = keep(char_counts(counts), "chars")
        pairs = keep(bigrams if bigrams is not None else bigram_counts(counts, end_symbol), "bigrams")
        total = counts.agg(F.sum("n")).first()[0] or 0
        y, k = chars.agg(F.sum("n"), F.count("*")).first()
        return cls(counts, chars, pairs, total, y or 0, k, priors, char_base, end_symbol)

    @classmethod
    def fit(cls, tokens: DataFrame, priors: SmoothingPriors = SmoothingPriors(), bigram_scope: str = "token", **options) -> NestedUnigramModel:
        pairs = sentence_bigram_counts(tokens) if bigram_scope == "sentence" else None
        return cls.from_counts(token_counts(tokens), priors, pairs, **options)

    def flat(self) -> float:
        """The share of the base measure that each character gets."""
        over = self.total_chars if self.char_base == "one_over_total" else self.types + 1
        return 1.0 / over if over else 1.0

    def unigram(self, n: Column) -> Column:
        return (F.coalesce(n, F.lit(0)) + self.priors.beta * self.flat()) / (self.total_chars + self.priors.beta)

    def char_unigrams(self) -> DataFrame:
        return self.chars.select("ch", self.unigram(F.col("n")).alias("p"))

    def bigram(self, pair: Column, before: Column, single: Column) -> Column:
        """Of the counts of a pair and of its first character, and the share of the second alone."""
        return (F.coalesce(pair, F.lit(0)) + self.priors.gamma * single) / (F.coalesce(before, F.lit(0)) + self.priors.gamma)

    def char_bigrams(self) -> DataFrame:
        """(prev, ch, p) of the pairs that occur."""
        first = self.chars.select(F.col("ch").alias("prev"), F.col("n").alias("n_prev"))
        second = self.chars.select("ch", F.col("n").alias("n_ch"))
        small = lambda df: F.broadcast(df) if self.types * self.types <= BROADCAST_PAIRS else df
        rows = self.bigrams.join(small(first), "prev", "left").join(small(second), "ch", "left")
        return rows.select("prev", "ch", self.bigram(F.col("n"), F.col("n_prev"), self.unigram(F.col("n_ch"))).alias("p"))

    def char_shares(self, places: DataFrame) -> DataFrame:
        """places (ch, prev, ...) with single, the share of the character alone, and after, its share after prev."""
        small = lambda df: F.broadcast(df) if self.types * self.types <= BROADCAST_PAIRS else df
        chars = small(self.chars.select("ch", F.col("n").alias("n_ch")))
        before = small(self.chars.select(F.col("ch").alias("prev"), F.col("n").alias("n_prev")))
        pairs = small(self.bigrams.select("prev", "ch", F.col("n").alias("n_pair")))
        rows = places.join(chars, "ch", "left").join(before, "prev", "left").join(pairs, ["prev", "ch"], "left")
        single = self.unigram(F.col("n_ch"))
        return rows.withColumns({"single": single, "after": self.bigram(F.col("n_pair"), F.col("n_prev"), single)}).drop("n_ch", "n_prev", "n_pair")

    def spelling(self, words: DataFrame) -> DataFrame:
        """words (column token, each once) with g, the probability of the spelling.

        The characters meet their tables by joins, broadcast while the alphabet is small; one group by token multiplies their shares in order.
        """
        word = F.concat("token", F.lit(END)) if self.end_symbol else F.col("token")
        each = words.select("token", F.posexplode(F.filter(F.split(word, ""), lambda c: c != "")).alias("m", "ch"), word.alias("w"))
        each = each.select("token", "m", "ch", F.when(F.col("m") > 0, F.substring("w", F.col("m"), F.lit(1))).alias("prev"))
        share = F.when(F.col("m") == 0, F.col("single")).otherwise(F.col("after"))
        shares = self.char_shares(each).groupBy("token").agg(F.array_sort(F.collect_list(F.struct("m", share.alias("p")))).alias("ps"))
        return shares.select("token", F.aggregate("ps", F.lit(1.0), lambda a, x: a * x["p"]).alias("g"))

    def token_probs(self, words: DataFrame) -> DataFrame:
        """(token, p) of words (column token, each once), seen or not."""
        rows = self.spelling(words).join(self.tokens, "token", "left")
        p = (F.coalesce("n", F.lit(0)) + self.priors.alpha * F.col("g")) / (self.total + self.priors.alpha)
        return rows.select("token", p.alias("p"))

    def cut_logprob(self, tokens: DataFrame) -> DataFrame:
        """(sent_id, neg_log10): of each cut in (sent_id, token) rows, the sum of -log10 p, exact to nine places."""
        probs = self.token_probs(tokens.select("token").distinct())
        cost = F.round(-F.log10("p"), 9).cast("decimal(38,12)")
        return tokens.join(probs, "token").groupBy("sent_id").agg(F.sum(cost).cast("double").alias("neg_log10"))

    def vocabulary_size(self) -> int:
        return self.tokens.count()
