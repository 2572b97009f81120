"""Accuracy and cost: F1 and loss of predictions, borders of cuts, likelihood, cache and vocabulary figures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from latticetext.operators.lm import NestedUnigramModel


def f1_by_class(pred: DataFrame, by: list[str] | None = None) -> DataFrame:
    """(*by, label, tp, fp, fn, precision, recall, f1, support) of (label, pred); a class never met or predicted has none."""
    by = by or []
    cells = pred.groupBy(*by, "label", "pred").agg(F.count("*").alias("n"))
    gold = cells.select(*by, F.col("label").alias("c"), F.when(F.col("label") == F.col("pred"), F.col("n")).otherwise(0).alias("tp"), F.lit(0).cast("long").alias("fp"), F.when(F.col("label") != F.col("pred"), F.col("n")).otherwise(0).alias("fn"))
    said = cells.filter("label <> pred").select(*by, F.col("pred").alias("c"), F.lit(0).cast("long").alias("tp"), F.col("n").alias("fp"), F.lit(0).cast("long").alias("fn"))
    sums = gold.unionByName(said).groupBy(*by, F.col("c").alias("label")).agg(*[F.sum(x).alias(x) for x in ("tp", "fp", "fn")])
    ratio = lambda a, b: F.when(b > 0, a / b).otherwise(0.0)
    tp, fp, fn = F.col("tp"), F.col("fp"), F.col("fn")
    return sums.select(*by, "label", "tp", "fp", "fn", ratio(tp, tp + fp).alias("precision"), ratio(tp, tp + fn).alias("recall"), ratio(2 * tp, 2 * tp + fp + fn).alias("f1"), (tp + fn).alias("support"))


def f1_scores(pred: DataFrame, by: list[str] | None = None) -> DataFrame:
    """(*by, macro, micro, weighted), in percent."""
    each = f1_by_class(pred, by)
    micro = 2 * F.sum("tp") / (2 * F.sum("tp") + F.sum("fp") + F.sum("fn"))
    weighted = F.sum(F.col("f1") * F.col("support")) / F.sum("support")
    return each.groupBy(*(by or [])).agg((100 * F.avg("f1")).alias("macro"), (100 * micro).alias("micro"), (100 * weighted).alias("weighted"))


def log_loss(pred: DataFrame, by: list[str] | None = None) -> DataFrame:
    """(*by, loss): the mean of -ln p of the gold class, from (label from 0, proba)."""
    p = F.greatest(F.element_at("proba", F.col("label").cast("int") + 1), F.lit(1e-15))
    return pred.groupBy(*(by or [])).agg(F.avg(-F.ln(p)).alias("loss"))


def summarise_runs(scores: DataFrame) -> DataFrame:
    """(task, method, option, metric, runs, mean, spread) of scores (task, method, option, run, metric, value)."""
    return scores.groupBy("task", "method", "option", "metric").agg(F.count("*").alias("runs"), F.avg("value").alias("mean"), F.stddev_samp("value").alias("spread"))


def select_epoch(scores: DataFrame) -> DataFrame:
    """(run, epoch, value): the epoch of the best validation score of each run; of equals the first."""
    best = F.max(F.struct("value", (-F.col("epoch")).alias("e"))).alias("b")
    return scores.groupBy("run").agg(best).select("run", (-F.col("b.e")).alias("epoch"), F.col("b.value").alias("value"))


def mark_best(scores: DataFrame, dictionary_methods: tuple[str, ...] = ("dictionary", "joint_sp")) -> DataFrame:
    """Scores (task, method, value) with gain over the dictionary, and marks: best of all, best without a dictionary."""
    task, free = Window.partitionBy("task"), ~F.col("method").isin(*dictionary_methods)
    base = F.max(F.when(F.col("method") == "dictionary", F.col("value"))).over(task)
    return scores.withColumns({
        "gain": F.col("value") - base, "best": F.col("value") == F.max("value").over(task),
        "best_unsupervised": free & (F.col("value") == F.max(F.when(free, F.col("value"))).over(task)),
    })


def border_f1(cuts: DataFrame) -> DataFrame:
    """(hits, found, gold, precision, recall, f1) of (tokens, gold): inner borders of cuts against gold borders."""
    ends = F.aggregate("tokens", F.array().cast("array<int>"), lambda a, t: F.array_append(a, F.coalesce(F.element_at(a, F.when(F.size(a) > 0, -1)), F.lit(0)) + F.length(t)))
    inner = F.slice(ends, 1, F.greatest(F.size(ends) - 1, F.lit(0)))
    rows = cuts.select(inner.alias("e"), "gold").select(F.size(F.array_intersect("e", "gold")).alias("h"), F.size("e").alias("f"), F.size("gold").alias("g"))
    sums = rows.agg(*[F.coalesce(F.sum(a), F.lit(0)).alias(b) for a, b in (("h", "hits"), ("f", "found"), ("g", "gold"))])
    ratio = lambda a, b: F.when(b > 0, a / b).otherwise(0.0)
    h, f, g = F.col("hits"), F.col("found"), F.col("gold")
    return sums.select("hits", "found", "gold", ratio(h, f).alias("precision"), ratio(h, g).alias("recall"), ratio(2 * h, f + g).alias("f1"))


def oov_rate(train: DataFrame, test: DataFrame) -> DataFrame:
    """(tokens, unknown, rate) of test tokens (token, n) that train (token, n) lacks."""
    known = train.select("token").distinct().withColumn("known", F.lit(1))
    rows = test.join(known, "token", "left").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("tokens"), F.coalesce(F.sum(F.when(F.col("known").isNull(), F.col("n"))), F.lit(0)).alias("unknown"))
    return rows.select("tokens", "unknown", F.when(F.col("tokens") > 0, F.col("unknown") / F.col("tokens")).otherwise(0.0).alias("rate"))


def flip_rate(pairs: DataFrame) -> DataFrame:
    """(sentences, flipped, rate) of (initial, updated) labels of the same sentence."""
    moved = F.sum((F.col("initial") != F.col("updated")).cast("long"))
    return pairs.agg(F.count("*").alias("sentences"), moved.alias("flipped"), (moved / F.count("*")).alias("rate"))


def corpus_loglik(model: NestedUnigramModel, counts: DataFrame) -> DataFrame:
    """(tokens, chars, ln_p, perplexity): of a cut corpus, given as (token, n); perplexity is by character."""
    rows = counts.join(model.token_probs(counts.select("token")), "token")
    sums = rows.agg(F.sum("n").alias("tokens"), F.sum(F.col("n") * F.length("token")).alias("chars"), F.sum(F.col("n") * F.ln("p")).alias("ln_p"))
    return sums.withColumn("perplexity", F.exp(-F.col("ln_p") / F.col("chars")))


def cut_profile(cuts: DataFrame) -> DataFrame:
    """(length, n, share) of the tokens of cuts (tokens)."""
    rows = cuts.select(F.explode("tokens").alias("t")).groupBy(F.length("t").alias("length")).agg(F.count("*").alias("n"))
    return rows.withColumn("share", F.col("n") / F.sum("n").over(Window.partitionBy()))


def lattice_entropy(marginals: DataFrame) -> DataFrame:
    """(chunk, borders): the summed uncertainty, in nats, of whether a token ends at each inner place."""
    ends = marginals.groupBy("chunk", "i").agg(F.least(F.sum("posterior"), F.lit(1.0)).alias("q")).filter("i < length(chunk)")
    h = F.when((F.col("q") > 0) & (F.col("q") < 1), -F.col("q") * F.ln("q") - (1 - F.col("q")) * F.ln(1 - F.col("q"))).otherwise(0.0)
    return ends.groupBy("chunk").agg(F.sum(h).alias("borders"))


def timed(run: Callable[[], DataFrame]) -> tuple[float, int]:
    """Seconds to make all rows of a query, and their number; every column is worked out."""
    t = time.perf_counter()
    n = run().select(F.xxhash64(F.struct("*")).alias("h")).agg(F.count("*"), F.bit_xor("h")).first()[0]
    return time.perf_counter() - t, n
