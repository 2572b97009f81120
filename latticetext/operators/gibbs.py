"""Blocked Gibbs sampling of cuts: take a sentence's counts out, draw its cut anew, put the new counts in.

sequential is the chain itself, one sentence after another in one task. minibatch draws the sentences of a batch at once, each
against the counts at the batch's start less its own, and merges the differences when the batch ends; with one sentence in a
batch it is the chain, draw by draw. collapsed draws all copies of a chunk together, splitting their number down the lattice by
keyed binomials; it leaves no own counts out and its cost doesn't depend on how often a chunk occurs.
Draws depend on (seed, epoch, sentence, chunk, end) alone, so tasks may run again anywhere.
"""

from __future__ import annotations

import functools
import hashlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticetext.config import ModelOptions, SmoothingPriors
from latticetext.functions.keyed import keyed_uniform
from latticetext.operators import blocks, kernel, lattice
from latticetext.operators.chunks import distinct_chunks, reassemble, to_chunks
from latticetext.operators.lm import NestedUnigramModel, bigram_counts, char_counts, sentence_bigram_counts, token_counts
from latticetext.plans.rules import ARRAY_TOKENS, BROADCAST_TOKENS, fits_broadcast
from latticetext.sources.store import dropped, staged

#: Character pairs that a worker holds, and sentences that are batches of their own, at most.
PAIRS, ONE_BY_ONE = 4_000_000, 2_000


def retract(counts: DataFrame, cuts: DataFrame) -> DataFrame:
    """(token, n) less the tokens of cuts; a token whose count is used up goes."""
    return merge_counts(counts, token_counts(cuts).withColumn("n", -F.col("n")))


def admit(counts: DataFrame, cuts: DataFrame) -> DataFrame:
    return merge_counts(counts, token_counts(cuts))


def merge_counts(counts: DataFrame, delta: DataFrame) -> DataFrame:
    return counts.select("token", "n").unionByName(delta.select("token", "n")).groupBy("token").agg(F.sum("n").alias("n")).filter("n > 0")


def deltas(old: DataFrame, new: DataFrame) -> DataFrame:
    """(token, n): what a step changes, from (sent_id, tokens) before and after."""
    rows = token_counts(old).withColumn("n", -F.col("n")).unionByName(token_counts(new))
    return rows.groupBy("token").agg(F.sum("n").alias("n")).filter("n <> 0")


def collected(counts: DataFrame, priors: SmoothingPriors, options: ModelOptions = ModelOptions(), bigrams: DataFrame | None = None, tokens: bool = True) -> kernel.Counts:
    """The counts for a worker. Tokens must fit (fits_broadcast()), or are left out; of characters and pairs PAIRS are the most."""
    out = kernel.Counts(priors, end_symbol=options.end_symbol, frozen_bigrams=bigrams is not None)
    if tokens:
        if not fits_broadcast(counts):
            raise ValueError(f"more than {BROADCAST_TOKENS} tokens: use drawn(), which joins them")
        held = counts.select("token", "n").toArrow()
        out.tokens = Counter(dict(zip(held["token"].to_pylist(), held["n"].to_pylist())))
    out.chars = Counter(dict(char_counts(counts).collect()))  # code points are 1.1 million at most
    pairs = (bigrams if bigrams is not None else bigram_counts(counts, options.end_symbol)).select("prev", "ch", "n").limit(PAIRS + 1).collect()
    if len(pairs) > PAIRS:
        raise ValueError(f"more than {PAIRS} character pairs")
    out.bigrams = Counter({(a, b): n for a, b, n in pairs})
    out.total, out.total_chars = counts.agg(F.sum("n")).first()[0] or 0, sum(out.chars.values())
    out.flat_over_types = len(out.chars) + 1 if options.char_base == "one_over_types" else 0
    return out


def known(counts: DataFrame, priors: SmoothingPriors, options: ModelOptions = ModelOptions(), bigrams: DataFrame | None = None) -> blocks.Known:
    """The counts for a worker as arrays, where the caller has found that there are ARRAY_TOKENS at most."""
    return blocks.Known(collected(counts, priors, options, bigrams, tokens=False), blocks.Tokens.of(counts, "n"))


def sampled_places(places: DataFrame, model: NestedUnigramModel, seed: int, epoch: int, key: list[str], max_len: int = 8, most: int = ARRAY_TOKENS) -> DataFrame:
    """(*key, chunk, cut): a draw under the model for each of places (*key, chunk)."""
    if fits_broadcast(model.tokens, most):
        options = ModelOptions(char_base=model.char_base, end_symbol=model.end_symbol)
        out = blocks.Known(collected(model.tokens, model.priors, options, model.bigrams, tokens=False), blocks.Tokens.of(model.tokens, "n"))
        return blocks.sample_held(places, out, seed, epoch, key, max_len)
    return blocks.sample_places(places, lattice.model_lattices(distinct_chunks(places), model, max_len), seed, epoch, key, max_len)


def lasting_bigrams(cuts: DataFrame, options: ModelOptions) -> DataFrame | None:
    """Bigram counts that an epoch doesn't change: those of whole sentences, or the start's where they aren't updated; else none."""
    if options.bigram_scope == "sentence":
        return staged(sentence_bigram_counts(cuts), "bigrams")
    if not options.update_bigrams:
        return staged(bigram_counts(token_counts(cuts), options.end_symbol), "bigrams")
    return None


def redraw(counts: kernel.Counts, tokens: list[str], chunks: list[str], key: tuple, max_len: int, longest: int | None = None) -> list[str]:
    """A new cut of one sentence against counts that hold its old one. longest: of the counts' tokens, where the caller knows it."""
    spans, out = kernel.Spans(counts, kernel.Counts.of(tokens, counts), longest), []
    for pos, chunk in enumerate(chunks):
        out += kernel.sample(chunk, spans.probs(chunk, max_len), (*key, pos))
    return out


def with_chunks(corpus: DataFrame, boundary: str = "whitespace") -> DataFrame:
    """(sent_id, chunks)"""
    rows = to_chunks(corpus, boundary).groupBy("sent_id").agg(F.array_sort(F.collect_list(F.struct("pos", "chunk"))).alias("c"))
    return rows.select("sent_id", F.transform("c", lambda x: x["chunk"]).alias("chunks"))


def seed_cut(state: DataFrame, kind: str, seed: int = 0, max_len: int = 8) -> DataFrame:
    """(sent_id, chunks, tokens) with a start: characters, whitespace, whole_chunk, or random borders.

    whitespace and whole_chunk keep a chunk whole where it is no longer than max_len and cut it every max_len characters else.
    """
    pieces = lambda c, n: F.transform(F.sequence(F.lit(1), F.length(c), F.lit(n)), lambda i: F.substring(c, i, F.lit(n)))
    if kind == "characters":
        tokens = F.flatten(F.transform("chunks", lambda c: pieces(c, 1)))
    elif kind in ("whitespace", "whole_chunk"):
        tokens = F.flatten(F.transform("chunks", lambda c: pieces(c, max_len)))
    elif kind == "random":
        def cut(c, pos):
            marked = F.transform(F.sequence(F.lit(1), F.length(c)), lambda i: F.concat(F.substring(c, i, F.lit(1)), F.when((keyed_uniform(seed, "start", F.col("sent_id"), pos, i) < 0.5) | (F.pmod(i, F.lit(max_len)) == 0), F.lit("\x02")).otherwise(F.lit(""))))
            return F.filter(F.split(F.array_join(marked, ""), "\x02"), lambda t: t != "")

        tokens = F.flatten(F.transform("chunks", cut))
    else:
        raise ValueError(f"unknown start {kind!r}")
    return state.withColumn("tokens", tokens)


def gibbs_epoch(state: DataFrame, counts: DataFrame, priors: SmoothingPriors = SmoothingPriors(), mode: str = "minibatch", batches: int = 16, epoch: int = 1, seed: int = 0, max_len: int = 8, update: bool = True, options: ModelOptions = ModelOptions(), bigrams: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """State (sent_id, chunks, tokens) and counts (token, n) after one epoch; update=False draws without changing the counts."""
    spark = state.sparkSession
    if mode == "sequential":
        first = collected(counts, priors, options, bigrams)

        def chain(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for f in frames:
                out = []
                for r in f.itertuples(index=False):
                    old, chunks = list(r.tokens), list(r.chunks)
                    new = redraw(first, old, chunks, (seed, epoch, r.sent_id), max_len, max_len)
                    if update:
                        first.add(old, -1)
                        first.add(new)
                    out.append(new)
                yield pd.DataFrame({"sent_id": f["sent_id"], "chunks": f["chunks"], "tokens": out})

        rows = state.select("sent_id", "chunks", "tokens").repartition(1).sortWithinPartitions("sent_id")
        new = staged(rows.mapInPandas(chain, "sent_id long, chunks array<string>, tokens array<string>"), "gibbs")
        return new, staged(token_counts(new), "gibbs-counts") if update else counts
    if mode == "collapsed":
        new = collapsed_epoch(distinct_chunks(state.select(F.explode("chunks").alias("chunk"))), counts, priors, epoch, seed, max_len, options, bigrams)
        return state, staged(new, "gibbs-counts") if update else counts
    if mode != "minibatch":
        raise ValueError(f"unknown order {mode!r}")
    planned = plan_batches(state, batches, epoch, seed)
    done, now = [], counts
    for b in batches_of(planned):
        mine = planned.filter(F.col("batch") == b).drop("batch")
        new = staged(drawn(mine, now, priors, epoch, seed, max_len, options, bigrams), "gibbs")
        if update:
            last, now = now, staged(merge_counts(now, deltas(mine, new)), "gibbs-counts")
            if last is not counts:
                dropped(last)
        done.append(new)
    whole = staged(functools.reduce(DataFrame.unionByName, done), "gibbs") if done else state.select("sent_id", "chunks", "tokens")
    for df in (planned, *done):
        dropped(df)
    return whole, now


def plan_batches(state: DataFrame, batches: int, epoch: int, seed: int, apart: bool = True) -> DataFrame:
    """state with batch, a keyed choice; batches=0: each sentence is one, in order, for up to ONE_BY_ONE sentences.

    apart: batches are read one by one, so each gets files of its own; else nothing is written.
    """
    if batches > 0:
        batch = F.floor(keyed_uniform(seed, "batch", epoch, F.col("sent_id")) * batches).cast("int")
        return staged(state.withColumn("batch", batch), "plan", "batch") if apart else state.withColumn("batch", batch)
    ids = [r[0] for r in state.select("sent_id").orderBy("sent_id").limit(ONE_BY_ONE + 1).collect()]
    if len(ids) > ONE_BY_ONE:
        raise ValueError(f"more than {ONE_BY_ONE} sentences one by one")
    return staged(state.withColumn("batch", (F.array_position(F.array(*map(F.lit, ids)), F.col("sent_id")) - 1).cast("int")), "plan", "batch")


def batches_of(planned: DataFrame) -> list[int]:
    return sorted(r[0] for r in planned.select("batch").distinct().collect())


def drawn(rows: DataFrame, counts: DataFrame, priors: SmoothingPriors, epoch: int, seed: int, max_len: int, options: ModelOptions = ModelOptions(), bigrams: DataFrame | None = None, most: int = ARRAY_TOKENS) -> DataFrame:
    """rows (sent_id, chunks, tokens, ...) with new tokens, each sentence's own counts left out."""
    names, context = rows.columns, rows.sparkSession.sparkContext
    if fits_broadcast(counts, most):
        held = context.broadcast(known(counts, priors, options, bigrams))

        def at_once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                yield blocks.redrawn(batch, held.value, (seed, epoch), max_len)

        return rows.mapInArrow(at_once, rows.schema)
    sent = context.broadcast(collected(counts, priors, options, bigrams, tokens=False))
    rows = with_own_counts(rows, counts, max_len)

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        whole = sent.value
        for f in frames:
            new = []
            for k, r in enumerate(f[["sent_id", "tokens", "chunks"]].itertuples(index=False)):
                whole.tokens = Counter({t: int(n) for t, n in zip(f["_t"].iloc[k], f["_n"].iloc[k])})
                new.append(redraw(whole, list(r.tokens), list(r.chunks), (seed, epoch, r.sent_id), max_len, max_len))
            yield f.assign(tokens=new)[names]

    return rows.mapInPandas(work, rows.select(*names).schema)


def with_own_counts(rows: DataFrame, counts: DataFrame, max_len: int) -> DataFrame:
    """rows with _t and _n: the tokens of the model among the spans of each row's chunks, and their counts."""
    spans = rows.select("sent_id", F.explode("chunks").alias("chunk")).select("sent_id", F.explode(lattice.spans_of(F.col("chunk"), max_len)).alias("s"))
    known = spans.select("sent_id", F.col("s.token").alias("token")).distinct().join(counts, "token")
    lists = known.groupBy("sent_id").agg(F.collect_list(F.struct("token", "n")).alias("_k"))
    empty = F.array().cast("array<struct<token:string,n:bigint>>")
    held = rows.join(lists, "sent_id", "left").withColumn("_k", F.coalesce("_k", empty))
    return held.withColumns({"_t": F.col("_k.token"), "_n": F.col("_k.n")}).drop("_k")


def split_down(chunk: str, n: int, p: list[list[float]], key: tuple) -> Counter:
    """Tokens of n independent draws of one chunk, without drawing each: copies at an end are shared out over lengths."""
    shift, _ = kernel.forward(p)
    here, out = {len(chunk): n}, Counter()
    for i in range(len(chunk), 0, -1):
        left = here.pop(i, 0)
        if not left:
            continue
        rng = np.random.default_rng(int(hashlib.md5("|".join(map(str, (*key, chunk, i))).encode()).hexdigest(), 16))
        top = max(shift[i - j] for j in range(1, len(p[i - 1]) + 1))
        w = np.array([x * np.exp(shift[i - j] - top) for j, x in enumerate(p[i - 1], 1)])
        for j, m in enumerate(rng.multinomial(left, w / w.sum()), 1):
            if m:
                out[chunk[i - j : i]] += int(m)
                here[i - j] = here.get(i - j, 0) + int(m)
    return out


def collapsed_epoch(chunks: DataFrame, counts: DataFrame, priors: SmoothingPriors = SmoothingPriors(), epoch: int = 1, seed: int = 0, max_len: int = 8, options: ModelOptions = ModelOptions(), bigrams: DataFrame | None = None, most: int = BROADCAST_TOKENS) -> DataFrame:
    """New counts (token, n) from different chunks (chunk, n): every copy drawn against the counts as they are."""
    held = fits_broadcast(counts, most)
    sent = chunks.sparkSession.sparkContext.broadcast(collected(counts, priors, options, bigrams, tokens=held))
    rows = chunks.select("chunk", "n")
    if not held:
        named = with_own_counts(rows.select(F.col("chunk").alias("sent_id"), F.array("chunk").alias("chunks"), "n"), counts, max_len)
        rows = named.select(F.col("sent_id").alias("chunk"), "n", "_t", "_n")

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        whole = sent.value
        longest = whole.longest() if held else max_len
        for f in frames:
            total: Counter = Counter()
            for k, (chunk, n) in enumerate(zip(f["chunk"], f["n"])):
                if not held:
                    whole.tokens = Counter({t: int(m) for t, m in zip(f["_t"].iloc[k], f["_n"].iloc[k])})
                total.update(split_down(chunk, int(n), kernel.Spans(whole, None, longest).probs(chunk, max_len), (seed, epoch)))
            yield pd.DataFrame({"token": list(total), "n": list(total.values())})

    return rows.mapInPandas(work, "token string, n long").groupBy("token").agg(F.sum("n").alias("n"))


def init_from_dictionary(corpus: DataFrame, cut: DataFrame, priors: SmoothingPriors = SmoothingPriors(), max_len: int = 8, strict: bool = False) -> tuple[NestedUnigramModel, DataFrame]:
    """A model from a dictionary cut (sent_id, tokens), its tokens over the limit cut again by the model's best path; and that cut.

    strict: the limit is one less.
    """
    most = max_len - 1 if strict else max_len
    counts = staged(token_counts(cut), "dictionary")
    model = NestedUnigramModel.from_counts(counts, priors)
    new = staged(retokenized(counts, model, most), "recut")
    final = counts.join(new, counts["token"] == new["chunk"], "left")
    pieces = final.select(F.explode(F.coalesce("cut", F.array("token"))).alias("token"), "n").groupBy("token").agg(F.sum("n").alias("n"))
    places = cut.select("sent_id", F.posexplode("tokens").alias("pos", "chunk"))
    whole = new.unionByName(counts.filter(F.length("token") <= most).select(F.col("token").alias("chunk"), F.array("token").alias("cut")))
    return NestedUnigramModel.from_counts(pieces, priors), reassemble(places, whole)


def retokenized(counts: DataFrame, model: NestedUnigramModel, most: int, held: int = ARRAY_TOKENS) -> DataFrame:
    """(chunk, cut) of the tokens longer than `most`; without a join while there are no more than `held` tokens in the model."""
    long = counts.filter(F.length("token") > most).select(F.col("token").alias("chunk"))
    if fits_broadcast(model.tokens, held):
        return blocks.best_held(long, known(model.tokens, model.priors, ModelOptions(char_base=model.char_base, end_symbol=model.end_symbol), model.bigrams), most)
    return lattice.best_cut(lattice.model_lattices(long, model, most), most)


def pretrain_unsupervised(corpus: DataFrame, priors: SmoothingPriors = SmoothingPriors(), epochs: int = 500, start: str = "characters", boundary: str = "whitespace", mode: str = "minibatch", batches: int = 16, seed: int = 0, max_len: int = 8, options: ModelOptions = ModelOptions()) -> tuple[NestedUnigramModel, DataFrame]:
    """A model and cuts (sent_id, chunks, tokens) from blocked Gibbs without a classifier."""
    state = staged(seed_cut(with_chunks(corpus, boundary), start, seed, max_len), "start")
    counts = staged(token_counts(state), "start-counts")
    bigrams = lasting_bigrams(state, options)
    for epoch in range(1, epochs + 1):
        before = state, counts
        state, counts = gibbs_epoch(state, counts, priors, mode, batches, epoch, seed, max_len, True, options, bigrams)
        for old, new in zip(before, (state, counts)):
            if old is not new:
                dropped(old)
    if mode == "collapsed":
        state = staged(drawn(state, counts, priors, epochs, seed, max_len, options, bigrams), "gibbs")
    return NestedUnigramModel.from_counts(counts, priors, bigrams, options.char_base, options.end_symbol), state
