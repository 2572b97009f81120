"""Draws of many cuts at once, in Arrow batches: the lattice's sums and walks of kernel.py, an end of all chunks at a time.

sample_held() draws at places, every worker holding the probabilities; sample_places() draws at places whose chunks have lattices: a lattice travels once for the places of its chunk in a partition, and the
places of a frequent chunk are dealt to several partitions. draw_sentences() draws whole sentences with their own counts left out, as
gibbs.redraw() does one by one. Uniforms are those of keyed_uniform(); only ends that a walk visits ask for one.
"""

from __future__ import annotations

import dataclasses
import hashlib
from collections import Counter
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticetext.operators import kernel
from latticetext.operators.lattice import LOW
from latticetext.plans.rules import sized
from latticetext.sources.store import staged

try:
    from _md5 import md5 as _md5  # half the time of the other for short keys
except ImportError:
    _md5 = hashlib.md5

#: Places of one chunk that a partition takes; characters that are worked on at once; cells of a table of sentences by tokens; places
#: that share the work on their chunks.
BLOCK, CHARS, CELLS, HELD = 100_000, 200_000, 8_000_000, 100_000
_ODD, _ODD_2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)


class Text:
    """An Arrow array of strings as code points: string k has n[k] of them from first[k] on; at[p] is the byte where p begins."""

    def __init__(self, strings: pa.Array):
        strings = strings.cast(pa.string())
        _, where, data = strings.buffers()
        where = np.frombuffer(where, np.int32)[strings.offset : strings.offset + len(strings) + 1].astype(np.int64) if len(strings) else np.zeros(1, np.int64)
        self.data = np.frombuffer(data, np.uint8)[where[0] : where[-1]] if data is not None else np.zeros(0, np.uint8)
        begins = (self.data & 0xC0) != 0x80
        ends = np.concatenate([[0], np.cumsum(begins)])[where - where[0]]
        self.first, self.n, self.size = ends[:-1], np.diff(ends), int(ends[-1])
        self.at = np.append(np.flatnonzero(begins), len(self.data))

    def points(self) -> np.ndarray:
        return np.frombuffer(self.data.tobytes().decode("utf-8", "surrogatepass").encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)

    def tokens(self, last: np.ndarray, upto: np.ndarray) -> pa.Array:
        """Lists of tokens: last marks the code points that end one, upto[k] is where list k ends, in code points."""
        ends = self.at[np.flatnonzero(last) + 1]
        words = pa.StringArray.from_buffers(len(ends), pa.py_buffer(np.concatenate([[0], ends]).astype(np.int32)), pa.py_buffer(self.data.tobytes()))
        count = np.concatenate([[0], np.cumsum(last)])
        return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], count[upto]]).astype(np.int32)), words)


def ends_of(n: np.ndarray) -> np.ndarray:
    """1 to n[k] for each k, in a row."""
    return np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + 1


def forward(p: np.ndarray, first: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Running sums, over the length of the last token, of the weights of all cuts up to each end; p[e, j]: the span that ends at e with j + 1
    characters, the ends of chunk k being n[k] from first[k] on. Each row is relative to the heaviest prefix in reach."""
    order = np.argsort(-n, kind="stable")
    first, n = first[order], n[order]
    live = np.searchsorted(-n, -np.arange(1, int(n[0]) + 1 if len(n) else 1), "right")
    begin = np.cumsum(live) - live
    step = np.repeat(np.arange(len(live)), live)
    at = first[np.arange(len(step)) - begin[step]] + step  # the ends, step by step
    sums, masses = p[at], np.full((len(n), p.shape[1]), -np.inf)
    masses[:, 0] = 0.0
    with np.errstate(divide="ignore"):
        for s, k in zip(begin.tolist(), live.tolist()):
            now, last = sums[s : s + k], masses[:k]
            top = np.maximum.reduce(last, 1)
            top[top == -np.inf] = 0.0
            now *= np.exp(last - top[:, None])
            np.add.accumulate(now, 1, out=now)
            last[:, 1:] = last[:, :-1].copy()
            np.add(top, np.log(now[:, -1]), last[:, 0])
    out = np.empty_like(p)
    out[at] = sums
    return out


def posteriors(p: np.ndarray, first: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The share of all cuts' weight that goes through each span, as p of forward(), and the logarithm of each chunk's weight."""
    order, width = np.argsort(-n, kind="stable"), p.shape[1]
    first, n = first[order], n[order]
    upto, after = np.zeros(len(p)), np.zeros(len(p))  # masses of the prefix with an end, and of what follows it
    with np.errstate(divide="ignore"):
        for out, back in ((upto, False), (after, True)):
            masses = np.full((len(n), width), -np.inf)
            masses[:, 0] = 0.0
            for i in range(1, int(n[0]) + 1 if len(n) else 1):
                k = int(np.searchsorted(-n, -i, "right"))
                last = masses[:k]
                if back:
                    out[first[:k] + n[:k] - i] = last[:, 0]
                    at = (first + n)[:k, None] - i + np.arange(min(i, width))
                    w = p[at, np.arange(min(i, width))]
                else:
                    w = p[first[:k] + i - 1, : min(i, width)]
                last = last[:, : min(i, width)]
                top = last.max(1)
                top[np.isneginf(top)] = 0.0
                now = top + np.log((w * np.exp(last - top[:, None])).sum(1))
                masses[:k, 1:] = masses[:k, :-1].copy()
                masses[:k, 0] = now
                if not back:
                    out[first[:k] + i - 1] = now
    z = np.zeros(len(n))
    z[n > 0] = upto[(first + n - 1)[n > 0]]
    ends, base = np.empty(len(p), np.int64), np.empty(len(p))
    which = np.repeat(first, n) + ends_of(n) - 1
    ends[which], base[which] = ends_of(n), np.repeat(z, n)
    out = np.zeros_like(p)
    for j in range(width):
        e = np.flatnonzero(ends > j)
        begin = np.where(ends[e] > j + 1, upto[e - j - 1], 0.0)
        out[e, j] = p[e, j] * np.exp(begin + after[e] - base[e])
    whole_weight = np.empty(len(n))
    whole_weight[order] = z
    return out, whole_weight


def second_best(words: pa.Array, table: Vocabulary, max_len: int) -> np.ndarray:
    """The weight of each word's second heaviest cut, 0 where there is none."""
    text = Text(words)
    with np.errstate(divide="ignore"):
        p = np.log(table.spans(text, max_len))
    order = np.argsort(-text.n, kind="stable")
    first, n = text.first[order], text.n[order]
    held, out = np.full((len(n), max_len, 2), -np.inf), np.zeros(len(n))
    held[:, 0, 0] = 0.0
    for i in range(1, int(n.max(initial=0)) + 1):
        k = int(np.searchsorted(-n, -i, "right"))
        each = (held[:k] + p[first[:k] + i - 1][:, :, None]).reshape(k, -1)
        held[:k, 1:] = held[:k, :-1].copy()
        held[:k, 0] = np.partition(each, each.shape[1] - 2, 1)[:, :-3:-1]
        done = np.flatnonzero(n[:k] == i)
        out[order[done]] = np.exp(held[done, 0, 1])
    return out


def walk(sums: np.ndarray, first: np.ndarray, n: np.ndarray, of: np.ndarray, uniform: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> np.ndarray:
    """Draws for places, place q on lattice of[q], from the tail: which of their characters, all in a row, end a token."""
    left = n[of]
    begin = np.cumsum(left) - left
    last, live = np.zeros(int(left.sum()), bool), np.flatnonzero(left > 0)
    while len(live):
        i = left[live]
        rows = sums[first[of[live]] + i - 1]
        goal = uniform(live, i) * rows[:, -1]
        last[begin[live] + i - 1] = True
        left[live] = i - np.minimum((rows[:, :-1] <= goal[:, None]).sum(1) + 1, np.minimum(i, rows.shape[1]))
        live = live[left[live] > 0]
    return last


def uniforms(keys: list[bytes]) -> Callable[[np.ndarray, np.ndarray], np.ndarray]:
    """keyed_uniform() of (key, end) for places with these keys."""
    md5, tails = _md5, [b"|%d" % i for i in range(64)]

    def of(places: np.ndarray, ends: np.ndarray) -> np.ndarray:
        while len(tails) <= int(ends.max()):
            tails.extend(b"|%d" % i for i in range(len(tails), 2 * len(tails)))
        digests = b"".join([md5(keys[q] + tails[i]).digest() for q, i in zip(places.tolist(), ends.tolist())])
        return (np.frombuffer(digests, ">u8")[::2] >> 12).astype(np.float64) / float(1 << 52)

    return of


def square(flat: np.ndarray, begin: np.ndarray, n: np.ndarray, max_len: int) -> np.ndarray:
    """p of forward() from the rows ps of lattices, row k from begin[k] on."""
    i = ends_of(n)
    full = max_len * (max_len - 1) // 2
    at = np.repeat(begin, n) + np.where(i <= max_len, i * (i - 1) // 2, full + (i - max_len) * max_len)
    j = np.arange(max_len)
    return np.where(j < i[:, None], flat[np.minimum(at[:, None] + j, max(len(flat) - 1, 0))], 0.0) if len(i) else np.zeros((0, max_len))


def sample_places(places: DataFrame, lats: DataFrame, seed: int, epoch: int, key: list[str], max_len: int = 8, block: int = BLOCK) -> DataFrame:
    """(*key, chunk, cut): lattice.sample_cut() of places (*key, chunk) joined to lattices (chunk, n, ps), one row for each chunk."""
    named = F.concat_ws("|", F.lit(str(seed)), F.lit(str(epoch)), *[F.col(k).cast("string") for k in key])
    often = staged(places.groupBy("chunk").agg(F.count("*").alias("_n")).filter(F.col("_n") > block).select("chunk", F.ceil(F.col("_n") / block).cast("int").alias("_b")), "often")
    part = F.coalesce(F.pmod(F.xxhash64(*key), F.col("_b")), F.lit(0)).cast("int")
    at = places.select(*key, "chunk", named.alias("_k")).join(sized(often), "chunk", "left").withColumn("_p", part).drop("_b")
    each = lats.select("chunk", "ps").join(sized(often), "chunk", "left").select("chunk", "ps", F.explode(F.sequence(F.lit(0), F.coalesce("_b", F.lit(1)) - 1)).alias("_p"))
    rows = each.unionByName(at, allowMissingColumns=True).repartition("chunk", "_p").sortWithinPartitions("chunk", "_p", F.col("_k").isNotNull())
    fields = places.select(*key, "chunk").schema
    kind = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in fields) + ", cut array<string>"

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chunk, ps, n = pa.array([], pa.string()), np.zeros(0), np.zeros(0, np.int64)  # the last lattice, which may have more places
        for batch in batches:
            is_place = batch.column("_k").is_valid().to_numpy(zero_copy_only=False)
            lat = batch.filter(pa.array(~is_place))
            chunks = pa.concat_arrays([chunk, lat.column("chunk").cast(pa.string())])
            lists = lat.column("ps")
            sizes = np.concatenate([[len(ps)] * len(chunk), pc.list_value_length(lists).to_numpy(zero_copy_only=False)]).astype(np.int64)
            flat = np.concatenate([ps, lists.flatten().to_numpy(zero_copy_only=False)])
            begin = np.cumsum(sizes) - sizes
            of = (np.cumsum(~is_place) + len(chunk) - 1)[is_place]
            at = batch.filter(pa.array(is_place))
            mine = np.zeros(0, bool) if not len(at) else (of >= 0) & (pc.equal(at.column("chunk"), chunks.take(pa.array(np.maximum(of, 0))) if len(chunks) else pa.nulls(len(at), pa.string())).fill_null(False).to_numpy(zero_copy_only=False))
            n = Text(chunks).n
            if mine.any():
                at, of = at.filter(pa.array(mine)), of[mine]
                used = np.unique(of)  # a lattice without places here needs no sums
                sums = forward(square(flat, begin[used], n[used], max_len), np.cumsum(n[used]) - n[used], n[used])
                to = np.searchsorted(used, of)
                keys = at.column("_k").cast(pa.binary()).to_pylist()
                last = walk(sums, np.cumsum(n[used]) - n[used], n[used], to, uniforms(keys))
                text = Text(chunks.take(pa.array(of)))
                columns = [at.column(f.name) for f in fields]
                yield pa.RecordBatch.from_arrays([*columns, text.tokens(last, text.first + text.n)], [*fields.names, "cut"])
            chunk = chunks[len(chunks) - 1 :] if len(chunks) else chunks
            ps = flat[len(flat) - sizes[-1] :] if len(sizes) else ps

    return rows.mapInArrow(work, kind)


class Tokens:
    """Values of tokens by 64 bits of their text, about 20 bytes a token."""

    def __init__(self, h: np.ndarray, values: np.ndarray, longest: int):
        order = np.argsort(h)
        self.token, self.value, self.longest = h[order], values[order], longest
        self.bits = np.uint64(64 - max(8, (4 * len(h)).bit_length()))
        self.maybe = np.zeros(1 << (64 - int(self.bits)), bool)
        self.maybe[h >> self.bits] = True

    @classmethod
    def of(cls, table: DataFrame, value: str) -> Tokens:
        """Of (token, value): only hashes and values reach the driver."""

        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                words = Text(batch.column("token"))
                yield pa.RecordBatch.from_arrays([pa.array(whole(words).view(np.int64)), batch.column("v"), pa.array(words.n)], ["h", "v", "size"])

        rows = table.select("token", F.col(value).alias("v"))
        got = rows.mapInArrow(work, f"h long, v {rows.schema['v'].dataType.simpleString()}, size long").toArrow()
        longest = pc.max(got["size"]).as_py() or 0
        return cls(got["h"].to_numpy().view(np.uint64), got["v"].to_numpy(), longest)

    def find(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which of h are tokens, and where they stand."""
        hit = np.flatnonzero(self.maybe[h >> self.bits])
        if not len(self.token):
            return hit[:0], hit[:0]
        at = np.minimum(np.searchsorted(self.token, h[hit]), len(self.token) - 1)
        same = self.token[at] == h[hit]
        return hit[same], at[same]

    def among(self, text: Text, points: np.ndarray, max_len: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(j, ends, places): the spans of j + 1 characters that are tokens, by where they end."""
        i, h = ends_of(text.n), np.zeros(len(points), np.uint64)
        for j in range(min(max_len, self.longest)):
            h = _further(h if j == 0 else np.concatenate([h[:1], h[:-1]]), points)
            hit, at = self.find(h)
            fits = i[hit] > j
            yield j, hit[fits], at[fits]


class Vocabulary:
    """Spans that have a given probability, and 0 for others."""

    def __init__(self, tokens: Tokens):
        self.tokens = tokens

    def spans(self, text: Text, max_len: int) -> np.ndarray:
        points = text.points()
        p = np.zeros((len(points), max_len))
        for j, ends, at in self.tokens.among(text, points, max_len):
            p[ends, j] = self.tokens.value[at]
        return p


class Known:
    """A worker's counts as arrays: characters by code point, pairs, and tokens; counts holds what else there is to a model."""

    def __init__(self, counts: kernel.Counts, tokens: Tokens | None = None):
        if tokens is None:
            words = Text(pa.array(list(counts.tokens), pa.string()))
            tokens = Tokens(whole(words), np.fromiter(counts.tokens.values(), np.int64, len(counts.tokens)), int(words.n.max(initial=0)))
        self.tokens, self.counts = tokens, dataclasses.replace(counts, tokens=Counter(), chars=Counter(), bigrams=Counter())
        chars = sorted((ord(c), n) for c, n in counts.chars.items())
        pairs = sorted((ord(a) << 21 | ord(b), n) for (a, b), n in counts.bigrams.items())
        self.ch, self.ch_n = (np.array([x[k] for x in chars], np.int64) for k in (0, 1))
        self.pair, self.pair_n = (np.array([x[k] for x in pairs], np.int64) for k in (0, 1))

    def chars(self, x: np.ndarray) -> np.ndarray:
        return _looked_up(x, self.ch, self.ch_n)

    def pairs(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return _looked_up(a << 21 | b, self.pair, self.pair_n)

    def spans(self, text: Text, max_len: int) -> np.ndarray:
        """The probability of every span, as kernel.Counts.prob() gives it."""
        c, points, i = self.counts, text.points(), ends_of(text.n)
        alpha, beta, gamma = c.priors.alpha, c.priors.beta, c.priors.gamma
        over = c.flat_over_types or c.total_chars
        base, n = beta * (1.0 / over if over else 1.0), self.chars(points)
        alone = (n + base) / (c.total_chars + beta)
        after, later = np.zeros(len(points)), np.flatnonzero(i > 1)
        after[later] = (self.pairs(points[later - 1], points[later]) + gamma * alone[later]) / (n[later - 1] + gamma)
        g = _spelled(alone, after, i, max_len)
        if c.end_symbol:
            end = np.full(len(points), ord(kernel.END))
            g *= ((self.pairs(points, end) + gamma * ((self.chars(end) + base) / (c.total_chars + beta))) / (n + gamma))[:, None]
        p = alpha * g / (c.total + alpha)
        for j, ends, at in self.tokens.among(text, points, max_len):
            p[ends, j] = (self.tokens.value[at] + alpha * g[ends, j]) / (c.total + alpha)
        return p


class Tally:
    """Numbers by 64-bit key, which come, go and change: a table of places, at most half of them taken, about 40 bytes a key."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.taken = 0
        self._room(len(keys))
        self.add(keys, values)

    def _room(self, keys: int) -> None:
        self.bits = np.uint64(64 - max(10, (2 * keys).bit_length()))
        self.key, self.value, self.used = (np.zeros(1 << (64 - int(self.bits)), kind) for kind in (np.uint64, np.int64, bool))

    def places(self, keys: np.ndarray) -> np.ndarray:
        """Where each key stands, or the free place that it would take."""
        at = ((keys ^ (keys >> np.uint64(31))) * _ODD >> self.bits).astype(np.int64)
        left = np.flatnonzero(self.used[at] & (self.key[at] != keys))
        while len(left):
            p = at[left] + 1 & len(self.key) - 1
            at[left] = p
            left = left[self.used[p] & (self.key[p] != keys[left])]
        return at

    def get(self, keys: np.ndarray) -> np.ndarray:
        return self.value[self.places(keys)]

    def add(self, keys: np.ndarray, values: np.ndarray) -> None:
        keys, of = np.unique(keys, return_inverse=True)
        values = np.bincount(of, values, len(keys)).astype(np.int64) if len(keys) < len(of) else _in_order(of, values)
        if 2 * (self.taken + len(keys)) > len(self.key):
            held = self.used & (self.value != 0)
            old, n = self.key[held], self.value[held]
            self._room(2 * (len(old) + len(keys)))
            self.taken = 0
            self.add(old, n)
        while len(keys):
            at = self.places(keys)
            new = np.flatnonzero(~self.used[at])
            self.key[at[new]], self.used[at[new]] = keys[new], True
            mine = self.key[at] == keys  # of new keys at one place the last stays, the others look again
            self.value[at[mine]] += values[mine]
            self.taken += int(mine[new].sum())
            keys, values = keys[~mine], values[~mine]


def _in_order(of: np.ndarray, values: np.ndarray) -> np.ndarray:
    out = np.empty(len(of), np.int64)
    out[of] = values
    return out


class MovingTokens(Tokens):
    """Tokens whose counts change and that others may join."""

    def __init__(self, tokens: Tokens, longest: int):
        self.tally, self.longest = Tally(tokens.token, tokens.value), longest

    @property
    def token(self) -> np.ndarray:
        return self.tally.key

    @property
    def value(self) -> np.ndarray:
        return self.tally.value

    def find(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = self.tally.places(h)
        hit = np.flatnonzero(self.tally.value[at])
        return hit, at[hit]


class Moving(Known):
    """The counts of a chain that runs in one task: sentences leave and enter."""

    def __init__(self, known: Known, max_len: int):
        self.tokens, self.counts = MovingTokens(known.tokens, max_len), dataclasses.replace(known.counts)
        self.ch_tally, self.pair_tally = (Tally(k.astype(np.uint64), n) for k, n in ((known.ch, known.ch_n), (known.pair, known.pair_n)))

    def chars(self, x: np.ndarray) -> np.ndarray:
        return self.ch_tally.get(x.astype(np.uint64).ravel()).reshape(x.shape)

    def pairs(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        x = np.asarray(a << 21 | b)
        return self.pair_tally.get(x.astype(np.uint64).ravel()).reshape(x.shape)

    def add(self, tokens: pa.Array, sign: int = 1) -> None:
        """Takes in lists of tokens no longer than max_len, or takes them out."""
        words = Text(tokens.flatten())
        points, i, end = words.points(), ends_of(words.n), ord(kernel.END)
        of = lambda n: np.full(n, sign, np.int64)
        self.tokens.tally.add(whole(words), of(len(words.n)))
        self.ch_tally.add(points.astype(np.uint64), of(len(points)))
        if not self.counts.frozen_bigrams:
            later = np.flatnonzero(i > 1)
            pairs = points[later - 1] << 21 | points[later]
            if self.counts.end_symbol:
                pairs = np.concatenate([pairs, points[(words.first + words.n - 1)[words.n > 0]] << 21 | end])
            self.pair_tally.add(pairs.astype(np.uint64), of(len(pairs)))
        self.counts.total += sign * len(words.n)
        self.counts.total_chars += sign * len(points)


def _spelled(alone: np.ndarray, after: np.ndarray, i: np.ndarray, max_len: int) -> np.ndarray:
    """The spelling of every span: that of the span one character shorter times one share."""
    g = np.zeros((len(alone), max_len))
    g[:, 0] = alone
    for j in range(1, max_len):
        g[1:, j] = np.where(i[1:] > j, g[:-1, j - 1] * after[1:], 0.0)
    return g


def sample_held(places: DataFrame, table: Known | Vocabulary, seed: int, epoch: int, key: list[str], max_len: int = 8) -> DataFrame:
    """sample_places() where each worker holds the probabilities: places stay where they are, and each different chunk of some HELD of
    them is worked out once."""
    sent = places.sparkSession.sparkContext.broadcast(table)
    named = F.concat_ws("|", F.lit(str(seed)), F.lit(str(epoch)), *[F.col(k).cast("string") for k in key])
    fields = places.select(*key, "chunk").schema
    kind = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in fields) + ", cut array<string>"

    def drawn(rows: pa.Table) -> Iterator[pa.RecordBatch]:
        rows = rows.combine_chunks()
        chunks = rows["chunk"].chunk(0).cast(pa.string()).dictionary_encode()
        text, of = Text(chunks.dictionary), chunks.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        sums = forward(sent.value.spans(text, max_len), text.first, text.n)
        last = walk(sums, text.first, text.n, of, uniforms(rows["_k"].chunk(0).cast(pa.binary()).to_pylist()))
        each = Text(chunks.dictionary.take(pa.array(of)))
        yield pa.RecordBatch.from_arrays([*(rows[f.name].chunk(0) for f in fields), each.tokens(last, each.first + each.n)], [*fields.names, "cut"])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for batch in batches:
            held.append(batch)
            if sum(map(len, held)) >= HELD:
                yield from drawn(pa.Table.from_batches(held))
                held = []
        if sum(map(len, held)):
            yield from drawn(pa.Table.from_batches(held))

    return places.filter("chunk is not null").select(*key, "chunk", named.alias("_k")).mapInArrow(work, kind)


def best_cuts(words: list[str], table: Known | Vocabulary, max_len: int = 8) -> list[list[str]]:
    """The heaviest cut of each word, as kernel.best() gives it: on logarithms, of equals the longer last token."""
    text = Text(pa.array(words, pa.string()))
    return text.tokens(_best(text, table, max_len, True), text.first + text.n).to_pylist()


def best_held(chunks: DataFrame, table: Known | Vocabulary, max_len: int = 8) -> DataFrame:
    """(chunk, cut): lattice.best_cut() of different chunks where each worker holds the probabilities; products, scaled alike."""
    return _cut_held(chunks, table, lambda text, held: _best(text, held, max_len, False))


def longest_held(chunks: DataFrame, words: Tokens, max_len: int = 8) -> DataFrame:
    """(chunk, cut): dictionary.cut_longest_match() of different chunks where each worker holds the words."""

    def last_of(text: Text, held: Tokens) -> np.ndarray:
        longest, last = np.ones(text.size, np.int64), np.zeros(text.size, bool)
        for j, ends, _ in held.among(text, text.points(), max_len):
            longest[ends - j] = j + 1
        at, stop = text.first.copy(), text.first + text.n
        while (live := np.flatnonzero(at < stop)).size:
            at[live] += longest[at[live]]
            last[at[live] - 1] = True
        return last

    return _cut_held(chunks, words, last_of)


def _cut_held(chunks: DataFrame, held: Known | Vocabulary | Tokens, last_of: Callable[[Text, object], np.ndarray]) -> DataFrame:
    """(chunk, cut) of (chunk), about CHARS characters at a time. last_of(text, held): which characters end a token."""
    sent = chunks.sparkSession.sparkContext.broadcast(held)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            size, start = np.cumsum(Text(batch.column("chunk")).n), 0
            while start < len(batch):
                stop = max(start + 1, int(np.searchsorted(size, (size[start - 1] if start else 0) + CHARS, "right")))
                some = batch.column("chunk").slice(start, stop - start)
                text, start = Text(some), stop
                yield pa.RecordBatch.from_arrays([some, text.tokens(last_of(text, sent.value), text.first + text.n)], ["chunk", "cut"])

    return chunks.select("chunk").mapInArrow(work, "chunk string, cut array<string>")


def _best(text: Text, table: Known | Vocabulary, max_len: int, logs: bool) -> np.ndarray:
    """Which characters end a token of the heaviest cuts."""
    p = table.spans(text, max_len)
    if logs:
        with np.errstate(divide="ignore"):
            p = np.log(p)
    order = np.argsort(-text.n, kind="stable")
    first, n = text.first[order], text.n[order]
    scores, length = np.full((len(n), max_len), -np.inf if logs else 0.0), np.ones(text.size, np.int64)
    scores[:, 0] = 0.0 if logs else 1.0
    for i in range(1, int(text.n.max(initial=0)) + 1):
        k = int(np.searchsorted(-n, -i, "right"))
        e, reach = first[:k] + i - 1, min(i, max_len)
        each = scores[:k, :reach] + p[e, :reach] if logs else scores[:k, :reach] * p[e, :reach]
        j = reach - 1 - np.argmax(each[:, ::-1], 1)
        length[e] = j + 1
        scores[:k, 1:] = scores[:k, :-1].copy()
        scores[:k, 0] = each[np.arange(k), j]
        if not logs:
            top = scores[:k].max(1)
            scores[np.flatnonzero((top >= 1e-300) & (top <= LOW))] /= LOW
    last, at = np.zeros(text.size, bool), text.n.copy()
    while (live := np.flatnonzero(at > 0)).size:
        e = text.first[live] + at[live] - 1
        last[e] = True
        at[live] -= length[e]
    return last


def _looked_up(x: np.ndarray, keys: np.ndarray, values: np.ndarray) -> np.ndarray:
    if not len(keys):
        return np.zeros(x.shape, np.int64)
    at = np.minimum(np.searchsorted(keys, x), len(keys) - 1)
    return np.where(keys[at] == x, values[at], 0)


def _further(h: np.ndarray, points: np.ndarray) -> np.ndarray:
    """The hash of a span that goes on by one character."""
    h = (h ^ (points.astype(np.uint64) + np.uint64(1)) * _ODD) * _ODD_2
    return h ^ (h >> np.uint64(29))


def whole(words: Text) -> np.ndarray:
    """The hash of each word."""
    h, points = np.zeros(len(words.n), np.uint64), words.points()
    order = np.argsort(-words.n, kind="stable")
    for i, n in enumerate(np.searchsorted(-words.n[order], -np.arange(int(words.n.max(initial=0)))).tolist()):
        k = order[:n]
        h[k] = _further(h[k], points[words.first[k] + i])
    return h


def _grouped(row: np.ndarray, column: np.ndarray, rows: int, columns: int) -> Callable[[np.ndarray, np.ndarray], np.ndarray]:
    """How often (row, column) occurs, as a table while it is small."""
    key = row * columns + column
    if rows * columns <= min(CELLS, 100 * len(key) + 10_000):
        table = np.bincount(key, minlength=rows * columns)
        return lambda r, c: table[r * columns + c]
    keys, n = np.unique(key, return_counts=True)
    return lambda r, c: _looked_up(r * columns + c, keys, n)


def draw_sentences(known: Known, chunks: pa.Array, tokens: pa.Array, names: list, key: tuple, max_len: int) -> pa.Array:
    """New tokens of sentences (lists of chunks, and of tokens that the counts hold), each against the counts less its own."""
    c, rows = known.counts, len(chunks)
    if not rows:
        return tokens
    alpha, beta, gamma = c.priors.alpha, c.priors.beta, c.priors.gamma
    per = pc.list_value_length(chunks).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
    per_t = pc.list_value_length(tokens).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
    text, old = Text(chunks.flatten()), Text(tokens.flatten())
    point, point_t = text.points(), old.points()
    of_chunk, of_token = np.repeat(np.arange(rows), per), np.repeat(np.arange(rows), per_t)
    sent, sent_t, i, i_t = np.repeat(of_chunk, text.n), np.repeat(of_token, old.n), ends_of(text.n), ends_of(old.n)
    # characters, numbered in the batch; the last number is the end's
    letters = np.unique(np.concatenate([np.unique(point), np.unique(point_t), [ord(kernel.END)]]))
    number = np.zeros(int(letters[-1]) + 1, np.int64)
    number[letters] = np.arange(len(letters))
    a, a_t, m = number[point], number[point_t], len(letters)
    own = _grouped(sent_t, a_t, rows, m)
    y = c.total_chars - np.bincount(of_token, old.n, rows)
    over = np.full(rows, float(c.flat_over_types)) if c.flat_over_types else y
    base = beta * np.divide(1.0, over, out=np.ones(rows), where=over != 0)
    count = known.chars(letters)
    alone = lambda s, x: ((count[x] - own(s, x)) + base[s]) / (y[s] + beta)
    if c.frozen_bigrams:
        own_pairs = None
    else:
        inner = np.flatnonzero(i_t > 1)
        ends = old.first + old.n - 1 if c.end_symbol else np.zeros(0, np.int64)
        ends = ends[old.n > 0] if c.end_symbol else ends
        s = np.concatenate([sent_t[inner], sent_t[ends]])
        own_pairs = _grouped(s, np.concatenate([a_t[inner - 1] * m + a_t[inner], a_t[ends] * m + number[ord(kernel.END)]]), rows, m * m) if len(s) else None
    both = known.pairs(letters[:, None], letters[None, :]).ravel() if m * m <= CELLS else None

    def follows(s: np.ndarray, x: np.ndarray, z: np.ndarray) -> np.ndarray:
        n = both[x * m + z] if both is not None else known.pairs(letters[x], letters[z])
        n = n - own_pairs(s, x * m + z) if own_pairs else n
        return (n + gamma * alone(s, z)) / ((count[x] - own(s, x)) + gamma)

    after, later = np.zeros(len(point)), np.flatnonzero(i > 1)
    after[later] = follows(sent[later], a[later - 1], a[later])
    g = _spelled(alone(sent, a), after, i, max_len)
    if c.end_symbol:
        g *= follows(sent, a, np.full(len(a), number[ord(kernel.END)]))[:, None]
    total = (c.total - per_t + alpha)[sent]
    p = alpha * g / total[:, None]
    at_t, at = known.tokens.find(whole(old))
    mine = _grouped(of_token[at_t], at, rows, max(1, len(known.tokens.token)))
    for j, ends, at in known.tokens.among(text, point, max_len):
        p[ends, j] = ((known.tokens.value[at] - mine(sent[ends], at)) + alpha * g[ends, j]) / total[ends]
    begin = b"|".join(str(x).encode() for x in key)
    keys = [b"%s|%s|%d" % (begin, str(names[s]).encode(), k - 1) for s, k in zip(of_chunk.tolist(), ends_of(per).tolist())]
    last = walk(forward(p, text.first, text.n), text.first, text.n, np.arange(len(text.n)), uniforms(keys))
    ends = np.concatenate([text.first, [text.size]])[np.cumsum(per)]
    return text.tokens(last, ends)


def redrawn(batch: pa.RecordBatch, known: Known, key: tuple, max_len: int) -> pa.RecordBatch:
    """batch (sent_id, chunks, tokens, ...) with new tokens, about CHARS characters at a time."""
    size = pc.list_value_length(batch.column("tokens")).fill_null(0).to_numpy(zero_copy_only=False)
    text = Text(batch.column("tokens").flatten())
    chars = np.concatenate([text.first, [text.size]])[np.cumsum(size)]
    names, out, start = batch.column("sent_id").to_pylist(), [], 0
    while start < len(names):
        stop = max(start + 1, int(np.searchsorted(chars, (chars[start - 1] if start else 0) + CHARS, "right")))
        out.append(draw_sentences(known, batch.column("chunks")[start:stop], batch.column("tokens")[start:stop], names[start:stop], key, max_len))
        start = stop
    at = batch.schema.get_field_index("tokens")
    tokens = pa.concat_arrays([x.cast(batch.schema.field(at).type) for x in out]) if out else batch.column("tokens")
    return batch.set_column(at, batch.schema.field(at), tokens)
