"""Repeated windows of words, found by doubling their length.

Level one has windows of half the asked length. Not all of them travel: of those inside each whole window only the one of
least hash does, and equal windows choose alike, so nothing is missed. What is met at one place alone is done with. Around
those that repeat, windows of twice the length are the next level's candidates, and so on; the asked length is the last level
that removal needs, as each longer repeated window is made of repeated windows of that length. repeat_lengths() goes on
until no candidates survive.

Documents are dealt to chunks of about CHUNK_BYTES by a hash. A level gives each different window of a chunk once, with a mark
where it stands twice in the chunk, so a passage that a third of all documents hold is a row for each chunk, not for each
document; the level's answer goes back to the chunks. Equality is that of 64 bits for half windows and of 64 others for
whole ones.

Cases: null, empty and short texts have no windows and lose nothing; repeated rows lose all that a window covers; ties of least
hashes take the first; a very long text is a chunk by itself and needs memory in proportion; an empty table gives an empty
table; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import itertools
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticetext.llm.common import row_key

CHUNK_BYTES = 4 << 20
#: Words of more bytes are hashed one by one.
LONG = 1024
_ODD, _ODD_2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)
_KEYS = "key long, chunk long, twice boolean"


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * _ODD_2
    x = (x ^ (x >> np.uint64(29))) * _ODD
    return x ^ (x >> np.uint64(32))


class _Rolling:
    """Hashes of every window of a row of word hashes, from prefix sums modulo 2 ** 64."""

    def __init__(self, h: np.ndarray):
        n = len(h)
        power, back = np.full(n + 1, _ODD), np.full(n + 1, np.uint64(pow(int(_ODD), -1, 1 << 64)))
        power[0] = back[0] = 1
        self.back = np.cumprod(back)
        self.sums = np.concatenate([[np.uint64(0)], np.cumsum(h * np.cumprod(power)[:n])])

    def windows(self, length: int) -> np.ndarray:
        """None for a row shorter than the length. Lengths have different hashes of equal sums."""
        if len(self.sums) <= length:
            return np.zeros(0, np.uint64)
        return _mixed((self.sums[length:] - self.sums[:-length]) * self.back[: len(self.sums) - length] + np.uint64(length))


_WHITE = np.zeros(256, bool)
_WHITE[[*range(9, 14), 32]] = True
#: What of eight bytes belongs to a word that ends after so many.
_FIRST = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)


def _words(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Where the words of raw begin and end; bytes.split() cuts alike."""
    white = np.ones(len(raw) + 2, bool)
    white[1:-1] = _WHITE[np.frombuffer(raw, np.uint8)]
    edges = np.flatnonzero(white[1:] != white[:-1])
    return edges[::2], edges[1::2]


def _hashes(raw: bytes, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64 bits of each word, eight bytes at a time for all words at once; words of up to eight bytes and one length never collide."""
    size = ends - starts
    eight = np.ndarray((len(raw) + 1,), "<u8", raw + bytes(8), strides=(1,))
    h = _mixed(size.astype(np.uint64) * _ODD + _ODD_2)
    on, at = np.flatnonzero(size <= LONG), 0
    while len(on):
        part = eight[starts[on] + at] & _FIRST[np.minimum(size[on] - at, 8)]
        h[on] = _mixed(h[on] ^ part)
        at += 8
        on = on[size[on] > at]
    for k in np.flatnonzero(size > LONG):
        h[k] = xxhash.xxh64_intdigest(raw[starts[k] : ends[k]])
    return h


class _Chunk:
    """The words of a chunk's texts as one row; ends[i]: where the text of word i ends."""

    def __init__(self, texts: list[str | None]):
        self.texts = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
        raw = b"\n".join(self.texts)
        starts, ends = _words(raw)
        after = np.cumsum([len(t) + 1 for t in self.texts])
        upto = np.searchsorted(starts, after)
        self.sizes = np.diff(upto, prepend=0).astype(np.int64)
        self.rolling = _Rolling(_hashes(raw, starts, ends))
        self.ends = np.repeat(upto, self.sizes)

    def starts(self, length: int) -> np.ndarray:
        """Where a window of this length fits into its text."""
        return np.flatnonzero(np.arange(len(self.ends)) + length <= self.ends)

    def anchors(self, window: int, half: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Starts of whole windows, the place of the half window of least hash in each, and the hashes of all half windows."""
        p, halves = self.starts(window), self.rolling.windows(half)
        # the least of 1, 2, 4, ... half windows from each place on, and where it is; of equals the first
        least, at, seen, more = halves, np.arange(len(halves)), 1, window - half + 1
        while seen < more:
            step = min(seen, more - seen)
            less = least[step:] < least[:-step]
            least, at, seen = np.where(less, least[step:], least[:-step]), np.where(less, at[step:], at[:-step]), seen + step
        at = at[p]
        return p, at, halves


def _within(values: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """Which values are among sorted keys."""
    if not len(keys):
        return np.zeros(len(values), bool)
    at = np.minimum(np.searchsorted(keys, values), len(keys) - 1)
    return keys[at] == values


def _said(values: np.ndarray, chunk: int) -> pd.DataFrame:
    """A row for each different value, marked where it stands twice."""
    keys, n = np.unique(values, return_counts=True)
    return pd.DataFrame({"key": keys.view(np.int64), "chunk": np.full(len(keys), chunk), "twice": n > 1})


def _answer(f: pd.DataFrame) -> np.ndarray:
    return np.sort(f["key"].to_numpy(np.int64).view(np.uint64))


def _first_level(window: int) -> Callable:
    half = (window + 1) // 2

    def work(key: tuple, f: pd.DataFrame) -> pd.DataFrame:
        _, at, halves = _Chunk(f["text"].tolist()).anchors(window, half)
        return _said(halves[np.unique(at)], key[0])

    return work


def _candidates(c: _Chunk, window: int, answer: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and hashes of the whole windows around repeated half windows."""
    p, at, halves = c.anchors(window, (window + 1) // 2)
    p = p[_within(halves[at], answer)]
    return p, c.rolling.windows(window)[p]


def _second_level(window: int) -> Callable:
    def work(key: tuple, f: pd.DataFrame, answer: pd.DataFrame) -> pd.DataFrame:
        if not len(f) or not len(answer):
            return pd.DataFrame({"key": np.zeros(0, np.int64), "chunk": np.zeros(0, np.int64), "twice": np.zeros(0, bool)})
        return _said(_candidates(_Chunk(f["text"].tolist()), window, _answer(answer))[1], key[0])

    return work


def _next_level(length: int) -> Callable:
    """Windows of twice the length, both halves of which repeat."""

    def work(key: tuple, f: pd.DataFrame, answer: pd.DataFrame) -> pd.DataFrame:
        c = _Chunk(f["text"].tolist())
        again = np.zeros(len(c.ends) + length, bool)
        p = c.starts(length)
        again[p] = _within(c.rolling.windows(length)[p], _answer(answer))
        p = c.starts(2 * length)
        return _said(c.rolling.windows(2 * length)[p[again[p] & again[p + length]]], key[0])

    return work


def _again(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Rows (chunk, key) of the keys that stand twice, from rows sorted by key; one row waits for the next."""
    held: pd.DataFrame | None = None
    before: int | None = None
    for f in frames:
        f = f if held is None else pd.concat([held, f])
        if len(f) < 2:
            held = f
            continue
        key = f["key"].to_numpy()
        same = key[1:] == key[:-1]
        hit = f["twice"].to_numpy(bool).copy()
        hit[1:] |= same
        hit[:-1] |= same
        hit[0] |= before is not None and key[0] == before
        before = int(key[-2])
        held = f.iloc[-1:].assign(twice=bool(hit[-1]))
        yield f.iloc[:-1].loc[hit[:-1], ["chunk", "key"]]
    if held is not None and len(held):
        yield held.loc[held["twice"].to_numpy(bool), ["chunk", "key"]]


def _answers(said: DataFrame) -> DataFrame:
    return said.repartition("key").sortWithinPartitions("key").mapInPandas(_again, "chunk long, key long")


def _chunked(docs: DataFrame) -> DataFrame:
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    return docs.select("doc_id", "text", F.pmod(row_key("doc_id", "text"), F.lit(1 + size // CHUNK_BYTES)).alias("chunk"))


def _repeated(texts: DataFrame, window: int) -> tuple[DataFrame, DataFrame]:
    """The answers (chunk, key) of both levels: repeated half windows, and repeated whole windows around them."""
    halves = _answers(texts.groupBy("chunk").applyInPandas(_first_level(window), _KEYS))
    whole = texts.groupBy("chunk").cogroup(halves.groupBy("chunk")).applyInPandas(_second_level(window), _KEYS)
    return halves, _answers(whole)


def remove_repeats(docs: DataFrame, window: int = 35, digest: bool = False) -> DataFrame:
    """(doc_id, n_words, n_removed, kept): the words of each text that no repeated window covers, joined by one space.

    digest: kept is the SHA-256 of that text, so that the text isn't sent back.
    """

    def work(key: tuple, f: pd.DataFrame, answer: pd.DataFrame) -> pd.DataFrame:
        c, gone, kept = _Chunk(f["text"].tolist()), [], []
        edge = np.zeros(len(c.ends) + 1, np.int64)
        if len(answer):
            p = c.starts(window)
            p = p[_within(c.rolling.windows(window)[p], _answer(answer))]
            edge[p] += 1  # each start is there once
            edge[p + window] -= 1
        stay = np.cumsum(edge)[:-1] == 0
        at = 0
        for text, n in zip(c.texts, c.sizes.tolist()):
            mine, words = stay[at : at + n], text.split()
            at += n
            gone.append(n - int(mine.sum()))
            left = b" ".join(words if not gone[-1] else itertools.compress(words, mine.tolist()))
            kept.append(hashlib.sha256(left).hexdigest() if digest else left.decode("utf-8", "surrogatepass"))
        return pd.DataFrame({"doc_id": f["doc_id"], "n_words": c.sizes, "n_removed": gone, "kept": kept})

    texts = _chunked(docs)
    whole = _repeated(texts, window)[1]
    return texts.groupBy("chunk").cogroup(whole.groupBy("chunk")).applyInPandas(work, "doc_id long, n_words long, n_removed long, kept string")


def removal_digest(docs: DataFrame, window: int = 35) -> DataFrame:
    """remove_repeats() with the kept text as SHA-256."""
    return remove_repeats(docs, window, digest=True).withColumnRenamed("kept", "kept_sha256")


def repeat_lengths(docs: DataFrame, window: int = 35) -> list[tuple[int, int]]:
    """(length, different windows that repeat) of each level from `window` on, doubled until no candidates survive."""
    texts = _chunked(docs)
    answer, out = _repeated(texts, window)[1], []
    while n := answer.select("key").distinct().count():
        out.append((window, n))
        answer = _answers(texts.groupBy("chunk").cogroup(answer.groupBy("chunk")).applyInPandas(_next_level(window), _KEYS))
        window *= 2
    return out
