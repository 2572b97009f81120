"""The same lattice in numpy, for what runs in Arrow batches: epochs of draws with a sentence's own counts taken out."""

from __future__ import annotations

import math
from collections import Counter
from dataclasses import dataclass, field

import numpy as np

from latticetext.config import SmoothingPriors
from latticetext.functions.keyed import uniform

END = "\x03"


@dataclass
class Counts:
    """A model's counts in a worker. They are sent by broadcast while rules.choose_lookup() says that they fit."""

    priors: SmoothingPriors
    tokens: Counter = field(default_factory=Counter)
    chars: Counter = field(default_factory=Counter)
    bigrams: Counter = field(default_factory=Counter)
    total: int = 0
    total_chars: int = 0
    flat_over_types: int = 0  # types + 1 where that is the base, else 0
    end_symbol: bool = False  # does a token's end count as a character after its last?
    frozen_bigrams: bool = False  # do bigrams stay as they are when tokens come and go?

    def add(self, tokens: list[str], sign: int = 1) -> None:
        for t in tokens:
            self.tokens[t] += sign
            for c in t:
                self.chars[c] += sign
            if not self.frozen_bigrams:
                for b in zip(t, t[1:] + END if self.end_symbol else t[1:]):
                    self.bigrams[b] += sign
            self.total_chars += sign * len(t)
        self.total += sign * len(tokens)

    @classmethod
    def of(cls, tokens: list[str], like: Counts) -> Counts:
        """The counts of one sentence, with the options of like; counted at once."""
        own = cls(like.priors, Counter(tokens), Counter("".join(tokens)), total=len(tokens), end_symbol=like.end_symbol, frozen_bigrams=like.frozen_bigrams)
        own.total_chars = sum(own.chars.values())
        if not own.frozen_bigrams:
            for t in tokens:
                if len(t) > 1 or own.end_symbol:
                    own.bigrams.update(zip(t, t[1:] + END if own.end_symbol else t[1:]))
        return own

    def longest(self) -> int:
        """Characters of the longest token; a longer span has no count of its own."""
        return max(map(len, self.tokens), default=0)

    def prob(self, token: str, own: Counts | None = None) -> float:
        """own: counts to leave out."""
        o = own or _NONE
        y, beta, gamma = self.total_chars - o.total_chars, self.priors.beta, self.priors.gamma
        over = self.flat_over_types or y
        flat = 1.0 / over if over else 1.0
        g, before = 1.0, None
        for c in token + END if self.end_symbol else token:
            n = self.chars.get(c, 0) - o.chars.get(c, 0)
            u = (n + beta * flat) / (y + beta)
            if before is not None:
                pair = self.bigrams.get((before, c), 0) - o.bigrams.get((before, c), 0)
                u = (pair + gamma * u) / (self.chars.get(before, 0) - o.chars.get(before, 0) + gamma)
            g *= u
            before = c
        return (self.tokens.get(token, 0) - o.tokens.get(token, 0) + self.priors.alpha * g) / (self.total - o.total + self.priors.alpha)


_NONE = Counts(SmoothingPriors())


def span_probs(chunk: str, prob, max_len: int) -> list[list[float]]:
    """p[i - 1][j - 1] of the span that ends at i with j characters."""
    return [[prob(chunk[i - j : i]) for j in range(1, min(i, max_len) + 1)] for i in range(1, len(chunk) + 1)]


class Spans:
    """span_probs() of the chunks of one sentence, its own counts left out: prob() of each span, number for number, but a span's spelling
    is that of the span one character shorter times one share, and the shares of a sentence's characters are worked out once.

    longest: of the tokens that have a count, see Counts.longest(); longer spans are not looked up.
    """

    def __init__(self, counts: Counts, own: Counts | None = None, longest: int | None = None):
        self.counts, self.own = counts, own or _NONE
        self.longest = counts.longest() if longest is None else longest
        y = counts.total_chars - self.own.total_chars
        over = counts.flat_over_types or y
        self.base, self.y = counts.priors.beta * (1.0 / over if over else 1.0), y + counts.priors.beta
        self.single: dict[str, float] = {}
        self.after: dict[tuple[str, str], float] = {}

    def alone(self, c: str) -> float:
        u = self.single.get(c)
        if u is None:
            u = self.single[c] = (self.counts.chars.get(c, 0) - self.own.chars.get(c, 0) + self.base) / self.y
        return u

    def follows(self, before: str, c: str) -> float:
        u = self.after.get((before, c))
        if u is None:
            k, o, gamma = self.counts, self.own, self.counts.priors.gamma
            pair = k.bigrams.get((before, c), 0) - o.bigrams.get((before, c), 0)
            u = self.after[before, c] = (pair + gamma * self.alone(c)) / (k.chars.get(before, 0) - o.chars.get(before, 0) + gamma)
        return u

    def probs(self, chunk: str, max_len: int) -> list[list[float]]:
        tokens, mine = self.counts.tokens.get, self.own.tokens.get
        alpha, total = self.counts.priors.alpha, self.counts.total - self.own.total + self.counts.priors.alpha
        end, longest, out, g, before = self.counts.end_symbol, self.longest, [], [], None
        for i, c in enumerate(chunk, 1):
            if before is not None:
                share = self.follows(before, c)
                g = [x * share for x in g[: max_len - 1]]
            g = [self.alone(c), *g]
            spelled = [x * self.follows(c, END) for x in g] if end else g
            row = [alpha * x / total for x in spelled]
            for j in range(1, min(len(row), longest) + 1):
                t = chunk[i - j : i]
                n = tokens(t)
                if n:
                    row[j - 1] = (n - mine(t, 0) + alpha * spelled[j - 1]) / total
            out.append(row)
            before = c
        return out


def forward(p: list[list[float]]) -> tuple[list[float], float]:
    """The logarithms of the prefix masses, and of the whole weight. A prefix that nothing reaches takes part with a mass of 0."""
    exp, log = math.exp, math.log
    shift, void = [0.0], False
    reached = [True]
    for i, row in enumerate(p, 1):
        last = shift[-len(row) :][::-1]
        top, s = max(last), 0.0
        if void:
            for w, x, r in zip(row, last, reached[-len(row) :][::-1]):
                if r:
                    s += w * exp(x - top)
        else:
            for w, x in zip(row, last):
                s += w * exp(x - top)
        if s > 0:
            shift.append(top + log(s))
            reached.append(True)
        else:
            shift.append(top)
            reached.append(False)
            void = True
    return shift, shift[-1]


def sample(chunk: str, p: list[list[float]], key: tuple) -> list[str]:
    """A draw from the tail with the uniforms of sample_cut(); key: seed, epoch and the row's key."""
    shift, _ = forward(p)
    out, i = [], len(chunk)
    while i:
        top = max(shift[i - j] for j in range(1, len(p[i - 1]) + 1))
        w = [x * math.exp(shift[i - j] - top) for j, x in enumerate(p[i - 1], 1)]
        goal, t, j = uniform(*key, i) * sum(w), 0.0, len(w)
        for k, x in enumerate(w, 1):
            t += x
            if t > goal:
                j = k
                break
        out.append(chunk[i - j : i])
        i -= j
    return out[::-1]


def best(chunk: str, p: list[list[float]]) -> list[str]:
    """The heaviest cut, on logarithms; of equals the longer last token."""
    score, last = [0.0], []
    for i, row in enumerate(p, 1):
        s, j = max((score[i - j] + (math.log(w) if w > 0 else -math.inf), j) for j, w in enumerate(row, 1))
        score.append(s)
        last.append(j)
    out, i = [], len(chunk)
    while i:
        out.append(chunk[i - last[i - 1] : i])
        i -= last[i - 1]
    return out[::-1]
