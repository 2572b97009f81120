"""SentencePiece encoding and decoding for merge-type vocabularies.

A text is a row of characters in which the best-scored pair of neighbours that makes a piece is joined, the leftmost of
equals first, until no pair does. The pairs wait in an agenda ordered by score and place. No piece holds a blank mark after
another character, so nothing joins across the start of a blank-led word, and each different word is worked out once and
remembered. Every word met for the first time is compared, an Arrow batch at a time, with the sentencepiece library;
should one differ, the library's ids stand and are counted in n_mended.

Cases: null and empty texts encode to the begin and end ids alone and decode to the empty text; a very long text, or a very
long word, needs memory in proportion to itself only; repeated rows give equal rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from heapq import heapify, heappop, heappush
from itertools import chain

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticetext.llm.common import giving_back

BLANK = "▁"
#: Different words that a task remembers before it forgets them all, about 320 bytes each; a long word is never kept.
REMEMBER, LONGEST = 600_000, 64
#: Characters up to which a word's agenda is a plain row.
SHORT, _NONE = 40, float("-inf")
_WORDS = re.compile(f"{BLANK}+[^{BLANK}]*")


class _Known(dict[str, tuple[int, ...]]):
    """The ids of words, worked out when first asked for. new: words since it was last emptied; mended: what the library gave."""

    def __init__(self, codec: PieceCodec):
        super().__init__()
        self.codec, self.new, self.mended = codec, [], {}

    def __missing__(self, word: str) -> tuple[int, ...]:
        ids = self.mended.get(word) or tuple(self.codec.word(BLANK + word))
        self.new.append(word)
        if len(word) <= LONGEST:
            self[word] = ids
        return ids


class PieceCodec:
    """Encodes and decodes with the pieces of a model file of the sentencepiece library."""

    def __init__(self, model_file: str):
        import sentencepiece

        self.library = lib = sentencepiece.SentencePieceProcessor(model_file=model_file)
        size = lib.get_piece_size()
        self.pieces = [lib.id_to_piece(i) for i in range(size)]
        odd = [lib.is_control(i) or lib.is_unknown(i) or lib.is_unused(i) or lib.is_byte(i) for i in range(size)]
        self.score = {p: lib.get_score(i) for i, p in enumerate(self.pieces) if not odd[i]}
        self.id = {p: i for i, p in enumerate(self.pieces) if not odd[i]}
        self.bytes = {int(p[3:5], 16): i for i, p in enumerate(self.pieces) if lib.is_byte(i)}
        self.byte_of = {i: b for b, i in self.bytes.items()}
        self.control = {i for i in range(size) if lib.is_control(i)}
        self.begin, self.end, self.unknown = lib.bos_id(), lib.eos_id(), lib.unk_id()
        if any(BLANK in p.lstrip(BLANK) for p in self.id):
            raise ValueError("a piece holds a blank mark after another character: words can't be worked out apart")
        self.known, self.remember = _Known(self), REMEMBER

    def word(self, word: str) -> list[int]:
        """The ids of one word by the agenda."""
        return self._ids(self._short(word) if len(word) <= SHORT else self._long(word))

    def _short(self, word: str) -> list[str]:
        """The agenda of a short word is the row of its pairs' scores; the first place of the largest comes next."""
        part, get = list(word), self.score.get
        waiting = [get(a + b, _NONE) for a, b in zip(part, part[1:])]
        while waiting and (top := max(waiting)) > _NONE:
            i = waiting.index(top)
            part[i] += part.pop(i + 1)
            waiting.pop(i)
            if i:
                waiting[i - 1] = get(part[i - 1] + part[i], _NONE)
            if i < len(waiting):
                waiting[i] = get(part[i] + part[i + 1], _NONE)
        return part

    def _long(self, word: str) -> list[str]:
        """The agenda of a long word is a heap, its pieces a linked list over the places of its characters."""
        score, n = self.score, len(word)
        part: list[str] = list(word)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        agenda = [(-s, i, 2) for i in range(n - 1) if (s := score.get(word[i : i + 2])) is not None]
        heapify(agenda)
        while agenda:
            _, i, length = heappop(agenda)
            j = after[i]
            if not part[i] or j >= n or len(part[i]) + len(part[j]) != length:
                continue  # one of the two has been joined to another since
            part[i] += part[j]
            part[j] = ""
            k = after[i] = after[j]
            if k < n:
                before[k] = i
                if (s := score.get(part[i] + part[k])) is not None:
                    heappush(agenda, (-s, i, len(part[i]) + len(part[k])))
            if (h := before[i]) >= 0 and (s := score.get(part[h] + part[i])) is not None:
                heappush(agenda, (-s, h, len(part[h]) + len(part[i])))
        return part

    def _ids(self, part: list[str]) -> list[int]:
        ids: list[int] = []
        for p in filter(None, part):
            if (at := self.id.get(p)) is not None:
                ids.append(at)
            elif self.bytes:
                ids.extend(self.bytes[b] for b in p.encode())
            else:
                ids.append(self.unknown)
        return ids

    def _words(self, text: str | None) -> list[str]:
        """The blank-led words of a text, each without its first blank mark."""
        if not text:
            return []
        if "  " in text or BLANK in text or text[0] == " ":
            return [w[1:] for w in _WORDS.findall(BLANK + text.replace(" ", BLANK))]
        return text.split(" ")

    def encode(self, texts: list[str | None], check: bool = True) -> tuple[list[list[int]], list[int]]:
        """The ids of each text without begin and end, and how many of its words the library had to mend."""
        known = self.known
        if len(known) > self.remember:
            known.clear()
        known.new.clear()
        cut = [self._words(t) for t in texts]
        spell = lambda words: list(chain.from_iterable(map(known.__getitem__, words)))
        out = [spell(words) for words in cut]
        if check and (new := list(dict.fromkeys(known.new))):
            # the library puts a blank before whatever it is given, but for nothing at all
            right = self.library.encode([w.replace(BLANK, " ") for w in new], num_threads=1)
            wrong = {w: tuple(ids) for w, ids in zip(new, right) if w and tuple(ids) != tuple(self.word(BLANK + w) if len(w) > LONGEST else known[w])}
            if wrong:
                known.mended.update(wrong)
                known.update(wrong)
                out = [spell(words) for words in cut]
        return out, [sum(w in known.mended for w in words) if known.mended else 0 for words in cut]

    def decode(self, ids: list[int]) -> str:
        """The text of ids: bytes that don't make a character turn into U+FFFD each, control ids into nothing."""
        out: list[str] = []
        held = bytearray()

        def flush() -> None:
            at = 0
            while at < len(held):
                for n in (1, 2, 3, 4):
                    try:
                        out.append(held[at : at + n].decode())
                        at += n
                        break
                    except UnicodeDecodeError:
                        continue
                else:
                    out.append("�")
                    at += 1
            held.clear()

        for i in ids:
            if i in self.byte_of:
                held.append(self.byte_of[i])
                continue
            flush()
            if i not in self.control:
                out.append(" ⁇ " if i == self.unknown else self.pieces[i])
        flush()
        text = "".join(out)
        return (text[1:] if text.startswith(BLANK) else text).replace(BLANK, " ")


_codecs: dict[str, PieceCodec] = {}


def codec(model_file: str) -> PieceCodec:
    """One for each worker and model."""
    if model_file not in _codecs:
        _codecs[model_file] = PieceCodec(model_file)
    return _codecs[model_file]


def encode_documents(docs: DataFrame, model_file: str, check: bool = True, with_ids: bool = True, with_text: bool = True, remember: int = REMEMBER) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256, n_mended, with_ids: ids, with_text: decoded) of every row."""

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = codec(model_file)
        own.remember = remember
        try:
            for f in frames:
                for at in range(0, len(f), 256):
                    part = f.iloc[at : at + 256]
                    coded, mended = own.encode(part["text"].tolist(), check)
                    rows = [[own.begin, *ids, own.end] for ids in coded]
                    decoded = own.library.decode(rows)
                    packed = [np.asarray(r, "<i4") for r in rows]  # the same bytes as without sign
                    out = {
                        "doc_id": part["doc_id"].to_numpy(), "n_tokens": [len(r) for r in rows], "ids_sha256": [hashlib.sha256(r.tobytes()).hexdigest() for r in packed],
                        "decoded_sha256": [hashlib.sha256(t.encode()).hexdigest() for t in decoded], "n_mended": mended,
                    }
                    yield pd.DataFrame(out | ({"ids": packed} if with_ids else {}) | ({"decoded": decoded} if with_text else {}))
        finally:
            own.known.clear()  # an executor keeps several idle workers; none of them keeps a task's words

    kind = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, n_mended long"
    return docs.select("doc_id", F.col("text")).mapInPandas(giving_back(work), kind + (", ids array<int>" if with_ids else "") + (", decoded string" if with_text else ""))
