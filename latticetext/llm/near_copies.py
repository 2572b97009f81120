"""What SimHash can't link: near copies by five-word shingles, of which one stays where sets have a Jaccard similarity of 0.8 or more.

At that similarity about 10 of a fingerprint's 64 bits differ, and segments of which one differs in at most one bit would be six
bits long, so SimHash's stage of the pipeline finds such pairs in another way and says so. A text's shingles are hashed to 64 bits;
BANDS times ROWS least hashes make its band keys. Two texts of similarity 0.8 share a key with a probability of
1 - (1 - 0.8 ** ROWS) ** BANDS, which is 0.9993. Texts that share a key are candidates, and whether they are linked is decided on
the exact similarity of their shingle sets.

Links are looked for twice. First each row meets the least row under each of its keys, and of each component one row stays; so a
large group of near copies costs a pair for each of its rows. Those left that share keys, directly or by others, are a neighbourhood.
Its rows are cut into blocks of BLOCK, block meets block once whatever the keys, and similarities are counted there by products of
incidence matrices; what a meeting gives is a forest of links and never its pairs. So no two rows stay that share a key and are linked.

Cases: texts without words stay; a text of fewer words than a shingle is one shingle; of a group the row of the smallest doc_id
stays, an id before none; rows that share an id are judged each by its text, and equal rows stay together; an empty table gives an
empty table.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticetext.llm.common import Stage, dealt, giving_back, in_blocks, meetings, row_key, sides
from latticetext.llm.components import connected_components, roots
from latticetext.llm.simhash import _UPPER, first_row, without_rows

SHINGLE, SIMILAR, BANDS, ROWS, BLOCK, COLUMNS = 5, 0.8, 24, 6, 256, 8192
_RNG = np.random.default_rng(42)
_XOR, _ODD = (_RNG.integers(0, 1 << 32, BANDS * ROWS, np.uint32) for _ in range(2))
_ODD |= np.uint32(1)
_MIX = _RNG.integers(0, 1 << 63, BANDS, np.uint64)


def shingles(text: str | None, k: int = SHINGLE) -> np.ndarray:
    """The different shingles of a text as sorted 64-bit hashes."""
    words = (text or "").encode("utf-8", "surrogatepass").translate(_UPPER).split()
    if not words:
        return np.zeros(0, np.uint64)
    known = {w: xxhash.xxh64_intdigest(w, 42) for w in set(words)}
    h = np.fromiter(map(known.__getitem__, words), np.uint64, len(words))
    k = min(k, len(words))
    n = len(words) - k + 1
    out = np.full(n, k, np.uint64)
    for j in range(k):
        out = (out ^ h[j : j + n]) * np.uint64(0x9E3779B97F4A7C15)
        out ^= out >> np.uint64(32)
    return np.unique(out)


def band_keys(text: str | None) -> np.ndarray:
    """One key for each band; none for a text without words."""
    s = shingles(text)
    if not len(s):
        return np.zeros(0, np.int64)
    s, least = (s >> np.uint64(32)).astype(np.uint32), np.full(BANDS * ROWS, 0xFFFFFFFF, np.uint32)
    for at in range(0, len(s), 4096):  # a long text a block at a time
        v = (s[at : at + 4096, None] ^ _XOR) * _ODD
        v ^= v >> np.uint32(15)
        v *= np.uint32(0x2C1B3C6D)
        least = np.minimum(least, v.min(0))
    keys = _MIX.copy()
    for column in least.reshape(BANDS, ROWS).T.astype(np.uint64):
        keys = (keys ^ column) * np.uint64(0x9E3779B97F4A7C15)
        keys ^= keys >> np.uint64(29)
    return keys.view(np.int64)


def similarity(a: np.ndarray, b: np.ndarray) -> float:
    """Jaccard similarity of two sorted sets."""
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / max(len(a) + len(b) - both, 1)


def _linked(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """The pairs (a, b) whose texts are similar."""

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            near, last, s = [], None, None
            for x, y in zip(f["x"], f["y"]):
                if x is not last and x != last:
                    last, s = x, shingles(x)
                near.append(similarity(s, shingles(y)) >= SIMILAR)
            yield f.loc[near, ["a", "b"]]

    both = pairs.join(texts.toDF("a", "x"), "a").join(texts.toDF("b", "y"), "b").select("a", "b", "x", "y")
    return both.mapInPandas(giving_back(work), "a long, b long")


def _later(links: DataFrame, ids: DataFrame, stage: Stage) -> DataFrame:
    """(row) of all but one row of each component; ids: (row, doc_id)."""
    found = stage.keep(connected_components(links, stage=stage).join(ids, F.col("node") == F.col("row")).select("row", "doc_id", "root"))
    first = found.groupBy("root").agg(first_row().alias("first")).select("root", F.col("first.row").alias("stays"))
    return found.join(first, "root").filter("row <> stays").select("row")


def near_copies(docs: DataFrame) -> DataFrame:
    """(row) of the rows that go, by row_key()."""
    stage = Stage(docs.sparkSession, "near-copies")
    rows = docs.select(row_key(*docs.columns).alias("row"), "doc_id", "text")

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            yield pd.DataFrame({"row": f["row"], "doc_id": f["doc_id"], "keys": [band_keys(t) for t in f["text"]]})

    sketched = stage.keep(rows.mapInPandas(giving_back(work), "row long, doc_id long, keys array<long>").dropDuplicates(["row"]))
    ids, texts = sketched.select("row", "doc_id"), rows.select("row", "text").dropDuplicates(["row"])

    def met(rows: DataFrame) -> DataFrame:
        each = rows.select("row", F.explode("keys").alias("key"))
        many = each.groupBy("key").agg(F.min("row").alias("least"), F.count("*").alias("n")).filter("n > 1")
        return each.join(many, "key")

    tried = stage.keep(met(sketched).filter("row > least").select(F.col("least").alias("a"), F.col("row").alias("b")).distinct())
    gone = stage.keep(_later(_linked(tried, texts), ids, stage))

    rest = met(sketched.join(gone, "row", "left_anti")).filter("row <> least").select(F.col("least").alias("a"), F.col("row").alias("b"))
    near = stage.keep(connected_components(rest, stage=stage))
    sizes = near.groupBy("root").agg(F.ceil(F.count("*") / BLOCK).alias("blocks"))
    members = near.join(sizes, "root").join(texts, F.col("node") == F.col("row")).select(F.col("root").alias("code"), "blocks", "row", "text")
    met_blocks = in_blocks(members, "code", "blocks", F.xxhash64("row")).select("key", "side", "row", "text")
    links = dealt(met_blocks).mapInPandas(giving_back(meetings(_meet)), "a long, b long")
    return gone.union(_later(links, ids, stage))


def _common(sets: list[np.ndarray], others: list[np.ndarray]) -> np.ndarray:
    """How many shingles each of sets shares with each of others, COLUMNS different shingles at a time."""
    both = [*sets, *others]
    _, code = np.unique(np.concatenate(both), return_inverse=True)
    row = np.repeat(np.arange(len(both)), [len(s) for s in both])
    order = np.argsort(code, kind="stable")
    code, row, out = code[order], row[order], np.zeros((len(sets), len(others)), np.float32)
    for first in range(0, int(code[-1]) + 1 if len(code) else 0, COLUMNS):
        at = slice(*np.searchsorted(code, [first, first + COLUMNS]))
        has = np.zeros((len(both), COLUMNS), np.float32)
        has[row[at], code[at] - first] = 1
        out += has[: len(sets)] @ has[len(sets) :].T
    return out


def _meet(g: dict[str, np.ndarray]) -> Iterator[pd.DataFrame]:
    """A forest of the links among the rows of a block, or between two."""
    left, right, alone = sides(g)
    if not len(left) or not len(right):
        return
    x = [shingles(t) for t in g["text"][left]]
    y = x if alone else [shingles(t) for t in g["text"][right]]
    both = _common(x, y)
    whole = np.array([len(s) for s in x])[:, None] + np.array([len(s) for s in y])[None, :] - both
    near = both.astype(np.float64) / np.maximum(whole, 1) >= SIMILAR
    if alone:
        np.fill_diagonal(near, False)
    i, j = np.nonzero(near)
    if len(i):
        nodes, low = roots(g["row"][left[i]], g["row"][right[j]])
        yield pd.DataFrame({"a": nodes[nodes != low], "b": low[nodes != low]})


def without_near_copies(docs: DataFrame) -> DataFrame:
    """The documents less those that near_copies() names."""
    return without_rows(docs, near_copies(docs))
