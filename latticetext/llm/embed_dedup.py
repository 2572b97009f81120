"""Near-duplicate vectors by random hyperplanes: signs in several tables, exact cosines, connected components.

A table's bucket holds the vectors on the same sides of its planes. Bits grow with the logarithm of the rows, so that a
bucket holds about FILL unrelated vectors at any size, and tables with them, so that a pair just at the threshold is missed by
all of them in at most MISS of the cases. What travels to the buckets is a vector's class and its sketch: the signs of all
tables, packed. A bucket's rows that have a partner within SURE standard deviations of the bits expected at the threshold, and
share no earlier table with it, go on with their vectors, and exact cosines decide. So unrelated vectors never travel.

Buckets are cut into blocks of BLOCK vectors and block meets block, so a bucket that holds a third of all rows is many tasks of
bounded memory; what a block pair gives is a count for each vector and a spanning forest, never its pairs. A pair that shares
several buckets counts in the first of them. Copies of a vector are one row.

Cases: vectors that are null, zero or hold null or non-finite parts link with nothing and are kept; vectors of different
length never link; repeated rows link with each other; null ids stay rows, without a part in naming a class; an empty table
gives an empty table; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticetext.llm.common import Stage, dealt, in_blocks, meetings, sides
from latticetext.llm.components import connected_components, roots
from latticetext.llm.vectors import unit, usable

FILL, MISS, BLOCK, SURE = 192, 0.001, 4096, 6.0
#: Rows that are compared with a block at once.
STRIP = 512


def tables_and_bits(rows: int, threshold: float) -> tuple[int, int]:
    bits = min(40, max(8, math.ceil(math.log2(max(rows, 1) / FILL))))
    same = (1 - math.acos(min(1.0, max(-1.0, threshold))) / math.pi) ** bits
    return (1 if same >= 1 else math.ceil(math.log(MISS) / math.log(1 - same))), bits


def most_apart(bits: int, threshold: float) -> int:
    """Bits that a pair at the threshold differs in, with SURE standard deviations to spare."""
    p = math.acos(min(1.0, max(-1.0, threshold))) / math.pi
    return math.ceil(bits * p + SURE * math.sqrt(bits * p * (1 - p)))


def _sketches(tables: int, bits: int, seed: int):
    """Rows (cls, dim, sketch): the sides of all planes, table by table, packed into 64-bit words."""

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        planes: dict[int, np.ndarray] = {}
        for f in frames:
            f = f.assign(dim=f["vec"].map(len))
            for dim, g in f.groupby("dim"):
                if dim not in planes:
                    planes[dim] = np.random.default_rng([seed, dim]).standard_normal((dim, tables * bits))
                for at in range(0, len(g), 2048):
                    part = g.iloc[at : at + 2048]
                    sides = unit(np.stack(part["vec"].to_numpy())) @ planes[dim] > 0
                    packed = np.packbits(np.pad(sides, ((0, 0), (0, -sides.shape[1] % 64))), axis=1, bitorder="little").view("<i8")
                    yield pd.DataFrame({"cls": part["cls"].to_numpy(), "dim": part["dim"].to_numpy(), "sketch": list(packed)})

    return work


def _code(sketch: Column, table: Column, bits: int) -> Column:
    """The bucket of a table, from the bits of the sketch that belong to it."""
    first = table * bits
    word, at = (F.floor(first / 64) + 1).cast("int"), F.pmod(first, F.lit(64)).cast("int")
    low = F.call_function("shiftrightunsigned", F.element_at(sketch, word), at)
    rest = F.when(at + bits > 64, F.call_function("shiftleft", F.element_at(sketch, F.least(word + 1, F.size(sketch))), F.when(at == 0, F.lit(0)).otherwise(F.lit(64) - at))).otherwise(F.lit(0).cast("long"))
    return low.bitwiseOR(rest).bitwiseAND(F.lit((1 << bits) - 1))


def _first_shared(x: np.ndarray, y: np.ndarray, table: int, bits: int) -> np.ndarray:
    """Of pairs of sketches, which share no earlier table. x and y: rows of words, pair by pair."""
    apart = np.unpackbits(np.ascontiguousarray(x ^ y).view(np.uint8), axis=1, count=table * bits, bitorder="little").reshape(len(x), table, bits)
    return apart.any(2).all(1) if table else np.ones(len(x), bool)


def _pairs(x: np.ndarray, y: np.ndarray, near, sx: np.ndarray, sy: np.ndarray, table: int, bits: int, alone: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs of two blocks that near(strip of x, y) finds and that meet in no earlier table, a strip of x at a time."""
    for at in range(0, len(x), STRIP):
        hit = near(x[at : at + STRIP], y)
        if alone:
            hit[np.arange(len(hit)), np.arange(at, at + len(hit))] = False
        r, c = np.nonzero(hit)
        for k in range(0, len(r), 1 << 18):
            i, j = r[k : k + (1 << 18)] + at, c[k : k + (1 << 18)]
            first = _first_shared(sx[i], sy[j], table, bits)
            yield i[first], j[first]


def _apart(most: int):
    def near(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        n = np.zeros((len(x), len(y)), np.uint16)
        for w in range(x.shape[1]):
            n += np.bitwise_count(x[:, w, None] ^ y[None, :, w])
        return n <= most

    return near


def _survivors(bits: int, most: int):
    """(key, t, side, cls) of the rows that may have a link in this meeting."""

    def work(g: dict[str, np.ndarray]) -> Iterator[pd.DataFrame]:
        left, right, alone = sides(g)
        if not len(left) or not len(right):
            return
        words = np.stack(g["sketch"]).view(np.uint64)
        x, y = words[left], words[right]
        some = np.zeros(len(words), bool)
        for i, j in _pairs(x, y, _apart(most), x, y, int(g["t"][0]), bits, alone):
            some[left[i]] = some[right[j]] = True
        if some.any():
            yield pd.DataFrame({k: g[k][some] for k in ("key", "t", "side", "cls")})

    return work


def _links(bits: int, threshold: float):
    """(cls, links, other): how many vectors each links with here, and a forest of the links."""

    def work(g: dict[str, np.ndarray]) -> Iterator[pd.DataFrame]:
        left, right, alone = sides(g)
        if not len(left) or not len(right) or len(g["vec"][left[0]]) != len(g["vec"][right[0]]):
            return
        words, unit_ = np.stack(g["sketch"]).view(np.uint64), unit(np.stack(g["vec"]))
        x, y, many, ids = unit_[left], unit_[right], g["many"], g["cls"]
        links = np.zeros(len(ids), np.int64)
        edges: list[tuple[np.ndarray, np.ndarray]] = []
        for i, j in _pairs(x, y, lambda a, b: a @ b.T >= threshold, words[left], words[right], int(g["t"][0]), bits, alone):
            links += np.bincount(left[i], many[right[j]], len(ids)).astype(np.int64)
            if not alone:
                links += np.bincount(right[j], many[left[i]], len(ids)).astype(np.int64)
            if len(i):
                nodes, low = roots(ids[left[i]], ids[right[j]])
                edges.append((nodes[nodes != low], low[nodes != low]))
        some = links > 0
        if some.any():
            a, b = (np.concatenate(x) for x in zip(*edges))
            yield pd.DataFrame({"cls": np.concatenate([ids[some], a]), "links": np.concatenate([links[some], np.zeros(len(a), np.int64)]), "other": np.concatenate([ids[some], b])})

    return work


def embedding_classes(vectors: DataFrame, threshold: float = 0.95, seed: int = 42, block: int = BLOCK, finish_edges: int = 1_000_000) -> DataFrame:
    """(vec_id, n_links, component_id, kept) of every row of vectors (vec_id, embedding)."""
    stage = Stage(vectors.sparkSession, "vectors")
    rows = vectors.select("vec_id", "embedding", usable().alias("ok"))
    rows = rows.withColumn("cls", F.when(F.col("ok"), F.xxhash64("embedding")))
    ids = rows.select("vec_id", "cls")
    known = rows.filter("ok").groupBy("cls").agg(F.first("embedding").alias("vec"), F.count("*").alias("many"), F.min("vec_id").alias("least"))
    classes = stage.keep(known)
    tables, bits = tables_and_bits(classes.count(), threshold)
    sketched = stage.keep(classes.select("cls", "vec").mapInPandas(_sketches(tables, bits, seed), "cls long, dim int, sketch array<long>"))
    each = sketched.withColumn("t", F.explode(F.sequence(F.lit(0), F.lit(tables - 1)))).withColumn("code", F.xxhash64("dim", "t", _code(F.col("sketch"), F.col("t"), bits)))
    full = each.groupBy("code").agg(F.count("*").alias("n")).filter("n > 1")
    crowded = full.filter(F.col("n") > block).withColumn("blocks", F.ceil(F.col("n") / block).cast("int"))
    some = stage.keep(crowded.select("code", "blocks"))
    placed = each.join(some, "code", "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    met = in_blocks(placed, "code", "blocks", F.xxhash64("cls", "t")).select("key", F.col("t").cast("short").alias("t"), "side", "cls", "sketch")
    alive = stage.keep(dealt(met).mapInPandas(meetings(_survivors(bits, most_apart(tables * bits, threshold))), "key long, t short, side byte, cls long"))
    full_rows = alive.join(sketched.select("cls", "sketch").join(classes.select("cls", "vec", "many"), "cls"), "cls")
    found = stage.keep(dealt(full_rows).mapInPandas(meetings(_links(bits, threshold)), "cls long, links long, other long"))
    links = found.groupBy("cls").agg(F.sum("links").alias("links"))
    rooted = connected_components(found.filter("cls <> other").select(F.col("cls").alias("a"), F.col("other").alias("b")), finish_edges, stage)
    named = classes.select("cls", "many", "least").join(rooted.withColumnRenamed("node", "cls"), "cls", "left").join(links, "cls", "left")
    named = stage.keep(named.select("cls", "least", F.coalesce("root", "cls").alias("root"), (F.col("many") - 1 + F.coalesce("links", F.lit(0))).alias("n_links")))
    by_class = named.join(named.groupBy("root").agg(F.min("least").alias("component")), "root").select("cls", "n_links", "component")
    out = ids.join(by_class, "cls", "left")
    component = F.coalesce("component", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(component == F.col("vec_id"), F.lit(True)).alias("kept"))
