"""SimHash near-duplicates: fingerprints, and links found by one-wildcard variants of few segments.

Two fingerprints that differ in at most d bits, cut into d // 2 + 1 segments, agree in one segment but for at most one
bit. So each segment is indexed once for each of its bits with that bit taken out; equal variants meet by an equality
join on the key, and are verified on the whole fingerprint. Buckets hold different fingerprints only (copies count once),
and give out a spanning forest of their links, never their pairs. A bucket of more than BLOCK fingerprints is cut into
blocks, and block meets block, so no task holds it whole.

Cases: null, empty and blank texts have fingerprint zero and link like any other; repeated rows share a class; a null
doc_id stays a row, and is named by the class's smallest id that isn't null; a very long text's bits are counted a block at a
time; an empty table gives an empty table; other columns are ignored. one_of_each() goes by row: rows that share a doc_id are
judged each by its own text, equal rows are one, and an id comes before none.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticetext.llm.common import Stage, at_least_double, dealt, giving_back, in_blocks, meetings, row_key, sides
from latticetext.llm.components import connected_components, roots

BLOCK, STRIP = 4096, 512
_UPPER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))


def fingerprint(text: str | None, shingle: int = 3) -> int:
    """The 64 bits of one text, as a signed integer."""
    words = (text or "").encode("utf-8", "surrogatepass").translate(_UPPER).split()
    if not words:
        return 0
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    n = max(1, len(words) - shingle + 1)
    starts = np.concatenate([[0], ends[: n - 1] + 1]).tolist()
    stops = ends[min(shingle, len(words)) - 1 :].tolist()
    digest = xxhash.xxh64_intdigest
    set_bits = np.zeros(64, np.int64)
    for at in range(0, n, 65536):  # the bits of a very long text are counted a block at a time
        h = np.fromiter((digest(joined[s:e], 42) for s, e in zip(starts[at : at + 65536], stops[at : at + 65536])), np.uint64, min(65536, n - at))
        set_bits += np.unpackbits(h.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    bits = np.packbits(set_bits * 2 > n, bitorder="little")
    return int(bits.view("<i8")[0])


def fingerprints(docs: DataFrame, shingle: int = 3) -> DataFrame:
    """(doc_id, row, fp long) of every row; row is the key of the whole row."""

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            yield pd.DataFrame({"doc_id": f["doc_id"], "row": f["row"], "fp": np.fromiter((fingerprint(t, shingle) for t in f["text"]), np.int64, len(f))})

    return docs.select("doc_id", row_key(*docs.columns).alias("row"), "text").mapInPandas(giving_back(work), "doc_id long, row long, fp long")


def _variants(fp: Column, distance: int) -> Column:
    """One key for each segment and each of its bits, that bit taken out."""
    parts = distance // 2 + 1
    cuts = [64 * i // parts for i in range(parts + 1)]
    keys = []
    for part, (low, high) in enumerate(zip(cuts, cuts[1:])):
        width = high - low
        segment = F.shiftrightunsigned(fp, low).bitwiseAND(F.lit((1 << width) - 1)) if width < 64 else fp
        for bit in range(width):
            mask = ((1 << width) - 1) ^ (1 << bit)
            gone = segment.bitwiseAND(F.lit(mask - (1 << 64) if mask >> 63 else mask))
            keys.append(F.xxhash64(gone, F.lit(part * 64 + bit)) if width > 56 else gone + F.lit((part * 64 + bit) << width))
    return F.array(*keys)


def _linked(fps: np.ndarray, distance: int) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of the links among different fingerprints. Each in turn meets those that none has reached yet."""
    left, a, b = fps.copy(), [], []
    while len(left):
        root, reached, left = left[0], [left[0]], left[1:]
        while reached and len(left):
            near = np.bitwise_count(left ^ reached.pop()) <= distance
            if near.any():
                found, left = left[near], left[~near]
                a.append(found)
                b.append(np.full(len(found), root))
                reached.extend(found)
    return (np.concatenate(a), np.concatenate(b)) if a else (fps[:0], fps[:0])


def _edges(distance: int, block: int):
    """(a, b, crowded): links inside the buckets; of a bucket of more than `block` fingerprints, each with its key instead."""

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        kept: list[pd.DataFrame] = []
        many, crowded = 0, None  # rows kept of the bucket that goes on, and its key once it is too many

        def give(f: pd.DataFrame) -> pd.DataFrame:
            key, fp = f["key"].to_numpy(), f["fp"].to_numpy().astype(np.int64).view(np.uint64)
            cuts = np.flatnonzero(np.diff(key)) + 1
            starts, stops = np.concatenate([[0], cuts]), np.concatenate([cuts, [len(key)]])
            two = stops - starts == 2
            x, y = fp[starts[two]], fp[starts[two] + 1]
            near = np.bitwise_count(x ^ y) <= distance
            a, b = [x[near]], [y[near]]
            for s, e in zip(starts[stops - starts > 2], stops[stops - starts > 2]):
                u, v = _linked(fp[s:e], distance)
                a.append(u)
                b.append(v)
            a, b = np.concatenate(a).view(np.int64), np.concatenate(b).view(np.int64)
            if len(a):
                nodes, low = roots(a, b)
                a, b = nodes[nodes != low], low[nodes != low]
            return pd.DataFrame({"a": a, "b": b, "crowded": False})

        def apart(f: pd.DataFrame) -> pd.DataFrame:
            return pd.DataFrame({"a": f["fp"].to_numpy(), "b": f["key"].to_numpy(), "crowded": True})

        for f in frames:  # a bucket may go on in the next frame
            if not len(f):
                continue
            if crowded is not None:
                more = f["key"] == crowded
                yield apart(f[more])
                f = f[~more]
                if not len(f):
                    continue
                crowded = None
            size = f.groupby("key")["key"].transform("size").to_numpy()
            last = (f["key"] == f["key"].iloc[-1]).to_numpy()
            big = (size > block) & ~last
            if big.any():
                yield apart(f[big])
            whole = ~last & ~big
            if kept and f["key"].iloc[0] != kept[0]["key"].iloc[0]:
                yield give(pd.concat(kept))
                kept, many = [], 0
            if whole.any():
                yield give(pd.concat([*kept, f[whole]]))
                kept, many = [], 0
            kept.append(f[last])
            many += int(last.sum())
            if many > block:
                yield apart(pd.concat(kept))
                crowded, kept, many = f["key"].iloc[-1], [], 0
        if kept:
            yield give(pd.concat(kept))

    return work


def _block_links(distance: int):
    def work(g: dict[str, np.ndarray]) -> Iterator[pd.DataFrame]:
        left, right, alone = sides(g)
        if not len(left) or not len(right):
            return
        fp = g["fp"].astype(np.int64).view(np.uint64)
        x, y, found = fp[left], fp[right], []
        for at in range(0, len(x), STRIP):
            i, j = np.nonzero(np.bitwise_count(x[at : at + STRIP, None] ^ y[None]) <= distance)
            if len(i):
                nodes, low = roots(x[at + i].view(np.int64), y[j].view(np.int64))
                found.append((nodes[nodes != low], low[nodes != low]))
        if found:
            a, b = (np.concatenate(v) for v in zip(*found))
            yield pd.DataFrame({"a": a, "b": b})

    return work


def fingerprint_links(fps: DataFrame, distance: int = 3, block: int = BLOCK) -> DataFrame:
    """Edges (a, b) among the different values of column fp that join up whatever differs in at most `distance` bits."""
    # dealt out by number, which AQE leaves alone: a few small partitions would be left by then, and each row becomes many
    tasks = int(fps.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keyed = fps.select("fp").distinct().repartition(tasks).select("fp", F.explode(_variants(F.col("fp"), distance)).alias("key"))
    found = Stage(fps.sparkSession, "fingerprints").keep(dealt(keyed).mapInPandas(giving_back(_edges(distance, block)), "a long, b long, crowded boolean"))
    links, crowded = found.filter("not crowded").select("a", "b"), found.filter("crowded").select(F.col("a").alias("fp"), F.col("b").alias("code"))
    if not crowded.take(1):
        return links
    sizes = crowded.groupBy("code").agg(F.ceil(F.count("*") / block).alias("blocks"))
    met = in_blocks(crowded.join(sizes, "code"), "code", "blocks", F.xxhash64("fp")).select("key", "side", "fp")
    return links.union(dealt(met).mapInPandas(giving_back(meetings(_block_links(distance))), "a long, b long"))


def _rooted(rows: DataFrame, distance: int, finish_edges: int, stage: Stage, first) -> DataFrame:
    """(fp, first, root) of each different fingerprint of rows; first: an aggregate of the rows that have it."""
    least = stage.keep(rows.groupBy("fp").agg(first.alias("first")))
    found = connected_components(fingerprint_links(least, distance), finish_edges, stage)
    return stage.keep(least.join(found.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "first", F.coalesce("root", "fp").alias("root")))


def simhash_classes(docs: DataFrame, shingle: int = 3, distance: int = 3, finish_edges: int = 1_000_000) -> DataFrame:
    """(doc_id, fingerprint, component_id): each row's class is named by the smallest doc_id that links reach."""
    stage = Stage(docs.sparkSession, "simhash")
    rows = stage.keep(fingerprints(docs.select("doc_id", "text"), shingle).select("doc_id", "fp"))
    named = _rooted(rows, distance, finish_edges, stage, F.min("doc_id"))
    by_root = named.groupBy("root").agg(F.min("first").alias("component_id"))
    by_fp = named.join(by_root, "root").select("fp", "component_id")
    return rows.join(by_fp, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def without_rows(docs: DataFrame, gone: DataFrame) -> DataFrame:
    """docs less the rows whose row_key() is in gone (row)."""
    names = docs.columns
    left = docs.select(F.struct(*[F.col(f"`{c}`") for c in names]).alias("whole"), row_key(*names).alias("row"))
    return left.join(gone.select("row"), "row", "left_anti").select(*[F.col("whole").getField(c).alias(c) for c in names])


def first_row() -> Column:
    """An aggregate of (doc_id, row): the smallest id before none, then the row's key."""
    return F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row"))


def one_of_each(docs: DataFrame, shingle: int = 3, distance: int = 3, finish_edges: int = 1_000_000) -> DataFrame:
    """The documents less all but one row of each class: that of the smallest doc_id."""
    stage = Stage(docs.sparkSession, "simhash-one")
    rows = stage.keep(fingerprints(docs, shingle))
    named = _rooted(rows, distance, finish_edges, stage, first_row())
    by_fp = named.join(named.groupBy("root").agg(F.min("first").alias("stays")), "root").select("fp", F.col("stays.row").alias("stays"))
    gone = stage.keep(rows.join(by_fp, "fp").filter("row <> stays").select("row").distinct())
    kept = without_rows(docs, gone)
    return kept.dropDuplicates() if at_least_double(rows, "row") else kept
