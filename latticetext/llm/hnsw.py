"""Nearest neighbours by a hierarchical navigable small-world graph for each shard, and the merge of what shards find.

A shard's graph is one row: its vectors, and for each layer the neighbours of each node as one flat array of fixed width,
padded with -1. Nodes have a random highest layer; on each layer a node is linked with the nearest others that aren't nearer to
one chosen before, and back. As a shard is bounded, the nearest others of all its nodes are found by blocked products instead of
one walk for each. Copies of a vector are one node that carries its smallest ids, as many as a result can hold, so a vector that
a third of all rows share is one node.

Vectors are routed to cells by their nearest centroid, fitted on a bounded sample (FIT vectors); a cell is cut into shards of
about SHARD nodes by a hash, so a task's memory doesn't grow with the table, nor with a crowded cell. A query walks the shards
of its nearest cells: so many that PROBED of the true neighbours of TRIED sampled queries lie in them, which is measured against
all vectors. Where vectors have no clusters that is most cells, as no routing can tell. Blocks of up to QUERY_BLOCK queries walk
a graph together, so a shard's graph is read once for a block.

Cases: vectors that are null, zero or hold null or non-finite parts take no part as queries or candidates; a query of which
fewer candidates exist gets those; vectors of another length than the query's aren't candidates; repeated rows are candidates
each; equal scores go by vec_id; an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from latticetext.llm.common import Stage
from latticetext.llm.vectors import unit, usable

SHARD, QUERY_BLOCK = 8_192, 512
#: Neighbours of a node on upper layers (twice as many on the lowest), candidates that they are chosen from, and what a search holds.
WIDTH, BUILD, SEARCH = 16, 48, 64
#: Steps of a walk expand so many nodes at once.
STRIDE = 8
#: Sampled vectors for centroids, centroids at most, sampled queries for routing, and the share of neighbours that routing must keep.
FIT, CELLS, TRIED, PROBED = 16_384, 1_024, 256, 0.98


class Graph:
    """x: unit vectors. links[layer]: flat neighbours, nodes x width."""

    def __init__(self, x: np.ndarray, links: list[np.ndarray], entry: int):
        self.x, self.links, self.entry = x.astype(np.float32), links, entry

    @classmethod
    def build(cls, x: np.ndarray, seed: int = 42, width: int = WIDTH, hold: int = BUILD) -> Graph:
        n, x = len(x), x.astype(np.float32)
        level = np.floor(-np.log(1 - np.random.default_rng(seed).random(n)) / np.log(width)).astype(int)
        links = []
        for k in range(level.max() + 1):
            nodes = np.flatnonzero(level >= k)
            out = np.full((n, width * (2 if k == 0 else 1)), -1, np.int32)
            out[nodes] = _layer(x, nodes, out.shape[1], hold)
            links.append(out)
        return cls(x, links, int(np.flatnonzero(level == level.max())[0]))

    def layer(self, q: np.ndarray, start: np.ndarray, k: int, hold: int) -> tuple[np.ndarray, np.ndarray]:
        """Of each query (rows of q), the `hold` nearest nodes that a walk on layer k finds from start (queries x any): nodes and cosines, -1 where none."""
        rows, links, n = np.arange(len(q)), self.links[k], len(self.x)
        seen = np.zeros((len(q), n + 1), bool)  # place -1 stands for no node
        seen[:, -1] = True
        best, near = np.full((len(q), hold), -1), np.full((len(q), hold), -np.inf, np.float32)
        done = np.ones((len(q), hold), bool)
        new = np.sort(start, 1)
        new[:, 1:][new[:, 1:] == new[:, :-1]] = -1
        while len(rows):
            fresh = ~seen[rows[:, None], new]
            seen[rows[:, None], new] = True
            score = np.where(fresh, np.matmul(self.x[new], q[rows][:, :, None])[:, :, 0], -np.inf)
            ids, cos = np.concatenate([best[rows], new], 1), np.concatenate([near[rows], score], 1)
            old = np.concatenate([done[rows], ~fresh], 1)
            top = np.argsort(-cos, 1, kind="stable")[:, :hold]
            best[rows], near[rows], done[rows] = (np.take_along_axis(a, top, 1) for a in (ids, cos, old))
            done[rows] |= near[rows] == -np.inf
            open_ = ~done[rows]
            rows, open_ = rows[open_.any(1)], open_[open_.any(1)]
            if not len(rows):
                break
            order = np.cumsum(open_, 1)
            pick = open_ & (order <= STRIDE)
            done[rows] |= pick
            chosen = np.full((len(rows), STRIDE), -1)
            r, c = np.nonzero(pick)
            chosen[r, order[r, c] - 1] = best[rows][r, c]
            new = np.where((chosen >= 0)[:, :, None], links[chosen], -1).reshape(len(rows), -1)
            new = np.sort(new, 1)
            new[:, 1:][new[:, 1:] == new[:, :-1]] = -1
        best[near == -np.inf] = -1
        return best, near

    def search(self, q: np.ndarray, hold: int) -> np.ndarray:
        """Nodes near each query, -1 where there are no more."""
        q = q.astype(np.float32)
        at = np.full((len(q), 1), self.entry)
        for k in range(len(self.links) - 1, 0, -1):
            at = self.layer(q, at, k, WIDTH)[0]
        return self.layer(q, at, 0, hold)[0]


def _layer(x: np.ndarray, nodes: np.ndarray, most: int, hold: int) -> np.ndarray:
    """Neighbours of the nodes of one layer: of the nearest, those chosen apart from each other, and who has chosen them; -1 beyond."""
    n, hold = len(nodes), min(hold, len(nodes) - 1)
    if hold < 1:
        return np.full((n, most), -1, np.int32)
    mine, forward, near = x[nodes], np.full((n, most // 2), -1), np.full((n, most // 2), -np.inf, np.float32)
    for at in range(0, n, 512):
        block = np.arange(at, min(n, at + 512))
        cos = mine[block] @ mine.T
        cos[np.arange(len(block)), block] = -np.inf
        cand = np.argpartition(-cos, hold - 1, 1)[:, :hold]
        score = np.take_along_axis(cos, cand, 1)
        order = np.argsort(-score, 1, kind="stable")
        cand, score = np.take_along_axis(cand, order, 1), np.take_along_axis(score, order, 1)
        each = mine[cand]
        between = np.matmul(each, each.transpose(0, 2, 1))
        high, taken = np.full(score.shape, -np.inf, np.float32), np.zeros(len(block), int)
        chosen = np.zeros(score.shape, bool)
        for m in range(hold):
            take = (score[:, m] > high[:, m]) & (taken < most // 2)
            chosen[:, m] = take
            taken += take
            high = np.where(take[:, None], np.maximum(high, between[:, m]), high)
        first = np.argsort(~chosen, 1, kind="stable")[:, : most // 2]  # those chosen, then the nearest others
        width = first.shape[1]
        forward[block, :width], near[block, :width] = np.take_along_axis(cand, first, 1), np.take_along_axis(score, first, 1)
    u, v, d = np.repeat(np.arange(n), most // 2), forward.ravel(), near.ravel()
    u, v, d = u[v >= 0], v[v >= 0], d[v >= 0]
    a, b, back, d = np.concatenate([u, v]), np.concatenate([v, u]), np.repeat([0, 1], len(u)), np.concatenate([d, d])
    _, once = np.unique(a * n + b, return_index=True)  # a link that both have chosen is the first's own
    a, b, back, d = a[once], b[once], back[once], d[once]
    order = np.lexsort((-d, back, a))
    a, b = a[order], b[order]
    rank = np.arange(len(a)) - np.searchsorted(a, a)
    out = np.full((n, most), -1, np.int32)
    out[a[rank < most], rank[rank < most]] = nodes[b[rank < most]]
    return out


_GRAPH = "shard long, cell int, dim int, ids array<array<long>>, vectors binary, links array<binary>, widths array<int>, entry int"


def _build(seed: int):
    def work(f: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values("cls", kind="stable")
        raw = np.stack(f["vec"].to_numpy())  # kept as wide as the table has it
        raw = raw if raw.dtype == np.float32 else raw.astype(np.float64)
        g = Graph.build(unit(raw), seed)
        return pd.DataFrame([{
            "shard": f["shard"].iloc[0], "cell": f["cell"].iloc[0], "dim": raw.shape[1], "ids": [list(map(int, i)) for i in f["ids"]], "vectors": raw.tobytes(),
            "links": [k.tobytes() for k in g.links], "widths": [k.shape[1] for k in g.links], "entry": g.entry,
        }])

    return work


def cosines(rows: np.ndarray, q: np.ndarray) -> np.ndarray:
    """In double precision, each row worked out alike wherever it stands."""
    return (rows * q).sum(1) / (np.sqrt((rows * rows).sum(1)) * np.sqrt((q * q).sum()))


def _search(top: int, hold: int):
    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for r in f.itertuples(index=False):
                n = len(r.links[0]) // (4 * r.widths[0])
                raw = np.frombuffer(r.vectors, np.float32 if len(r.vectors) == 4 * n * r.dim else np.float64).reshape(n, r.dim).astype(np.float64)
                g = Graph(unit(raw), [np.frombuffer(b, np.int32).reshape(n, w) for b, w in zip(r.links, r.widths)], r.entry)
                queries, out = np.frombuffer(r.q_vectors, np.float64).reshape(-1, r.dim), []
                for at in range(0, len(queries), 64):
                    part = queries[at : at + 64]
                    for q_id, q, found in zip(r.q_ids[at : at + 64], part, g.search(unit(part), min(hold, n))):
                        found = found[found >= 0]
                        score = cosines(raw[found], q)
                        keep = np.argsort(-score, kind="stable")
                        if len(keep) > top + 1:  # ties with the last stay
                            keep = np.flatnonzero(score >= score[keep[top]])
                        each = sorted((-s, i) for s, j in zip(score[keep].tolist(), found[keep].tolist()) for i in r.ids[j] if i != q_id)[:top]
                        out += [(q_id, i, -s) for s, i in each]
                yield pd.DataFrame(out, columns=["query_id", "vec_id", "score"])

    return work


def _blocks(f: pd.DataFrame) -> pd.DataFrame:
    raw = np.stack(f["embedding"].to_numpy()).astype(np.float64)
    return pd.DataFrame([{"to": f["cell"].iloc[0], "q_dim": raw.shape[1], "q_ids": f["vec_id"].tolist(), "q_vectors": raw.tobytes()}])


class Routing:
    """Centroids for vectors of one length; all others, and all where a shard is enough, are of cell 0. probes: cells that a query visits."""

    def __init__(self, centroids: np.ndarray, probes: int):
        self.centroids, self.probes = centroids, probes

    def cells(self, vectors: list, probes: int) -> list[np.ndarray]:
        """The nearest cells of each vector, nearest first."""
        out = [np.zeros(1, np.int32)] * len(vectors)
        at = [i for i, v in enumerate(vectors) if len(v) == self.centroids.shape[1]] if len(self.centroids) else []
        for k in range(0, len(at), 4096):
            some = at[k : k + 4096]
            near = np.argsort(-(unit(np.stack([vectors[i] for i in some])) @ self.centroids.T), 1, kind="stable")[:, :probes].astype(np.int32)
            for i, cells in zip(some, near):
                out[i] = cells
        return out


def _routed(rows: DataFrame, routing: Routing, vec: str, probes: int) -> DataFrame:
    """rows, one for each of the nearest cells of their vectors."""
    sent = rows.sparkSession.sparkContext.broadcast(routing)  # CELLS centroids at most

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            yield f.assign(cells=sent.value.cells(f[vec].tolist(), probes))

    kind = ", ".join(f"{c.name} {c.dataType.simpleString()}" for c in rows.schema) + ", cells array<int>"
    return rows.mapInPandas(work, kind).withColumn("cell", F.explode("cells")).drop("cells")


def _fitted(nodes: DataFrame, n: int, shard: int, top: int, seed: int) -> Routing:
    """Spherical k-means on sampled nodes; probes by the true neighbours of sampled queries among all nodes."""
    none = Routing(np.zeros((0, 0)), 1)
    if n <= shard:
        return none
    dim = nodes.groupBy(F.size("vec").alias("d")).count().orderBy(F.desc("count"), "d").first()["d"]
    same = nodes.filter(F.size("vec") == dim).select("cls", "vec")
    place = F.pmod(F.xxhash64("cls", F.lit(seed)), F.lit(1 << 40)) / float(1 << 40)
    sample = sorted((r["cls"], r["vec"]) for r in same.filter(place < FIT / n).limit(2 * FIT).collect())
    x = unit(np.array([v for _, v in sample])) if sample else np.zeros((0, dim))
    count = min(CELLS, -(-n // shard), len(x))
    if count < 2:
        return none
    c = x[np.random.default_rng(seed).choice(len(x), count, replace=False)]
    for _ in range(8):
        own = (x @ c.T).argmax(1)
        sums = np.zeros_like(c)
        np.add.at(sums, own, x)
        empty = np.abs(sums).max(1) == 0
        sums[empty] = c[empty]
        c = unit(sums)
    asked = x[:: max(1, len(x) // TRIED)][:TRIED]
    sent = nodes.sparkSession.sparkContext.broadcast((asked, c))

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        q, centres = sent.value
        best, cell = np.full((len(q), top + 1), -np.inf), np.zeros((len(q), top + 1), np.int64)
        for f in frames:
            for at in range(0, len(f), 4096):
                v = unit(np.stack(f["vec"].iloc[at : at + 4096].to_numpy()))
                score, mine = np.concatenate([best, q @ v.T], 1), np.concatenate([cell, np.tile((v @ centres.T).argmax(1), (len(q), 1))], 1)
                first = np.argsort(-score, 1, kind="stable")[:, : top + 1]
                best, cell = np.take_along_axis(score, first, 1), np.take_along_axis(mine, first, 1)
        r, k = np.nonzero(best > -np.inf)
        yield pd.DataFrame({"q": r, "score": best[r, k], "cell": cell[r, k]})

    got = same.select("vec").mapInPandas(work, "q long, score double, cell long")
    nth = F.row_number().over(Window.partitionBy("q").orderBy(F.desc("score"), "cell"))
    true = got.withColumn("nth", nth).filter(F.col("nth").between(2, top + 1)).select("q", "cell").toPandas()  # the first is the query itself
    order = np.argsort(np.argsort(-(asked @ c.T), 1, kind="stable"), 1, kind="stable")
    ranks = np.sort(order[true["q"].to_numpy(), true["cell"].to_numpy()]) if len(true) else np.zeros(1, int)
    return Routing(c, int(ranks[min(len(ranks) - 1, int(np.ceil(PROBED * len(ranks))) - 1)]) + 1)


def build_index(vectors: DataFrame, top: int = 5, seed: int = 42, shard: int = SHARD) -> tuple[DataFrame, Routing]:
    """A row for each shard: its vectors and flat neighbour arrays; and the routing. ids: the smallest top + 1 of each vector's ids."""
    stage = Stage(vectors.sparkSession, "hnsw")
    good = vectors.filter(usable() & F.col("vec_id").isNotNull()).select("vec_id", F.col("embedding").alias("vec"))
    good = good.withColumn("cls", F.xxhash64("vec"))
    nth = F.row_number().over(Window.partitionBy("cls").orderBy("vec_id"))
    least = good.withColumn("nth", nth).filter(F.col("nth") <= top + 1)
    nodes = stage.keep(least.groupBy("cls").agg(F.first("vec").alias("vec"), F.sort_array(F.collect_list("vec_id")).alias("ids")))
    routing = _fitted(nodes, nodes.count(), shard, top, seed)
    placed = _routed(nodes, routing, "vec", 1).withColumn("dim", F.size("vec"))
    if len(routing.centroids):
        placed = stage.keep(placed)
    sizes = placed.groupBy("cell", "dim").agg(F.ceil(F.count("*") / shard).alias("parts"))
    cut = placed.join(F.broadcast(sizes), ["cell", "dim"]) if len(routing.centroids) else placed.withColumn("parts", F.lit(1))
    cut = cut.withColumn("shard", F.xxhash64("cell", "dim", F.pmod(F.xxhash64("cls"), "parts")))
    return cut.groupBy("shard", "dim").applyInPandas(_build(seed), _GRAPH), routing


def nearest(vectors: DataFrame, queries: DataFrame, top: int = 5, hold: int = SEARCH, seed: int = 42, shard: int = SHARD) -> DataFrame:
    """(query_id, rank, vec_id, score): the `top` nearest that are found of each query (vec_id, embedding), itself left out."""
    graphs, routing = build_index(vectors, top, seed, shard)
    index = Stage(vectors.sparkSession, "index").keep(graphs)
    asked = queries.filter(usable() & F.col("vec_id").isNotNull()).select("vec_id", F.col("embedding").cast("array<double>").alias("embedding"))
    sent = _routed(asked, routing, "embedding", routing.probes).withColumn("d", F.size("embedding"))
    blocks = max(1, -(-asked.count() // QUERY_BLOCK))
    packed = sent.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(blocks))).groupBy("cell", "block", "d").applyInPandas(_blocks, "to int, q_dim int, q_ids array<long>, q_vectors binary")
    met = packed.join(index.hint("shuffle_hash"), (index["cell"] == packed["to"]) & (index["dim"] == packed["q_dim"]))
    met = met.select("dim", "ids", "vectors", "links", "widths", "entry", "q_ids", "q_vectors")
    found = met.mapInPandas(_search(top, hold), "query_id long, vec_id long, score double").distinct()
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).filter(F.col("rank") <= top).select("query_id", "rank", "vec_id", "score")
