"""Connected components of a graph whose edges never meet in one place.

Every round (1) hooks each node to the neighbour of least random priority, (2) rewrites the edges by the hooks, dropping
loops and repeats, and (3) shrinks each partition's edges to a spanning forest. Rounds are staged tables. When no
more than `finish_edges` edges are left, which no input size changes, one task joins them up.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticetext.llm.common import Stage


def roots(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The nodes of edges (a, b) and for each the least node that it reaches."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = at[: len(a)], at[len(a) :]
    low = np.arange(len(nodes))
    while len(u):
        x, y = low[u], low[v]
        if (same := x == y).all():
            break
        hi, lo = np.maximum(x, y)[~same], np.minimum(x, y)[~same]
        np.minimum.at(low, hi, lo)
        while True:  # every node jumps to the end of its chain
            further = low[low]
            if (further == low).all():
                break
            low = further
        u, v = u[~same], v[~same]
    return nodes, nodes[low]


def _forest(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for f in frames:
        nodes, low = roots(f["a"].to_numpy(), f["b"].to_numpy())
        out = nodes != low
        yield pd.DataFrame({"a": nodes[out], "b": low[out]})


def _finish(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    whole = [f for f in frames if len(f)]
    if whole:
        f = pd.concat(whole)
        nodes, low = roots(f["a"].to_numpy(), f["b"].to_numpy())
        yield pd.DataFrame({"node": nodes, "root": low})


def connected_components(edges: DataFrame, finish_edges: int = 1_000_000, stage: Stage | None = None) -> DataFrame:
    """(node, root) for each node of edges (a long, b long), root being one node of its component, the same for all.

    No edges: an empty table. Loops and repeated edges change nothing. Null ends are dropped.
    """
    spark = edges.sparkSession
    stage = stage or Stage(spark, "components")
    shrink = lambda e: e.mapInPandas(_forest, "a long, b long")
    # what gives the edges may be Python already: a second worker for each task would double their memory
    now = stage.keep(edges.select("a", "b").filter("a <> b").distinct())
    hooks: list[DataFrame] = []
    while now.limit(finish_edges + 1).count() > finish_edges:
        rank = lambda c: F.struct(F.xxhash64(F.lit(len(hooks)), c).alias("r"), F.col(c).alias("n"))
        both = now.select("a", "b").union(now.select(F.col("b"), F.col("a")))
        hook = stage.keep(both.groupBy("a").agg(F.min(F.least(rank("a"), rank("b"))).alias("m")).select(F.col("a").alias("node"), F.col("m.n").alias("up")))
        hooks.append(hook)
        x, y = hook.toDF("a", "ua"), hook.toDF("b", "ub")
        then = now.join(x, "a").join(y, "b").filter("ua <> ub").select(F.col("ua").alias("a"), F.col("ub").alias("b"))
        last, now = now, stage.keep(shrink(then.repartition(F.col("a"))).distinct())
        stage.drop(last)
    out = now.repartition(1).mapInPandas(_finish, "node long, root long")
    for hook in reversed(hooks):  # what a node hooked to has a root by now, or is one
        up = out.toDF("up", "over")
        out = stage.keep(hook.join(up, "up", "left").select("node", F.coalesce("over", "up").alias("root")))
    return out
