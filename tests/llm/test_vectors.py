"""Operators on vectors against brute force."""

from __future__ import annotations

import numpy as np
import pytest

from latticetext.llm import embed_dedup, hnsw

KIND = "vec_id long, embedding array<float>, label int, links int, cls string"


@pytest.fixture(scope="module")
def rows():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(300, 16)).astype(np.float32)
    x[50:90] = x[0] + rng.normal(size=(40, 16)) * 0.12  # a cloud around the threshold
    x[100:140] = x[1]  # copies
    x[140:150] = x[2] * np.arange(1, 11)[:, None]  # one direction
    out = [(i, v.tolist(), 0, 1, "x") for i, v in enumerate(x)]
    bad = [None, [0.0] * 16, [float("nan")] + [1.0] * 15, [None] + [1.0] * 15, [float("inf")] * 16, [], [1.0, 2.0]]
    return out + [(300 + i, v, 0, 1, "x") for i, v in enumerate(bad)] + [(350, x[3].tolist(), 0, 1, "x"), (3, x[3].tolist(), 0, 1, "x")]


def usable(v):
    return v is not None and len(v) > 0 and all(e is not None and np.isfinite(e) for e in v) and any(v)


def plain(rows, t):
    good = [k for k, r in enumerate(rows) if usable(r[1])]
    up = list(range(len(rows)))

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    n = [0] * len(rows)
    for a in good:
        for b in good:
            x, y = np.array(rows[a][1], float), np.array(rows[b][1], float)
            if a != b and len(x) == len(y) and x @ y / np.sqrt(x @ x) / np.sqrt(y @ y) >= t:
                n[a] += 1
                up[top(a)] = top(b)
    least = {}
    for i, r in enumerate(rows):
        least[top(i)] = min(least.get(top(i), r[0]), r[0])
    return sorted((r[0], n[i], least[top(i)], r[0] == least[top(i)]) for i, r in enumerate(rows))


@pytest.mark.parametrize("block,finish", [(2048, 1_000_000), (7, 2)])
def test_links_and_classes(spark, rows, block, finish):
    df = spark.createDataFrame(rows, KIND)
    got = sorted(tuple(r) for r in embed_dedup.embedding_classes(df, block=block, finish_edges=finish).collect())
    assert got == plain(rows, 0.95)


def test_tables_keep_what_is_missed_in_bounds():
    for n in (10, 10**5, 10**9):
        tables, bits = embed_dedup.tables_and_bits(n, 0.95)
        p = (1 - np.arccos(0.95) / np.pi) ** bits
        assert (1 - p) ** tables <= embed_dedup.MISS


def test_empty_vectors(spark):
    none = spark.createDataFrame([], KIND)
    assert embed_dedup.embedding_classes(none).count() == 0 and hnsw.nearest(none, none).count() == 0
    bad = spark.createDataFrame([(0, None, 0, 0, ""), (50, [0.0], 0, 0, "")], KIND)
    assert hnsw.nearest(bad, bad).count() == 0
    assert sorted(tuple(r) for r in embed_dedup.embedding_classes(bad).collect()) == [(0, 0, 0, True), (50, 0, 50, True)]


def brute(rows, q, top):
    out = {}
    for r in rows:
        if usable(r[1]) and r[0] != q[0] and len(r[1]) == len(q[1]):
            x, y = np.array(r[1], float), np.array(q[1], float)
            out[r[0]] = float(hnsw.cosines(x[None], y)[0])
    return sorted(((-s, i) for i, s in out.items()))[:top]


@pytest.mark.parametrize("shard", [3000, 40])
def test_nearest_by_brute_force(spark, rows, shard):
    rows = rows[:-1]
    df = spark.createDataFrame(rows, KIND)
    got = {}
    for r in hnsw.nearest(df, df.filter("vec_id % 10 = 0"), shard=shard).orderBy("query_id", "rank").collect():
        got.setdefault(r["query_id"], []).append((-r["score"], r["vec_id"]))
    asked = [r for r in rows if r[0] % 10 == 0 and usable(r[1])]
    assert set(got) == {r[0] for r in asked if brute(rows, r, 5)}
    hit = sum(len(set(got[q[0]]) & set(brute(rows, q, 5))) for q in asked)
    assert hit >= 0.97 * sum(len(brute(rows, q, 5)) for q in asked)
    assert all(v == sorted(v) for v in got.values())


def test_recall_on_the_table(spark):
    d = "/root/testdata/sf0.1"
    df = spark.read.parquet(f"{d}/embeddings.parquet")
    rows = [(r["vec_id"], list(r["embedding"])) for r in df.collect()]
    got = {}
    for r in hnsw.nearest(df, df.filter("vec_id % 50 = 0"), shard=700).collect():
        got.setdefault(r["query_id"], set()).add(r["vec_id"])
    asked = [r for r in rows if r[0] % 50 == 0]
    assert sum(len(got[q[0]] & {i for _, i in brute(rows, q, 5)}) for q in asked) >= 0.9 * 5 * len(asked)
