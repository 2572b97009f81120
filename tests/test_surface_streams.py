"""SQL functions, the data source, streams, joins; and the registered queries against DuckDB."""

from __future__ import annotations

import math

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from latticetext import registry
from latticetext.config import SmoothingPriors
from latticetext.functions import surface
from latticetext.operators import kernel, lattice, lm, relational
from latticetext.plans import rules
from latticetext.sources import labelled_text, tables
from latticetext.streaming import streams

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 6) + 0.0
    return [plain(x) for x in v] if isinstance(v, (list, tuple)) else v


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query_equals_sql(spark, duck, sf, name):
    df = entry.queries()[name](spark, sf)
    cols = sorted(df.columns)
    res = duck.execute(registry.oracle_sql()[name])
    at = [d[0] for d in res.description]
    assert sorted(at) == cols
    want = sorted(repr([plain(r[at.index(c)]) for c in cols]) for r in res.fetchall())
    assert sorted(repr([plain(r[c]) for c in cols]) for r in df.collect()) == want


def test_entry_runs(spark):
    assert entry.entry(spark).columns == ["chunk", "cut"]


def test_every_sql_has_a_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())


@pytest.fixture(scope="module")
def counts():
    c = kernel.Counts(SmoothingPriors())
    for s in [["ab", "c", "abc"], ["a", "bc", "ab"], ["ca"]]:
        c.add(s)
    return c


def test_functions_in_sql(spark, counts):
    surface.register(spark, counts)
    r = spark.sql("SELECT best_cut('abc ca') AS b, best_cut(CAST(NULL AS STRING)) AS n, token_prob('ab') AS p, cut_characters('a b') AS c, keyed_uniform('1', '2', '3', '4', '5') AS u, sample_cut('abc', 1) AS s").first()
    assert "".join(r["b"]) == "abcca" and r["n"] is None and r["p"] == pytest.approx(counts.prob("ab")) and r["c"] == ["a", "b"] and 0 <= r["u"] < 1 and "".join(r["s"]) == "abc"
    rows = spark.sql("SELECT l.* FROM VALUES ('abc') t(x), LATERAL lattice(t.x, 2) l").collect()
    want = lattice.candidate_spans(spark.createDataFrame([("abc",)], "chunk string"), 2).select("i", "j", "token").collect()
    assert sorted(map(tuple, rows)) == sorted(map(tuple, want))
    df = spark.createDataFrame([("g", "a"), ("g", "a"), ("g", "b")], "g string, t string")
    assert df.groupBy("g").agg(surface.token_counts_agg()("t").alias("m")).first()["m"] == {"a": 2, "b": 1}


def test_labelled_text_source(spark, tmp_path):
    (tmp_path / "a.txt").write_text("pos\tgood\tday\nno label\n", encoding="utf-8")
    spark.dataSource.register(labelled_text.LabelledTextSource)
    rows = spark.read.format("labelled_text").load(str(tmp_path)).orderBy("sent_id").collect()
    assert [tuple(r) for r in rows] == [(0, "pos", "good\tday"), (1, None, "no label")]


def test_readers_keep_what_does_not_fit(spark, tmp_path):
    (tmp_path / "x.csv").write_text("1,a\nx,b\n")
    rows = tables.read_corpus(spark, f"{tmp_path}/x.csv", "csv", "id int, text string").collect()
    assert rows[0]["id"] == 1 and rows[1]["_corrupt"] == "x,b"
    spark.range(3).withColumn("text", F.lit("t")).write.orc(f"{tmp_path}/o")
    assert tables.read_corpus(spark, f"{tmp_path}/o", "orc", "id long, text string").count() == 3
    assert tables.read_corpus(spark, f"{tmp_path}/x.csv", "text", "").columns == ["text"]


def test_streamed_cuts_and_model(spark, counts, tmp_path):
    for k in range(3):
        spark.createDataFrame([(k * 2, "abc ca"), (k * 2 + 1, "ab")], "sent_id long, text string").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = streams.stream_cut(streams.stream_corpus(spark, f"{tmp_path}/in", "sent_id long, text string"), counts)
    q = streams.stream_update_lm(stream.select("tokens"), f"{tmp_path}/lm", f"{tmp_path}/cp")
    q.awaitTermination()
    batch = streams.stream_cut(spark.read.parquet(f"{tmp_path}/in"), counts)
    want = {r["token"]: r["n"] for r in lm.token_counts(batch).collect()}
    last = max(int(p.name.split("=")[1]) for p in (tmp_path / "lm").iterdir() if p.name.startswith("batch="))
    read = lambda: {r["token"]: r["n"] for r in spark.read.parquet(f"{tmp_path}/lm/batch={last}").collect()}
    assert read() == want
    again = batch.filter("sent_id >= 4").select("tokens")
    streams.update_model(again, last, f"{tmp_path}/lm")
    assert read() == want  # the same batch again


def test_streamed_cache_and_dedup(spark, tmp_path):
    rows = [(1, k, f"t{k % 4}") for k in range(12)] + [(2, 0, "x")]
    spark.createDataFrame(rows, "user long, at long, token string").coalesce(1).write.parquet(f"{tmp_path}/in")
    stream = streams.stream_corpus(spark, f"{tmp_path}/in", "user long, at long, token string")
    q = streams.stream_cache(stream, "user", "at", "token", 3).writeStream.format("memory").queryName("lt_cache").outputMode("update").trigger(availableNow=True).option("checkpointLocation", f"{tmp_path}/cp").start()
    q.awaitTermination()
    got = {r["key"]: r for r in spark.table("lt_cache").collect()}
    assert got[1]["contents"] == ["t1", "t2", "t3"] and got[1]["misses"] == 12 and got[2]["contents"] == ["x"]
    ts = spark.createDataFrame([("2024-01-01 00:00:00", "a"), ("2024-01-01 00:00:01", "a")], "t string, w string").withColumn("t", F.to_timestamp("t"))
    assert streams.stream_dedup(ts, "t", ["w"]).count() == 1


def test_joins_by_plain_versions(spark):
    p = spark.createDataFrame([(float(i),) for i in range(50)], "v double")
    r = spark.createDataFrame([(3.0, 7.0), (6.5, 30.0)], "low double, high double")
    assert relational.range_join(p, r, "v", "low", "high", 10).count() == sum(lo <= i <= hi for i in range(50) for lo, hi in ((3, 7), (6.5, 30)))
    e = spark.createDataFrame([(1, "2024-03-05 10:00:00"), (2, "2024-01-01 00:00:00")], "k int, ts string").withColumn("ts", F.to_timestamp("ts"))
    s = spark.createDataFrame([(1, "2024-01-31 10:00:00", 5), (1, "2024-03-05 10:00:01", 6)], "k int, ts string, v int").withColumn("ts", F.to_timestamp("ts"))
    assert {x["k"]: x["v"] for x in relational.asof_join(e, s, "ts", "v", ["k"]).collect()} == {1: 5, 2: None}
    hot = spark.range(1000).select((F.col("id") % 2 * 0).alias("k"), F.col("id").alias("v"))
    assert relational.salted_sum(hot, "k", "v").first()["total"] == 499500
    assert rules.fits_broadcast(hot, 1000) and not rules.fits_broadcast(hot, 999)


def test_plans_prune_and_broadcast(spark, sf):
    plan = registry.queries()["lm_token_counts"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<doc_id:bigint,text:string>" in plan or "ReadSchema: struct<text:string>" in plan
    assert "Python" not in registry.queries()["cut_best"](spark, sf)._jdf.queryExecution().toString()


def test_count_maps_and_sketches(spark):
    rows = spark.createDataFrame([(1, "a"), (1, "a"), (1, "b"), (2, None), (None, "b")], "k int, t string")
    got = {r["k"]: (r["counts"], r["shares"]) for r in relational.count_maps(rows, "k", "t", ["b", "c"]).collect()}
    assert got[1] == ({"a": 2, "b": 1, "c": 0}, {"a": 2 / 3, "b": 1 / 3, "c": 0.0})
    assert got[2][0] == {"": 1, "b": 0, "c": 0} and got[None][0] == {"b": 1, "c": 0}
    assert relational.count_maps(rows.limit(0), "k", "t", ["b"]).count() == 0
    many = spark.range(20000).selectExpr("id % 2 AS k", "CAST(id AS string) AS v")
    assert all(abs(r["estimate"] - 10000) < 500 for r in relational.sketched_distinct(many.unionAll(many), "k", "v").collect())


def test_stems_are_cut_once_and_only_those_that_pair(spark, monkeypatch, tmp_path):
    from latticetext.operators import blocks
    from latticetext.operators.chunks import to_chunks
    from latticetext.plans import catalog_more, workloads

    texts = [("transmission transmitted transient internal lonelyword x", "src1"), ("transmissions transmission internals", "src18"), ("internationals othersplit", "src16"), (None, "src19"), ("", "src0")]
    spark.createDataFrame([(k, t, s) for k, (t, s) in enumerate(texts)], "doc_id long, text string, source string").write.parquet(f"{tmp_path}/documents.parquet")
    given, real = [], blocks.best_held
    monkeypatch.setattr(blocks, "best_held", lambda c, *a: given.append(sorted(r[0] for r in c.collect())) or real(c, *a))
    got = catalog_more.stem_consistency(spark, str(tmp_path)).collect()
    assert given == [["internal", "internals", "transmission", "transmissions", "transmitted"]]
    rows = spark.createDataFrame([(k, t) for k, (t, _) in enumerate(texts)], "sent_id long, text string")
    cuts = lattice.best_cut(catalog_more.L.lats(spark, str(tmp_path)))
    at = to_chunks(rows)
    want = workloads.stem_consistency(at.filter("sent_id in (0, 4)"), at.filter("sent_id in (1, 3)"), cuts).first()
    assert [(r["pairs"], r["alike"]) for r in got] == [(want["pairs"], want["alike"])] == [(3, want["alike"])]
