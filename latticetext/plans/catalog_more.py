"""Registered queries of the cache, the nets' native parts, measures, splits, relational operators, streams and training, with SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from latticetext.config import Config, SmoothingPriors, small
from latticetext.functions import surface
from latticetext.functions.keyed import keyed_uniform, uniform, uniform_sql
from latticetext.operators import blocks, cache, dictionary, gibbs, lattice, lm, metrics, relational
from latticetext.operators.chunks import reassemble, to_chunks
from latticetext.plans import catalog_lm as L
from latticetext.plans import joint, splits, workloads
from latticetext.plans.rules import ARRAY_TOKENS, fits_broadcast
from latticetext.sources import tables as S
from latticetext.sources.store import shared_folder, staged
from latticetext.streaming import streams

SIZE = 500


def _event_tokens(spark, d):
    """(stream, pos, token): a stream of tokens for each user, in order of time."""
    return S.load_table(spark, d, "events", "user_id", "event_id", "event_type", "props").select(
        F.col("user_id").alias("stream"), F.col("event_id").alias("pos"), F.concat_ws(":", "event_type", F.get_json_object("props", "$.k")).alias("token"))


def cache_lru_contents(spark, d):
    rows = L.chunks(spark, d).select(F.struct("sent_id", F.col("pos").cast("long").alias("pos")).alias("pos"), F.col("chunk").alias("token"))
    return cache.cache_contents_lru(rows, SIZE).select("token", "last_pos.sent_id", "last_pos.pos")


def cache_lru_replayed(spark, d):
    return cache.cache_replay(_event_tokens(spark, d), 20, "lru").select("stream", "token")


def cache_fifo_replayed(spark, d):
    return cache.cache_replay(_event_tokens(spark, d), 20, "fifo").select("stream", "token")


def cache_stats(spark, d):
    return cache.cache_stats(_event_tokens(spark, d), 20)


def cache_reuse_gaps(spark, d):
    """How far apart, in tokens, two uses of a token in a document are."""
    words = F.posexplode(F.regexp_extract_all("text", F.lit(S.CHUNK), F.lit(0))).alias("pos", "token")
    rows = cache.reuse_gaps(S.load_table(spark, d, "documents", "doc_id", "text").select(F.col("doc_id").alias("stream"), words))
    return rows.filter("gap is not null").groupBy(F.floor(F.log2(F.col("gap").cast("double"))).alias("octave")).agg(F.count("*").alias("n"))


def _weights():
    return [[uniform("w", k, i) - 0.5 for i in range(64)] for k in range(10)]


def softmax_decoder(spark, d):
    """The label layer with fixed weights on vectors: largest share and its label."""
    p = surface.softmax(F.transform("embedding", lambda x: x.cast("double")), _weights(), [0.0] * 10)
    rows = S.load_table(spark, d, "embeddings", "vec_id", "embedding").select("vec_id", p.alias("p"))
    return rows.select("vec_id", F.round(F.array_max("p"), 6).alias("share"), (F.array_position("p", F.array_max("p")) - 1).cast("long").alias("pred"))


def averaging_encoder(spark, d):
    """The mean of keyed four-dimensional token vectors of each document."""
    words = F.explode(F.regexp_extract_all("text", F.lit(S.CHUNK), F.lit(0)))
    rows = S.load_table(spark, d, "documents", "doc_id", "text").select("doc_id", words.alias("t")).groupBy("doc_id", "t").agg(F.count("*").alias("n"))
    total = F.sum("n")
    part = lambda i: F.sum((F.round(keyed_uniform("v", F.col("t"), i) - 0.5, 9) * F.col("n")).cast("decimal(38,12)")).cast("double") / total
    return rows.groupBy("doc_id").agg(*[F.round(part(i), 6).alias(f"v{i}") for i in range(4)])


def _predictions(spark, d):
    """(doc_id, label, pred, proba): quality against a rule on length, with a keyed probability."""
    rows = S.labelled_documents(spark, d).select("doc_id", F.col("quality").alias("label"), (F.length("text") > 1500).cast("int").alias("pred"), "source")
    u = F.round(keyed_uniform("p", F.col("doc_id")) * 0.98 + 0.01, 9)
    return rows.withColumn("proba", F.array(1 - u, u))


def metric_f1(spark, d):
    return metrics.f1_scores(_predictions(spark, d)).select(*[F.round(c, 6).alias(c) for c in ("macro", "micro", "weighted")])


def metric_f1_by_class(spark, d):
    return metrics.f1_by_class(_predictions(spark, d), ["source"]).select("source", "label", "tp", "fp", "fn", F.round("f1", 6).alias("f1"))


def metric_logloss(spark, d):
    return metrics.log_loss(_predictions(spark, d)).select(F.round("loss", 6).alias("loss"))


def _scores(spark, d):
    """Made-up scores: method = source, task = language, run = last digit of the id."""
    return S.load_table(spark, d, "documents", "doc_id", "lang", "source", "n_chars").select(
        F.col("lang").alias("task"), F.col("source").alias("method"), F.lit("-").alias("option"), (F.col("doc_id") % 10).alias("run"), F.lit("macro").alias("metric"), F.col("n_chars").cast("double").alias("value"))


def metric_runs(spark, d):
    return metrics.summarise_runs(_scores(spark, d)).select("task", "method", "runs", F.round("mean", 6).alias("mean"), F.round("spread", 6).alias("spread"))


def metric_select_epoch(spark, d):
    return metrics.select_epoch(_scores(spark, d).select("run", F.regexp_extract("method", r"(\d+)", 1).cast("long").alias("epoch"), "value"))


def metric_mark_best(spark, d):
    rows = _scores(spark, d).groupBy("task", "method").agg(F.max("value").alias("value"))
    rows = rows.withColumn("method", F.when(F.col("method") == "src0", "dictionary").otherwise(F.col("method")))
    return metrics.mark_best(rows, ("dictionary",))


def twin_unsegmented(spark, d):
    rows = S.unsegmented_twin(L.corpus(spark, d))
    return rows.select("sent_id", "text", F.array_join("gold", ",").alias("gold"))


def metric_border_f1(spark, d):
    """Single characters against the words of the twin: everything is found, precision is the share of true borders."""
    twin = S.unsegmented_twin(L.corpus(spark, d))
    cuts = dictionary.cut_characters(twin).join(twin.select("sent_id", "gold"), "sent_id")
    return metrics.border_f1(cuts).select("hits", "found", "gold", *[F.round(c, 6).alias(c) for c in ("precision", "recall", "f1")])


def _split_counts(spark, d):
    """Counted once and written, as both sides of a join read them."""
    rows = splits.split_by_source(S.load_table(spark, d, "documents", "doc_id", "text", "source"))
    words = rows.select("split", F.explode(F.regexp_extract_all("text", F.lit(S.CHUNK), F.lit(0))).alias("token"))
    return staged(words.groupBy("split", "token").agg(F.count("*").alias("n")), "split-counts")


def metric_oov(spark, d):
    c = _split_counts(spark, d)
    return metrics.oov_rate(c.filter("split = 'train'"), c.filter("split = 'test'")).select("tokens", "unknown", F.round("rate", 6).alias("rate"))


def metric_cut_profile(spark, d):
    rows = dictionary.cut_whitespace(L.corpus(spark, d))
    return metrics.cut_profile(rows).select("length", "n", F.round("share", 9).alias("share"))


def metric_loglik(spark, d):
    m = L.model(spark, d)
    return metrics.corpus_loglik(m, m.tokens).select("tokens", "chars", F.round(F.col("ln_p") / F.col("tokens"), 6).alias("ln_p"), F.round("perplexity", 6).alias("perplexity"))


def metric_entropy(spark, d):
    rows = metrics.lattice_entropy(lattice.span_marginals(L.lats(spark, d), L.MAX_LEN))
    return rows.select("chunk", F.round("borders", 6).alias("borders"))


def metric_flip(spark, d):
    rows = _predictions(spark, d).select(F.col("label").alias("initial"), F.col("pred").alias("updated"))
    return metrics.flip_rate(rows).select("sentences", "flipped", F.round("rate", 6).alias("rate"))


def split_by_source(spark, d):
    return splits.split_by_source(S.load_table(spark, d, "documents", "doc_id", "source")).select("doc_id", "split")


def split_by_hash(spark, d):
    return splits.split_by_hash(S.load_table(spark, d, "conversations", "conv_id", "turn"), ["conv_id"]).select("conv_id", "turn", "split")


def split_balanced(spark, d):
    rows = S.load_table(spark, d, "labels").select("doc_id", F.col("quality").alias("label"))
    return splits.split_balanced(rows, ["doc_id"]).select("doc_id", "label", "split")


def page_titles(spark, d):
    return S.page_titles(spark, d)


def stem_consistency(spark, d):
    """Training and test-only chunks that share six characters: how many pairs, and how many are cut alike."""
    rows = splits.split_by_source(S.load_table(spark, d, "documents", "text", "source"))
    at = rows.select("split", F.explode(F.regexp_extract_all("text", F.lit(S.CHUNK), F.lit(0))).alias("chunk"))
    at = staged(at.groupBy("split", "chunk").agg(F.count("*").alias("n")), "split-chunks")  # texts are read once
    counts = staged(at.groupBy(F.col("chunk").alias("token")).agg(F.sum("n").alias("n")), "counts")
    mates = workloads.stem_mates(at)
    if fits_broadcast(counts, ARRAY_TOKENS):
        cuts = blocks.best_held(mates, gibbs.known(counts, SmoothingPriors()), L.MAX_LEN)
    else:
        cuts = lattice.best_cut(lattice.model_lattices(mates, lm.NestedUnigramModel.from_counts(counts), L.MAX_LEN), L.MAX_LEN)
    out = workloads.stem_consistency(at.filter("split = 'train'"), at.filter("split = 'test'"), staged(cuts, "cuts"))
    return out.select(F.col("pairs").cast("long").alias("pairs"), F.col("alike").cast("long").alias("alike"), F.round("share", 6).alias("share"))


def _by_source(spark, d):
    words = F.explode(F.regexp_extract_all("text", F.lit(S.CHUNK), F.lit(0)))
    return S.load_table(spark, d, "documents", "lang", "source", "text").select("lang", "source", words.alias("token"))


def rollup_tokens(spark, d):
    return _by_source(spark, d).rollup("lang", "source").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level"))


def cube_scores(spark, d):
    return _scores(spark, d).cube("task", "method").agg(F.round(F.avg("value"), 6).alias("mean"), F.grouping_id().cast("long").alias("level"))


def grouping_sets_events(spark, d):
    S.load_table(spark, d, "events", "event_type", "user_id").createOrReplaceTempView("lt_events")
    return spark.sql("SELECT event_type, user_id, count(*) AS n FROM lt_events GROUP BY GROUPING SETS ((event_type), (user_id), ())")


def pivot_scores(spark, d):
    return _scores(spark, d).groupBy("method").pivot("task", ["de", "en", "es", "fr"]).agg(F.round(F.avg("value"), 6))


def unpivot_labels(spark, d):
    return S.load_table(spark, d, "labels").unpivot("doc_id", ["quality", "toxic"], "kind", "value")


def top_tokens_per_lang(spark, d):
    counts = _by_source(spark, d).groupBy("lang", "token").agg(F.count("*").alias("n"))
    return relational.top_per_group(counts, ["lang"], [F.desc("n"), F.col("token")], 25).withColumn("rank", F.col("rank").cast("long"))


def vocab_set_ops(spark, d):
    en, fr = (_by_source(spark, d).filter(F.col("lang") == x).select("token").distinct() for x in ("en", "fr"))
    parts = {"both": en.intersect(fr), "either": en.union(fr).distinct(), "english": en.exceptAll(fr), "french": fr.subtract(en)}
    out = None
    for name, df in parts.items():
        one = df.agg(F.count("*").alias("n")).select(F.lit(name).alias("part"), "n")
        out = one if out is None else out.unionByName(one)
    return out


def count_changes(spark, d):
    c = _split_counts(spark, d)
    return relational.count_changes(c.filter("split = 'train'"), c.filter("split = 'valid'"))


def oov_tokens(spark, d):
    c = _split_counts(spark, d)
    return relational.anti_join(c.filter("split = 'test'"), c.filter("split = 'train'"), ["token"]).select("token", "n")


def known_tokens(spark, d):
    c = _split_counts(spark, d)
    return relational.semi_join(c.filter("split = 'test'"), c.filter("split = 'train'"), ["token"]).select("token", "n")


def option_grid(spark, d):
    axes = [spark.createDataFrame([(x,) for x in v], f"{k} string") for k, v in (("start", ["sp", "unsp"]), ("option", ["nosamp", "samp", "train"]))]
    tasks = S.load_table(spark, d, "documents", "lang").distinct()
    return relational.grid(tasks, *axes)


def length_bands(spark, d):
    bands = spark.createDataFrame([(1, 2, "short"), (3, 8, "token"), (9, 1000, "long")], "low int, high int, band string")
    return relational.band_join(L.counts(spark, d), bands, F.length("token")).groupBy("band").agg(F.count("*").alias("types"), F.sum("n").alias("tokens"))


def range_join(spark, d):
    """Events inside the value ranges that parts' retail prices span by size."""
    ranges = S.load_table(spark, d, "part", "p_size", "p_retailprice").groupBy("p_size").agg(F.floor(F.min("p_retailprice") / 100).alias("low"), F.floor(F.min("p_retailprice") / 100 + 5).alias("high"))
    points = S.load_table(spark, d, "events", "event_id", "value")
    return relational.range_join(points, ranges, "value", "low", "high", 10).groupBy("p_size").agg(F.count("*").alias("n"))


def asof_snapshot(spark, d):
    """Each event with the largest value of its user's latest purchases so far."""
    e = S.load_table(spark, d, "events", "event_id", "ts", "user_id", "event_type", "value")
    snaps = e.filter("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("value").alias("latest"))
    return relational.asof_join(e.select("event_id", "ts", "user_id"), snaps, "ts", "latest", ["user_id"], "week").select("event_id", "user_id", "latest")


def stem_pairs(spark, d):
    return relational.stem_pairs(L.chunks(spark, d))


def lateral_spans(spark, d):
    """Spans of part names by a lateral generator in SQL, counted by token."""
    S.part_names(spark, d).createOrReplaceTempView("lt_parts")
    return spark.sql(
        "SELECT token, count(*) AS n FROM lt_parts, LATERAL (SELECT explode(sequence(1, length(p_name))) AS i) a, LATERAL (SELECT explode(sequence(1, least(i, 3))) AS j) b,"
        " LATERAL (SELECT substring(p_name, i - j + 1, j) AS token) c GROUP BY token")


def star_weighted_tokens(spark, d):
    """Quantity sold by region and word of the part's name."""
    t = lambda n, *c: S.load_table(spark, d, n, *c)
    rows = t("lineitem", "l_orderkey", "l_partkey", "l_quantity").join(t("orders", "o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    rows = rows.join(t("customer", "c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(t("nation", "n_nationkey", "n_regionkey")), F.col("c_nationkey") == F.col("n_nationkey"))
    rows = rows.join(F.broadcast(t("region", "r_regionkey", "r_name")), F.col("n_regionkey") == F.col("r_regionkey")).join(t("part", "p_partkey", "p_name"), F.col("l_partkey") == F.col("p_partkey"))
    sums = rows.groupBy("r_name", "p_name").agg(F.sum(F.col("l_quantity").cast("decimal(18,2)")).alias("q"))
    words = sums.select("r_name", F.explode(F.split("p_name", " ")).alias("token"), "q")
    return words.groupBy("r_name", "token").agg(F.sum("q").cast("double").alias("quantity"))


def order_drift(spark, d):
    """Orders by month and priority, with the change from the month before and a running sum."""
    rows = S.load_table(spark, d, "orders", "o_orderdate", "o_orderpriority").groupBy(F.date_trunc("month", "o_orderdate").cast("date").alias("month"), "o_orderpriority").agg(F.count("*").alias("n"))
    w = Window.partitionBy("o_orderpriority").orderBy("month")
    return rows.select("month", "o_orderpriority", "n", (F.col("n") - F.lag("n").over(w)).alias("change"), F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"), F.avg("n").over(w.rowsBetween(-2, 0)).alias("_m")).withColumn("mean3", F.round("_m", 6)).drop("_m")


def chunk_percentiles(spark, d):
    rows = L.chunks(spark, d).withColumn("len", F.length("chunk"))
    return rows.agg(F.percentile("len", 0.5).alias("p50"), F.percentile("len", 0.9).alias("p90"), F.max_by("chunk", F.struct("len", "chunk")).alias("longest"), F.countDistinct("chunk").alias("types"))


def props_by_hour(spark, d):
    k = F.from_json("props", "k int")["k"]
    rows = S.load_table(spark, d, "events", "ts", "props")
    return rows.groupBy(F.hour("ts").cast("long").alias("hour")).agg(F.sum(k).alias("k"), F.count("*").alias("n"))


def event_count_maps(spark, d):
    """Each user's events by type, out of maps: a type without events counts 0 and has no share."""
    maps = relational.count_maps(S.load_table(spark, d, "events", "user_id", "event_type"), "user_id", "event_type", ["purchase", "view"])
    return maps.select(
        "user_id", F.element_at("counts", "purchase").alias("purchases"), F.element_at("counts", "view").alias("views"), F.try_element_at("shares", F.lit("error")).alias("error_share"),
        F.array_join(F.array_sort(F.map_keys(F.map_filter("counts", lambda _, n: n > 0))), ",").alias("types"))


def vocabulary_sizes(spark, d):
    """Different tokens of each language and of all (language *), exactly, and whether sketches and their union are within 5 % of that."""
    words = _by_source(spark, d).select(F.coalesce("lang", F.lit("")).alias("lang"), "token")
    sketches = staged(relational.sketched_distinct(words, "lang", "token").select("lang", "sketch", "estimate"))
    union = sketches.agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("estimate")).select(F.lit("*").alias("lang"), "estimate")
    pairs = words.distinct()
    exact = pairs.groupBy("lang").agg(F.count("*").alias("tokens")).unionByName(pairs.select("token").distinct().agg(F.count("*").alias("tokens")).select(F.lit("*").alias("lang"), "tokens"))
    near = F.abs(F.col("estimate") - F.col("tokens")) <= 0.05 * F.col("tokens")
    return exact.join(sketches.select("lang", "estimate").unionByName(union), "lang").select("lang", "tokens", near.alias("sketch_near"))


def keyed_sample(spark, d):
    rows = S.load_table(spark, d, "documents", "doc_id", "source")
    return relational.keyed_sample(rows, keyed_uniform("pilot", F.col("doc_id")), 0.1)


def _streamed(spark: SparkSession, d: str, transform, schema_of: DataFrame) -> DataFrame:
    """The rows that a file stream of events gives through transform, all available files taken once; sink and checkpoint lie in the shared folder."""
    folder = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    source = f"{d}/events.parquet"
    stream = spark.readStream.schema(spark.read.parquet(source).schema).parquet(source if _is_folder(spark, source) else f"{d}/events*.parquet")
    put = lambda df, i: df.write.mode("overwrite").parquet(f"{folder}/out")  # noqa: E731  a batch that comes again writes the same
    q = transform(stream).writeStream.foreachBatch(put).outputMode("complete").option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(f"{folder}/out")


def _is_folder(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


def stream_token_counts(spark, d):
    out = _streamed(spark, d, lambda s: streams.stream_token_counts(s, "ts", "event_type", "1 day"), None)
    return out.select(F.to_date("start").alias("day"), "token", "n")


def event_sliding(spark, d):
    rows = streams.stream_token_counts(S.load_table(spark, d, "events", "ts", "event_type"), "ts", "event_type", "2 days", "1 day")
    return rows.select(F.to_date("start").alias("day"), "token", "n")


def event_sessions(spark, d):
    """Sessions of a user: events less than six hours apart."""
    rows = S.load_table(spark, d, "events", "ts", "user_id").groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("n"))
    return rows.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


def event_interval_join(spark, d):
    """Events followed within an hour by another of the same user, counted by type."""
    e = S.load_table(spark, d, "events", "event_id", "ts", "user_id", "event_type")
    rows = relational.interval_join(e, e.select("user_id", "ts", F.col("event_id").alias("next_id")), "user_id", "ts").filter("next_id <> event_id")
    return rows.groupBy("event_type").agg(F.count("*").alias("n"))


def late_events(spark, d):
    e = S.load_table(spark, d, "events", "event_id", "ts", "user_id")
    arrival = F.col("ts") + F.make_interval(mins=(F.col("event_id") % 180).cast("int"))
    return streams.late_counter(e.withColumn("arrival", arrival), "arrival", "ts", "1 HOUR").select("rows", "late")


def stream_best_cuts(spark, d):
    """Best cuts of documents through the pandas function that streams use; equal to the native cut, see the tests."""
    rows = S.load_table(spark, d, "documents", "doc_id", "text")
    counts = staged(L.counts(spark, d), "counts")
    if not fits_broadcast(counts, ARRAY_TOKENS):  # the native cut, as a worker can't hold them
        chunks = to_chunks(rows, key="doc_id")
        cuts = reassemble(chunks, lattice.best_cut(L.lats(spark, d, lm.NestedUnigramModel.from_counts(counts)), L.MAX_LEN), "doc_id")
        empty = F.when(F.col("text").isNotNull(), F.coalesce("tokens", lattice.Empty("string")))
        return rows.join(cuts, "doc_id", "left").select("doc_id", F.array_join(empty, "/").alias("cut"))
    return streams.stream_cut(rows, gibbs.known(counts, small().priors)).select("doc_id", F.array_join("tokens", "/").alias("cut"))


def _quick(**train):
    return small().with_(train={"epochs": 3, "runs": 1, "batch_size": 16, **train}, gibbs={"batches": 2}, init={"epochs": 2}, subword={"vocab_size": 400})


_FIVE = ["dictionary", "subword", "subword_samp", "joint_sp", "joint_unsp"]


def scores_role(spark, d):
    """Test scores of five methods in every run, three classes of speaker."""
    return workloads.score_table(spark, d, ["role"], _FIVE, _quick(runs=Config().train.runs))


def scores_title(spark, d):
    """Five methods on the languages of page titles."""
    return workloads.score_table(spark, d, ["title"], _FIVE, _quick(), 1)


def scores_title_twin(spark, d):
    """Five methods on page titles without blanks; the dictionary is the words of the training split."""
    return workloads.score_table(spark, d, ["title_twin"], _FIVE, _quick(), 1)


def ablation_options(spark, d):
    """The three training options from either start: six rows."""
    return workloads.score_table(spark, d, ["title"], [f"joint_{s}{o}" for s in ("sp", "unsp") for o in ("_nosamp", "_samp", "")], _quick(), 1)


def doubled_cache(spark, d):
    """Joint training with the list as it is and twice as long."""
    return workloads.score_table(spark, d, ["title_twin"], ["joint_sp", "joint_sp_x2"], _quick().with_(cache={"size": 100}), 1)


def compare_cuts(spark, d):
    """The same classifier on the initial and the updated cut of test sentences, largest change first."""
    df, labels = workloads.task(spark, d, "title")
    train, valid, test = workloads.parts(df)
    model = joint.fit_joint(train, valid, _quick(), labels)
    return joint.compare_cuts(model, test).orderBy(F.desc(F.abs("gain")), "sent_id")


def baseline_scores(spark, d):
    """Characters and byte pairs on page titles, as many merges as a whole vocabulary has."""
    return workloads.score_table(spark, d, ["title"], ["characters", "byte_pair"], _quick().with_(subword={"vocab_size": Config().subword.vocab_size}), 1)


def stem_change(spark, d):
    """Test-only chunks cut like training chunks of their stem, under the initial and the updated counts."""
    df, labels = workloads.task(spark, d, "title")
    return workloads.stem_change(*workloads.parts(df), labels, _quick())


def encoder_swap(spark, d):
    """Averaging instead of the recurrent encoder."""
    return workloads.score_table(spark, d, ["title"], ["dictionary"], _quick().with_(net={"encoder": "averaging"}), 1)


def cache_sweep(spark, d):
    return workloads.cache_sweep(spark, d, "title_twin", _quick(epochs=2), (0.125, 0.25, 0.5, 1, 2))


def initial_vocabulary(spark, d):
    return workloads.initial_vocabulary(spark, d, ["title", "title_twin", "role"], _quick())


def prior_sweep(spark, d):
    return workloads.prior_sweep(S.benchmark_corpus(spark, d))


_PRED = f"pred AS (SELECT d.doc_id, source, quality AS label, CASE WHEN length(text) > 1500 THEN 1 ELSE 0 END AS pred, round({uniform_sql(chr(39) + 'p' + chr(39), 'd.doc_id')} * 0.98e0 + 0.01e0, 9) AS u FROM documents d JOIN labels l ON d.doc_id = l.doc_id)"
_CELLS = "{by}, c AS label, sum(tp) AS tp, sum(fp) AS fp, sum(fn) AS fn FROM (SELECT {src}label AS c, CAST(label = pred AS INT) AS tp, 0 AS fp, CAST(label <> pred AS INT) AS fn FROM pred UNION ALL SELECT {src}pred, 0, 1, 0 FROM pred WHERE label <> pred) x"
_SCORES = "scores AS (SELECT lang AS task, source AS method, doc_id % 10 AS run, CAST(n_chars AS DOUBLE) AS value FROM documents)"
_SPLIT = "CASE WHEN CAST(regexp_extract(source, '(\\d+)$', 1) AS INT) <= 15 THEN 'train' WHEN CAST(regexp_extract(source, '(\\d+)$', 1) AS INT) <= 17 THEN 'valid' ELSE 'test' END"
_WORDS = r"bywords AS (SELECT lang, source, unnest(regexp_extract_all(text, '[^ \t\n\x0B\f\r]+')) AS token FROM documents)"
_SC = f"WITH {_WORDS}, sc AS MATERIALIZED (SELECT {_SPLIT} AS split, token, count(*) AS n FROM bywords GROUP BY 1, 2)"
_HELD = """WITH t AS (SELECT user_id AS stream, list(event_type || ':' || (props->>'$.k') ORDER BY event_id) AS w FROM events GROUP BY 1)"""
# what a first-in-first-out list of 20 holds: a miss enters at the end, and the oldest leaves
_FIFO = _HELD + ", f AS (SELECT stream, list_reduce(w, lambda q, x: CASE WHEN list_contains(q, x) THEN q ELSE list_append(list_slice(q, greatest(len(q) - 18, 1), len(q)), x) END, CAST([] AS VARCHAR[])) AS q FROM t) SELECT stream, unnest(q) AS token FROM f"
# least recently used: a hit moves to the end; n: hits and evictions so far
_STATS = _HELD + """, f AS (SELECT stream, w, list_reduce(w, lambda s, x: CASE WHEN list_contains(s.q, x) THEN {'q': list_append(list_filter(s.q, lambda y: y <> x), x), 'hits': s.hits + 1, 'gone': s.gone}
ELSE {'q': list_append(list_slice(s.q, greatest(len(s.q) - 18, 1), len(s.q)), x), 'hits': s.hits, 'gone': s.gone + CASE WHEN len(s.q) = 20 THEN 1 ELSE 0 END} END, {'q': CAST([] AS VARCHAR[]), 'hits': CAST(0 AS BIGINT), 'gone': CAST(0 AS BIGINT)}) AS s FROM t)
SELECT stream, CAST(len(w) AS BIGINT) AS touches, s.hits AS hits, s.gone AS evictions, CAST(len(list_distinct(w)) AS BIGINT) AS working_set FROM f"""
_WORDLIST = r"regexp_extract_all(text, '[^ \t\n\x0B\f\r]+')"
_F1 = "CASE WHEN 2 * tp + fp + fn > 0 THEN 2e0 * tp / (2 * tp + fp + fn) ELSE 0e0 END"


def _softmax_sql() -> str:
    w = _weights()
    dots = ", ".join("list_reduce(list_transform(range(1, 65), lambda i: CAST(embedding[i] AS DOUBLE) * [" + ", ".join(f"{x!r}e0" for x in row) + "][i]), lambda a, b: a + b)" for row in w)
    return f"WITH s AS (SELECT vec_id, [{dots}] AS s FROM embeddings), e AS (SELECT vec_id, list_transform(s, lambda x: exp(x - list_max(s))) AS e FROM s), p AS (SELECT vec_id, list_transform(e, lambda x: x / list_reduce(e, lambda a, b: a + b)) AS p FROM e) SELECT vec_id, round(list_max(p), 6) AS share, CAST(list_position(p, list_max(p)) - 1 AS BIGINT) AS pred FROM p"


_VEC = ", ".join(f"round(CAST(sum(CAST(round({uniform_sql(chr(39) + 'v' + chr(39), 't', str(i))} - 0.5e0, 9) * n AS DECIMAL(38, 12))) AS DOUBLE) / sum(n), 6) AS v{i}" for i in range(4))

_STEMS = f"""{L._BEST}, parts AS (SELECT d.chunk, bool_or(d.split = 'train') AS old, bool_or(d.split = 'test') AS new FROM (SELECT unnest({_WORDLIST}) AS chunk, {_SPLIT} AS split FROM documents) d GROUP BY 1),
marked AS (SELECT c.chunk, substr(c.chunk, 1, 6) AS stem, array_to_string(list_filter(list_transform(range(1, len(cut) + 1), lambda k: length(array_to_string(list_slice(cut, 1, k), ''))), lambda e: e < 6), ',') AS b, old, new AND NOT old AS only FROM cuts c JOIN parts p ON c.chunk = p.chunk WHERE length(c.chunk) > 6),
o AS (SELECT stem, b, count(*) AS n FROM marked WHERE old GROUP BY 1, 2), w AS (SELECT stem, b, count(*) AS m FROM marked WHERE only GROUP BY 1, 2),
total AS (SELECT coalesce(sum(x.n * y.m), 0) AS pairs FROM (SELECT stem, sum(n) AS n FROM o GROUP BY 1) x JOIN (SELECT stem, sum(m) AS m FROM w GROUP BY 1) y USING (stem)),
alike AS (SELECT coalesce(sum(n * m), 0) AS alike FROM o JOIN w USING (stem, b))
SELECT CAST(pairs AS BIGINT) AS pairs, CAST(alike AS BIGINT) AS alike, round(CASE WHEN pairs > 0 THEN alike / CAST(pairs AS DOUBLE) ELSE 0e0 END, 6) AS share FROM total, alike"""

SQL = {
    "cache_lru_contents": f"WITH {L.SENTS}, {L.CHUNKS} SELECT chunk AS token, sent_id, CAST(pos AS BIGINT) AS pos FROM chunks QUALIFY row_number() OVER (PARTITION BY chunk ORDER BY sent_id DESC, pos DESC) = 1 ORDER BY sent_id DESC, pos DESC LIMIT {SIZE}",
    "cache_fifo_replayed": _FIFO,
    "cache_stats": _STATS,
    "cache_lru_replayed": "WITH t AS (SELECT user_id AS stream, event_type || ':' || (props->>'$.k') AS token, max(event_id) AS p FROM events GROUP BY 1, 2) SELECT stream, token FROM t QUALIFY row_number() OVER (PARTITION BY stream ORDER BY p DESC) <= 20",
    "cache_reuse_gaps": f"WITH w AS (SELECT doc_id, {_WORDLIST} AS w FROM documents), p AS (SELECT doc_id, i, w[i] AS token FROM w, unnest(range(1, len(w) + 1)) AS t(i)), g AS (SELECT i - lag(i) OVER (PARTITION BY doc_id, token ORDER BY i) AS gap FROM p) SELECT CAST(floor(log2(gap)) AS BIGINT) AS octave, count(*) AS n FROM g WHERE gap IS NOT NULL GROUP BY 1",
    "softmax_decoder": _softmax_sql(),
    "averaging_encoder": f"WITH w AS (SELECT doc_id, t, count(*) AS n FROM (SELECT doc_id, unnest({_WORDLIST}) AS t FROM documents) x GROUP BY 1, 2) SELECT doc_id, {_VEC} FROM w GROUP BY doc_id",
    "metric_f1": f"WITH {_PRED}, c AS (SELECT {_CELLS.format(by='1 AS one', src='')} GROUP BY 1, 2) SELECT round(100 * avg({_F1}), 6) AS macro, round(100 * 2e0 * sum(tp) / (2 * sum(tp) + sum(fp) + sum(fn)), 6) AS micro, round(100 * sum(({_F1}) * (tp + fn)) / sum(tp + fn), 6) AS weighted FROM c",
    "metric_f1_by_class": f"WITH {_PRED}, c AS (SELECT {_CELLS.format(by='source', src='source, ')} GROUP BY 1, 2) SELECT source, label, CAST(tp AS BIGINT) AS tp, CAST(fp AS BIGINT) AS fp, CAST(fn AS BIGINT) AS fn, round({_F1}, 6) AS f1 FROM c",
    "metric_logloss": f"WITH {_PRED} SELECT round(avg(-ln(CASE WHEN label = 1 THEN u ELSE 1 - u END)), 6) AS loss FROM pred",
    "metric_runs": f"WITH {_SCORES} SELECT task, method, count(*) AS runs, round(avg(value), 6) AS mean, round(stddev_samp(value), 6) AS spread FROM scores GROUP BY 1, 2",
    "metric_select_epoch": f"WITH {_SCORES}, s AS (SELECT run, CAST(regexp_extract(method, '(\\d+)', 1) AS BIGINT) AS epoch, value FROM scores) SELECT run, epoch, value FROM s QUALIFY row_number() OVER (PARTITION BY run ORDER BY value DESC, epoch) = 1",
    "metric_mark_best": f"WITH {_SCORES}, s AS (SELECT task, CASE WHEN method = 'src0' THEN 'dictionary' ELSE method END AS method, max(value) AS value FROM scores GROUP BY 1, 2) SELECT task, method, value, value - max(CASE WHEN method = 'dictionary' THEN value END) OVER (PARTITION BY task) AS gain, value = max(value) OVER (PARTITION BY task) AS best, method <> 'dictionary' AND value = max(CASE WHEN method <> 'dictionary' THEN value END) OVER (PARTITION BY task) AS best_unsupervised FROM s",
    "twin_unsegmented": f"WITH {L.SENTS}, w AS (SELECT sent_id, {_WORDLIST} AS w FROM sents) SELECT sent_id, array_to_string(w, '') AS text, array_to_string(list_transform(range(1, len(w)), lambda k: length(array_to_string(w[1:k], ''))), ',') AS gold FROM w",
    "metric_border_f1": f"WITH {L.SENTS}, w AS (SELECT {_WORDLIST} AS w FROM sents), s AS (SELECT CAST(sum(greatest(length(array_to_string(w, '')) - 1, 0)) AS BIGINT) AS found, CAST(sum(greatest(len(w) - 1, 0)) AS BIGINT) AS gold FROM w) SELECT gold AS hits, found, gold, round(CAST(gold AS DOUBLE) / found, 6) AS precision, 1e0 AS recall, round(2e0 * gold / (found + gold), 6) AS f1 FROM s",
    "metric_oov": f"{_SC}, t AS (SELECT n, token NOT IN (SELECT token FROM sc WHERE split = 'train') AS new FROM sc WHERE split = 'test') SELECT CAST(sum(n) AS BIGINT) AS tokens, CAST(sum(CASE WHEN new THEN n ELSE 0 END) AS BIGINT) AS unknown, round(sum(CASE WHEN new THEN n ELSE 0 END) / CAST(sum(n) AS DOUBLE), 6) AS rate FROM t",
    "metric_cut_profile": f"WITH {L.SENTS}, {L.CHUNKS} SELECT CAST(length(chunk) AS INTEGER) AS length, count(*) AS n, round(count(*) / CAST(sum(count(*)) OVER () AS DOUBLE), 9) AS share FROM chunks GROUP BY 1",
    "metric_loglik": f"{L.BASE}, {L.spelled('counts')} SELECT CAST(sum(n) AS BIGINT) AS tokens, CAST(sum(n * length(token)) AS BIGINT) AS chars, round(sum(n * ln(p)) / sum(n), 6) AS ln_p, round(exp(-sum(n * ln(p)) / sum(n * length(token))), 6) AS perplexity FROM counts JOIN probs USING (token)",
    "metric_entropy": f"{L.LATTICE}, {L.FWD}, {L.BWD}, {L._POST}, q AS (SELECT chunk, i, least(sum(q), 1e0) AS q FROM (SELECT s.chunk, s.i, b.a[s.i - s.j + 1] * b.ps[{L.OFF.format(i='s.i')} + s.j] * b.b[b.n - s.i + 1] / b.a[b.n + 1] AS q FROM spans s JOIN bwd b USING (chunk)) p WHERE i < length(chunk) GROUP BY 1, 2) SELECT chunk, round(sum(CASE WHEN q > 0 AND q < 1 THEN -q * ln(q) - (1 - q) * ln(1 - q) ELSE 0e0 END), 6) AS borders FROM q GROUP BY 1",
    "stem_consistency": _STEMS,
    "metric_flip": f"WITH {_PRED} SELECT count(*) AS sentences, CAST(sum(CAST(label <> pred AS INT)) AS BIGINT) AS flipped, round(avg(CAST(label <> pred AS INT)), 6) AS rate FROM pred",
    "split_by_source": f"SELECT doc_id, {_SPLIT} AS split FROM documents",
    "split_by_hash": f"WITH u AS (SELECT conv_id, turn, {uniform_sql(chr(39) + 'split' + chr(39), '0', 'conv_id')} AS u FROM conversations) SELECT conv_id, turn, CASE WHEN u < 0.8e0 THEN 'train' WHEN u < 0.9e0 THEN 'valid' ELSE 'test' END AS split FROM u",
    "split_balanced": f"WITH r AS (SELECT doc_id, quality AS label, row_number() OVER (PARTITION BY quality ORDER BY {uniform_sql(chr(39) + 'balanced' + chr(39), '0', 'doc_id')}, doc_id) AS nth FROM labels), m AS (SELECT min(n) AS raw FROM (SELECT count(*) AS n FROM labels GROUP BY quality) x), p AS (SELECT CASE WHEN raw // 21 * 21 > 0 THEN raw // 21 * 21 ELSE raw END AS k FROM m) SELECT doc_id, label, CASE WHEN nth <= k * 18 // 21 THEN 'train' WHEN nth <= k * 20 // 21 THEN 'valid' ELSE 'test' END AS split FROM r CROSS JOIN p WHERE nth <= k",
    "page_titles": """SELECT page_id, replace(replace(replace(replace(replace(regexp_extract(html, '<title>([^<]*)</title>', 1), '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&#39;', ''''), '&amp;', '&') AS text, regexp_extract(html, '<html lang="([a-z]+)"', 1) AS lang FROM pages""",
    "rollup_tokens": f"WITH {_WORDS} SELECT lang, source, count(*) AS n, grouping_id(lang, source) AS level FROM bywords GROUP BY ROLLUP (lang, source)",
    "cube_scores": f"WITH {_SCORES} SELECT task, method, round(avg(value), 6) AS mean, grouping_id(task, method) AS level FROM scores GROUP BY CUBE (task, method)",
    "grouping_sets_events": "SELECT event_type, user_id, count(*) AS n FROM events GROUP BY GROUPING SETS ((event_type), (user_id), ())",
    "pivot_scores": "SELECT source AS method, " + ", ".join(f"round(avg(CASE WHEN lang = '{x}' THEN CAST(n_chars AS DOUBLE) END), 6) AS {x}" for x in ("de", "en", "es", "fr")) + " FROM documents GROUP BY 1",
    "unpivot_labels": "SELECT doc_id, 'quality' AS kind, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels",
    "top_tokens_per_lang": f"WITH {_WORDS} SELECT lang, token, count(*) AS n, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, token) AS rank FROM bywords GROUP BY lang, token QUALIFY rank <= 25",
    "vocab_set_ops": f"WITH {_WORDS}, e AS (SELECT DISTINCT token FROM bywords WHERE lang = 'en'), f AS (SELECT DISTINCT token FROM bywords WHERE lang = 'fr') SELECT 'both' AS part, count(*) AS n FROM (FROM e INTERSECT FROM f) UNION ALL SELECT 'either', count(*) FROM (FROM e UNION FROM f) UNION ALL SELECT 'english', count(*) FROM (FROM e EXCEPT FROM f) UNION ALL SELECT 'french', count(*) FROM (FROM f EXCEPT FROM e)",
    "count_changes": f"{_SC} SELECT coalesce(a.token, b.token) AS token, coalesce(a.n, 0) AS old, coalesce(b.n, 0) AS new, coalesce(b.n, 0) - coalesce(a.n, 0) AS change FROM (SELECT * FROM sc WHERE split = 'train') a FULL JOIN (SELECT * FROM sc WHERE split = 'valid') b ON a.token = b.token",
    "oov_tokens": f"{_SC}, tr AS (SELECT token FROM sc WHERE split = 'train'), te AS (SELECT token, n FROM sc WHERE split = 'test') SELECT te.token, te.n FROM te ANTI JOIN tr ON te.token = tr.token",
    "known_tokens": f"{_SC}, tr AS (SELECT token FROM sc WHERE split = 'train'), te AS (SELECT token, n FROM sc WHERE split = 'test') SELECT te.token, te.n FROM te SEMI JOIN tr ON te.token = tr.token",
    "option_grid": "SELECT lang, s AS start, o AS option FROM (SELECT DISTINCT lang FROM documents) d, (VALUES ('sp'), ('unsp')) a(s), (VALUES ('nosamp'), ('samp'), ('train')) b(o)",
    "length_bands": f"WITH {L.SENTS}, {L.CHUNKS}, {L.COUNTS} SELECT CASE WHEN length(token) <= 2 THEN 'short' WHEN length(token) <= 8 THEN 'token' ELSE 'long' END AS band, count(*) AS types, CAST(sum(n) AS BIGINT) AS tokens FROM counts GROUP BY 1",
    "range_join": "WITH r AS (SELECT p_size, floor(min(p_retailprice) / 100) AS low, floor(min(p_retailprice) / 100 + 5) AS high FROM part GROUP BY 1) SELECT p_size, count(*) AS n FROM r JOIN events ON value BETWEEN low AND high GROUP BY 1",
    "asof_snapshot": "WITH s AS (SELECT user_id, ts, max(value) AS latest FROM events WHERE event_type = 'purchase' GROUP BY 1, 2) SELECT e.event_id, e.user_id, s.latest FROM events e ASOF LEFT JOIN s ON e.user_id = s.user_id AND e.ts >= s.ts",
    "stem_pairs": f"WITH {L.SENTS}, {L.CHUNKS} SELECT substr(chunk, 1, 6) AS stem, count(*) AS members, count(*) * (count(*) - 1) // 2 AS pairs FROM (SELECT DISTINCT chunk FROM chunks WHERE length(chunk) > 6) x GROUP BY 1 HAVING count(*) > 1",
    "lateral_spans": "SELECT substr(p_name, i - j + 1, j) AS token, count(*) AS n FROM part, unnest(range(1, length(p_name) + 1)) AS a(i), unnest(range(1, least(i, 3) + 1)) AS b(j) GROUP BY 1",
    "star_weighted_tokens": "SELECT r_name, token, CAST(sum(q) AS DOUBLE) AS quantity FROM (SELECT r_name, unnest(string_split(p_name, ' ')) AS token, CAST(l_quantity AS DECIMAL(18, 2)) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey) x GROUP BY 1, 2",
    "order_drift": "WITH m AS (SELECT CAST(date_trunc('month', o_orderdate) AS DATE) AS month, o_orderpriority, count(*) AS n FROM orders GROUP BY 1, 2) SELECT month, o_orderpriority, n, n - lag(n) OVER w AS change, CAST(sum(n) OVER (w ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running, round(avg(n) OVER (w ROWS 2 PRECEDING), 6) AS mean3 FROM m WINDOW w AS (PARTITION BY o_orderpriority ORDER BY month)",
    "chunk_percentiles": f"WITH {L.SENTS}, {L.CHUNKS} SELECT CAST(quantile_cont(length(chunk), 0.5) AS DOUBLE) AS p50, CAST(quantile_cont(length(chunk), 0.9) AS DOUBLE) AS p90, (SELECT chunk FROM chunks ORDER BY length(chunk) DESC, chunk DESC LIMIT 1) AS longest, count(DISTINCT chunk) AS types FROM chunks",
    "event_count_maps": """SELECT user_id, count(*) FILTER (event_type = 'purchase') AS purchases, count(*) FILTER (event_type = 'view') AS views,
CASE WHEN count(*) FILTER (event_type = 'error') > 0 THEN CAST(count(*) FILTER (event_type = 'error') AS DOUBLE) / count(*) END AS error_share,
string_agg(DISTINCT coalesce(event_type, ''), ',' ORDER BY coalesce(event_type, '')) AS types FROM events GROUP BY user_id""",
    "vocabulary_sizes": f"""WITH {_WORDS} SELECT coalesce(lang, '') AS lang, count(DISTINCT token) AS tokens, TRUE AS sketch_near FROM bywords GROUP BY 1
UNION ALL SELECT '*', count(DISTINCT token), TRUE FROM bywords""",
    "props_by_hour": "SELECT hour(ts) AS hour, CAST(sum(CAST(props->>'$.k' AS INT)) AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1",
    "keyed_sample": f"SELECT doc_id, source FROM documents WHERE {uniform_sql(chr(39) + 'pilot' + chr(39), 'doc_id')} < 0.1e0",
    "stream_token_counts": "SELECT CAST(ts AS DATE) AS day, event_type AS token, count(*) AS n FROM events GROUP BY 1, 2",
    "event_sliding": "SELECT CAST(ts AS DATE) - CAST(k AS INTEGER) AS day, event_type AS token, count(*) AS n FROM events, (VALUES (0), (1)) t(k) GROUP BY 1, 2",
    "event_sessions": "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM g), c AS (SELECT user_id, s, count(*) AS n FROM s GROUP BY 1, 2) SELECT user_id, count(*) AS sessions, max(n) AS longest FROM c GROUP BY 1",
    "event_interval_join": "SELECT a.event_type, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR AND a.event_id <> b.event_id GROUP BY 1",
    "late_events": "WITH a AS (SELECT ts, ts + to_minutes(event_id % 180) AS arrival FROM events), s AS (SELECT ts, max(ts) OVER (ORDER BY arrival ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS high FROM a) SELECT count(*) AS rows, count(*) FILTER (WHERE ts < high - INTERVAL 1 HOUR) AS late FROM s",
}

QUERIES = {
    f.__name__: f
    for f in (
        cache_lru_contents, cache_lru_replayed, cache_fifo_replayed, cache_stats, cache_reuse_gaps, softmax_decoder, averaging_encoder, metric_f1, metric_f1_by_class, metric_logloss, metric_runs,
        metric_select_epoch, metric_mark_best, twin_unsegmented, metric_border_f1, metric_oov, metric_cut_profile, metric_loglik, metric_entropy, metric_flip, split_by_source, split_by_hash,
        split_balanced, page_titles, stem_consistency, rollup_tokens, cube_scores, grouping_sets_events, pivot_scores, unpivot_labels, top_tokens_per_lang, vocab_set_ops, count_changes, oov_tokens,
        known_tokens, option_grid, length_bands, range_join, asof_snapshot, stem_pairs, lateral_spans, star_weighted_tokens, order_drift, chunk_percentiles, props_by_hour, event_count_maps, vocabulary_sizes, keyed_sample,
        stream_token_counts, event_sliding, event_sessions, event_interval_join, late_events, stream_best_cuts, scores_role, scores_title, scores_title_twin, ablation_options, doubled_cache, compare_cuts, baseline_scores, stem_change, encoder_swap,
        cache_sweep, initial_vocabulary, prior_sweep,
    )
}
