"""The experiments, on the given tables: tasks, the methods compared, and tables of scores."""

from __future__ import annotations

import functools
import threading
from collections.abc import Callable, Iterable
from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticetext.config import Config, SmoothingPriors
from latticetext.operators import chunks as C
from latticetext.operators import dictionary, gibbs, lattice, metrics, subword
from latticetext.operators.lm import NestedUnigramModel, token_counts
from latticetext.plans import joint
from latticetext.plans.splits import split_balanced, split_by_hash, split_by_source
from latticetext.sources import tables as S
from latticetext.sources.store import staged

TASK = ["sent_id", "text", "label", "split"]
#: Trainings that run at once.
BESIDE = 6


def _capped(df: DataFrame) -> DataFrame:
    spaced = ["spaced"] if "spaced" in df.columns else []
    return df.select(F.col("sent_id").cast("long").alias("sent_id"), "text", F.col("label").cast("int").alias("label"), "split", *spaced)


def task(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, int]:
    """(sent_id, text, label, split), and the number of classes."""
    docs = lambda: S.labelled_documents(spark, sf_dir).withColumn("sent_id", F.col("doc_id"))
    if name in ("three_way", "three_way_en", "three_way_twin"):
        rows = docs().withColumn("label", F.when(F.col("toxic") == 1, 2).otherwise(F.col("quality")))
        rows = rows.filter("lang = 'en'") if name == "three_way_en" else rows
        rows = split_by_source(rows)
        return _capped(S.unsegmented_twin(rows) if name.endswith("twin") else rows), 3
    if name == "role":
        rows = S.conversation_corpus(spark, sf_dir).withColumn("sent_id", S.sentence_id(F.col("conv_id"), F.col("turn")))
        return _capped(split_by_hash(rows, ["conv_id"])), 3
    if name == "balanced":
        return _capped(split_balanced(docs().withColumn("label", F.col("quality")), ["doc_id"])), 2
    if name == "hotel":
        return _capped(split_by_hash(S.unsegmented_twin(docs()).withColumn("label", F.col("quality")), ["doc_id"])), 2
    if name in ("title", "title_twin"):
        rows = S.page_titles(spark, sf_dir)
        rows = S.unsegmented_twin(rows) if name.endswith("twin") else rows
        label = F.array_position(F.array(*[F.lit(x) for x in ("de", "en", "es", "fr")]), F.col("lang")).cast("int") - 1
        return _capped(split_by_hash(rows.withColumns({"label": label, "sent_id": F.col("page_id")}).filter("label >= 0"), ["page_id"])), 4
    if name in ("language", "language_twin"):
        rows = S.documents_corpus(spark, sf_dir).join(S.load_table(spark, sf_dir, "documents", "doc_id", "lang", "source"), "doc_id")  # every line
        label = F.array_position(F.array(*[F.lit(x) for x in ("de", "en", "es", "fr")]), F.col("lang")).cast("int") - 1
        rows = split_by_source(rows.withColumn("label", label))
        return _capped(S.unsegmented_twin(rows) if name.endswith("twin") else rows), 4
    if name == "event5":
        kinds = F.array(*[F.lit(x) for x in sorted(r[0] for r in S.load_table(spark, sf_dir, "events", "event_type").distinct().collect())])
        rows = S.load_table(spark, sf_dir, "events")
        text = F.concat_ws(" ", F.concat(F.lit("k"), F.get_json_object("props", "$.k")), F.concat(F.lit("v"), F.floor(F.col("value") / 10).cast("string")))
        rows = rows.select(F.col("event_id").alias("sent_id"), text.alias("text"), (F.array_position(kinds, F.col("event_type")) - 1).alias("label"))
        return _capped(split_balanced(rows, ["sent_id"])), 5
    raise ValueError(f"unknown task {name!r}")


def parts(df: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    df = staged(df.select(*TASK, *[c for c in ("spaced",) if c in df.columns]), "task")
    return tuple(df.filter(F.col("split") == s) for s in ("train", "valid", "test"))  # type: ignore[return-value]


def boundary_of(name: str) -> str:
    return "none" if name.endswith("twin") or name == "hotel" else "whitespace"


class Once:
    """What make() gives, made when first asked for, whichever thread asks."""

    def __init__(self, make: Callable):
        self.make, self.lock, self.held = make, threading.Lock(), []

    def __call__(self):
        with self.lock:
            if not self.held:
                self.held.append(self.make())
            return self.held[0]


def subword_model(train: DataFrame, config: Config) -> subword.SubwordModel:
    places = C.to_chunks(train, config.lattice.boundary)
    return subword.fit_subword_unigram(C.distinct_chunks(places), config.subword.vocab_size, config.lattice.max_len)


def run_method(train: DataFrame, valid: DataFrame, labels: int, method: str, config: Config, pieces: Callable[[], subword.SubwordModel] | None = None) -> joint.JointModel:
    """dictionary, characters, subword, subword_samp, byte_pair, joint_sp, joint_unsp; and joint_*_samp, joint_*_nosamp, joint_*_x2.

    pieces: gives the subword model of train where several methods share it.
    """
    boundary = config.lattice.boundary
    if method == "dictionary":
        if boundary == "whitespace":
            return joint.fit_fixed(train, valid, dictionary.cut_whitespace, config, labels)
        words = joint.words_of(train, config.lattice.max_len)
        return joint.fit_fixed(train, valid, lambda df: _cut_with(df, boundary, lambda c: dictionary.cut_longest_match(c, words, config.lattice.max_len)), config, labels)
    if method == "characters":
        return joint.fit_fixed(train, valid, dictionary.cut_characters, config, labels)
    places = C.to_chunks(train, boundary)
    if method == "subword" and config.subword.kind == "byte_pair":
        method = "byte_pair"
    if method in ("subword", "subword_samp"):
        model = pieces() if pieces else subword_model(train, config)
        cutter = lambda df: _cut_with(df, boundary, lambda c: subword.cut_subword(c, model))

        def sampler(df: DataFrame, epoch: int) -> DataFrame:
            at = C.to_chunks(df, boundary)
            drawn = subword.sample_subword(at, model, config.train.seed, epoch, config.subword.theta, config.subword.nbest)
            rows = drawn.groupBy("sent_id").agg(F.array_sort(F.collect_list(F.struct("pos", "cut"))).alias("c"))
            return rows.select("sent_id", F.flatten(F.transform("c", lambda x: x["cut"])).alias("tokens"))

        vocabulary = [r["token"] for r in model.probs.orderBy("token").collect()]  # as many as config.subword.vocab_size
        return joint.fit_fixed(train, valid, cutter, config, labels, sampler if method == "subword_samp" else None, vocabulary)
    if method == "byte_pair":
        merges = subword.fit_byte_pair(C.distinct_chunks(places), config.subword.vocab_size)
        return joint.fit_fixed(train, valid, lambda df: _cut_with(df, boundary, lambda c: subword.cut_byte_pair(c, merges)), config, labels)
    _, kind, *rest = method.split("_")
    option = rest[0] if rest and rest[0] != "x2" else "train"
    size = config.cache.size * (2 if "x2" in rest else 1)
    return joint.fit_joint(train, valid, config.with_(init={"kind": kind}, train={"option": option}, cache={"size": size}), labels)


def _cut_with(df: DataFrame, boundary: str, cut) -> DataFrame:
    at = C.to_chunks(df, boundary)
    whole = C.reassemble(at, staged(cut(C.distinct_chunks(at)), "cuts"))
    return df.select("sent_id").join(whole, "sent_id", "left").select("sent_id", F.coalesce("tokens", lattice.Empty("string")).alias("tokens"))


def beside(work: Callable, jobs: Iterable) -> list:
    """What work gives of each job, in order; trainings that don't know of each other run at once, as each is one task after another."""
    with ThreadPoolExecutor(BESIDE) as pool:
        return list(pool.map(inheritable_thread_target(work), jobs))


def score_table(spark: SparkSession, sf_dir: str, tasks: Iterable[str], methods: Iterable[str], config: Config, runs: int | None = None) -> DataFrame:
    """(task, method, option, run, metric, value): test scores of every method on every task and run."""

    def scored(name: str, split: tuple[DataFrame, ...], labels: int, method: str, run: int, pieces: Once) -> list[tuple]:
        train, valid, test = split
        model = run_method(train, valid, labels, method, config.with_(train={"seed": run}, lattice={"boundary": boundary_of(name)}), pieces)
        pred = joint.evaluate(model, test)
        score = metrics.f1_scores(pred).crossJoin(metrics.log_loss(pred)).first()
        option = method.rsplit("_", 1)[1] if method.endswith("samp") and method.startswith("joint") else "train" if method.startswith("joint") else "-"
        return [(name, method, option, run, m, float(score[m])) for m in ("macro", "micro", "weighted", "loss") if score and score[m] is not None]

    jobs = []
    for name in tasks:
        df, labels = task(spark, sf_dir, name)
        split = parts(df)
        pieces = Once(functools.partial(subword_model, split[0], config.with_(lattice={"boundary": boundary_of(name)})))  # the same for all runs
        jobs += [(name, split, labels, method, run, pieces) for method in methods for run in range(runs or config.train.runs)]
    rows = [r for some in beside(lambda job: scored(*job), jobs) for r in some]
    return spark.createDataFrame(rows, "task string, method string, option string, run int, metric string, value double")


def pivoted(scores: DataFrame, metric: str = "macro") -> DataFrame:
    """A row for each method, a column for each task, mean over runs."""
    return scores.filter(F.col("metric") == metric).groupBy("method").pivot("task").agg(F.round(F.avg("value"), 2))


def cache_sweep(spark: SparkSession, sf_dir: str, name: str, config: Config, factors: tuple[float, ...] = (0.125, 0.25, 0.5, 1, 2)) -> DataFrame:
    """(size, macro): test score by cache size, in multiples of the initial vocabulary."""
    df, labels = task(spark, sf_dir, name)
    train, valid, test = parts(df)
    config = config.with_(lattice={"boundary": boundary_of(name)})
    lm, cuts = gibbs.init_from_dictionary(train, joint.initial_cut(train, config), config.priors, config.lattice.max_len)
    cuts, v = staged(cuts, "cuts"), lm.vocabulary_size()

    def scored(size: int) -> tuple[int, float]:
        model = joint.fit_joint(train, valid, config.with_(cache={"size": size}), labels, (lm.tokens, cuts))
        return size, joint.macro_f1(model, test)

    rows = beside(scored, [max(1, int(v * f)) for f in factors])
    return spark.createDataFrame(rows, "size int, macro double")


def initial_vocabulary(spark: SparkSession, sf_dir: str, names: Iterable[str], config: Config) -> DataFrame:
    """(task, sp, unsp): different tokens of the initial model."""
    rows = []
    for name in names:
        train = parts(task(spark, sf_dir, name)[0])[0]
        c = config.with_(lattice={"boundary": boundary_of(name)})
        sp, _ = gibbs.init_from_dictionary(train, joint.initial_cut(train, c), c.priors, c.lattice.max_len)
        un, _ = gibbs.pretrain_unsupervised(train, c.priors, c.init.epochs, c.init.seed_cut, c.lattice.boundary, "minibatch", c.gibbs.batches, 0, c.lattice.max_len)
        rows.append((name, sp.vocabulary_size(), un.vocabulary_size()))
    return spark.createDataFrame(rows, "task string, sp int, unsp int")


def prior_sweep(corpus: DataFrame, values: tuple[float, ...] = (0.1, 1.0, 10.0), config: Config = Config(), seed: int = 0) -> DataFrame:
    """(alpha, beta, gamma, unseen): the share of drawn tokens that the counts don't hold, as one of the base measures' weights changes."""
    spark, max_len, rows = corpus.sparkSession, config.lattice.max_len, []
    counts = staged(token_counts(dictionary.cut_whitespace(corpus)), "counts")
    places = C.to_chunks(corpus)
    settings = {tuple(v if k == j else 1.0 for k in range(3)) for j in range(3) for v in values}
    for weights in sorted(settings):
        model = NestedUnigramModel.from_counts(counts, SmoothingPriors(*weights))
        drawn = gibbs.sampled_places(places, model, seed, 1, ["sent_id", "pos"], max_len)
        r = metrics.oov_rate(counts, token_counts(drawn.select(F.col("cut").alias("tokens")))).first()
        rows.append((*weights, float(r["rate"])))
    return spark.createDataFrame(rows, "alpha double, beta double, gamma double, unseen double")


def stem_change(train: DataFrame, valid: DataFrame, test: DataFrame, labels: int, config: Config, stem: int = 6) -> DataFrame:
    """(lm, pairs, alike, share): stem_consistency() of the cuts under a joint model's initial and updated counts."""
    model, out = joint.fit_joint(train, valid, config, labels), None
    old, new = (C.to_chunks(df, config.lattice.boundary) for df in (train, test))
    every = C.distinct_chunks(old.unionByName(new)).select("chunk")
    for lm in ("initial", "updated"):
        counts = model.initial if lm == "initial" else model.counts
        cuts = lattice.best_cut(lattice.model_lattices(every, NestedUnigramModel.from_counts(counts, config.priors), config.lattice.max_len), config.lattice.max_len)
        one = stem_consistency(old, new, staged(cuts, "cuts"), stem).select(F.lit(lm).alias("lm"), "*")
        out = one if out is None else out.unionByName(one)
    return out


def stem_mates(places: DataFrame, stem: int = 6) -> DataFrame:
    """(chunk) of (split, chunk): training and test-only chunks whose first characters a chunk of the other kind has too. No others make a pair."""
    held = lambda split: F.max(F.coalesce(F.col("split") == split, F.lit(False)))
    each = places.filter(F.length("chunk") > stem).groupBy("chunk").agg(held("train").alias("old"), held("test").alias("tested")).filter("old or tested")
    each = staged(each.select("chunk", "old", F.substring("chunk", 1, stem).alias("stem")), "stems")
    shared = each.groupBy("stem").agg(F.min("old").alias("a"), F.max("old").alias("b")).filter("a <> b").select("stem")
    return staged(each.join(shared, "stem", "left_semi").select("chunk"), "mates")


def stem_consistency(train: DataFrame, test: DataFrame, cuts: DataFrame, stem: int = 6) -> DataFrame:
    """(pairs, alike, share): test-only chunks and training chunks of one stem whose cuts have a border at the stem's end or both lack it."""
    ends = F.aggregate("cut", F.array().cast("array<int>"), lambda a, t: F.array_append(a, F.coalesce(F.element_at(a, F.when(F.size(a) > 0, -1)), F.lit(0)) + F.length(t)))
    borders = cuts.select("chunk", F.array_join(F.filter(ends, lambda e: e < stem).cast("array<string>"), ",").alias("b"), F.substring("chunk", 1, stem).alias("stem")).filter(F.length("chunk") > stem)
    known = train.select("chunk").distinct()
    old = borders.join(known, "chunk", "left_semi").groupBy("stem", "b").agg(F.count("*").alias("n"))
    new = borders.join(test.select("chunk").distinct().join(known, "chunk", "left_anti"), "chunk", "left_semi").groupBy("stem", "b").agg(F.count("*").alias("m"))
    total = old.groupBy("stem").agg(F.sum("n").alias("all_n")).join(new.groupBy("stem").agg(F.sum("m").alias("all_m")), "stem").agg(F.coalesce(F.sum(F.col("all_n") * F.col("all_m")), F.lit(0)).alias("pairs"))
    alike = old.join(new, ["stem", "b"]).agg(F.coalesce(F.sum(F.col("n") * F.col("m")), F.lit(0)).alias("alike"))
    return total.crossJoin(alike).select("pairs", "alike", F.when(F.col("pairs") > 0, F.col("alike") / F.col("pairs")).otherwise(0.0).alias("share"))
