"""Mixing sources to target weights by capped water-filling.

Sources share a budget of words by weight. One whose share would be more than it holds, taken `cap` times, stops there; what
it leaves is shared again by weight, until none is above. All that the rounds pass on is one number, words for each unit of
weight. A source is then taken whole as often as its target allows. The rest is filled in seeded order of its documents:
whole buckets of about BUCKET documents while they fit, and in the one bucket where the rest ends, the documents that still
fit; one more when that comes nearer. So a source ends within half its target bucket's smallest left document.

Cases: a null text has no words, a null source is a source of its own and comes last; a source without words has target 0;
equal rows are one entry with their number, of which any part may be taken once more, so many equal rows don't move a source off
its target; null ids are ids like any other; ties in the seeded order go by doc_id and row; a very long text is one row whose words
are counted in place; an empty table gives an empty table; other columns are kept by mixed_documents(), whatever their names.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from latticetext.llm.common import WORD, Stage, row_key

BUCKET = 1_000
#: Sources up to this many are broadcast (under 100 bytes each); beyond, the tables are joined by shuffle.
BROADCAST_SOURCES = 10_000


def _same(a, b):
    return a.eqNullSafe(b)


def source_targets(units: DataFrame, weights: tuple[float, ...], share: float, cap: float) -> DataFrame:
    """(source, source_size, n, weight, target) of units (source, words)."""
    sums = units.groupBy("source").agg(F.sum("words").alias("source_size"), F.count("*").alias("n"))
    stage = Stage(units.sparkSession, "sources")
    # the place of each source in order: ranges of sources are numbered by themselves, and what lies before a range is added
    ranged = stage.keep(sums.repartitionByRange(F.col("source").isNull(), "source").withColumn("range", F.spark_partition_id()))
    before = F.sum("count").over(Window.orderBy("range").rowsBetween(Window.unboundedPreceding, -1))
    offsets = ranged.groupBy("range").count().select("range", F.coalesce(before, F.lit(0)).alias("offset"))  # a row for each range
    inside = F.row_number().over(Window.partitionBy("range").orderBy(F.col("source").asc_nulls_last())) - 1
    numbered = ranged.withColumn("inside", inside).join(offsets, "range").withColumn("rank", F.col("inside") + F.col("offset"))
    ordered = numbered.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("rank") % len(weights) + 1).cast("int")))
    ordered = stage.keep(ordered.select("source", "source_size", "n", "weight"))
    budget = share * (ordered.agg(F.sum("source_size")).first()[0] or 0)
    most, level = F.col("source_size") * F.lit(float(cap)), 0.0
    while True:
        full = F.col("weight") * F.lit(level) >= most if level else F.lit(False)
        spent, open_weight = ordered.agg(F.sum(F.when(full, most).otherwise(0.0)), F.sum(F.when(full, 0.0).otherwise(F.col("weight")))).first()
        if not open_weight:
            break
        then = (budget - (spent or 0.0)) / open_weight
        if not then > level:
            break
        level = then
    target = F.least(F.col("weight") * F.lit(float(level)), most) if level else F.lit(0.0)
    return ordered.withColumn("target", target.cast("double"))


_NAMES = ["row", "doc_id", "source", "size", "many", "source_size", "target", "copies", "plus"]


def _fill(f: pd.DataFrame) -> pd.DataFrame:
    """The bucket in which a source's rest ends: rows that fit in seeded order, then the nearer of one more or none."""
    f = f.sort_values(["r", "doc_id", "row"], kind="stable")
    left, size, many = float(f["left"].iloc[0]), f["size"].to_numpy(), f["many"].to_numpy()
    plus = np.zeros(len(f), np.int64)
    for i, (w, m) in enumerate(zip(size.tolist(), many.tolist())):
        if 0 < w <= left:
            plus[i] = min(m, int(left // w))
            left -= int(plus[i]) * w
    open_ = np.flatnonzero((plus < many) & (size > 0))
    if len(open_) and size[i := open_[size[open_].argmin()]] < 2 * left:
        plus[i] += 1
    return f.assign(plus=plus)[_NAMES]


def mix_plan(docs: DataFrame, weights: tuple[float, ...] = (5, 2, 1), share: float = 1.5, cap: float = 2.0, seed: int = 42) -> DataFrame:
    """(row, doc_id, source, size, many, source_size, target, copies, plus): how often each of `many` equal rows is taken, and how many of
    them once more; row is row_key() of the whole row."""
    stage = Stage(docs.sparkSession, "mixing")
    size = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")
    units = docs.select(row_key(*docs.columns).alias("row"), "doc_id", "source", size.alias("size"))
    units = stage.keep(units.groupBy("row", "doc_id", "source", "size").agg(F.count("*").alias("many")))
    units = units.withColumn("words", F.col("size") * F.col("many"))
    targets = stage.keep(source_targets(units, weights, share, cap)).withColumnRenamed("source", "of")
    few = targets.count() <= BROADCAST_SOURCES
    side = F.broadcast(targets) if few else targets
    buckets = F.greatest(F.lit(1), F.ceil(F.col("n") / BUCKET)).cast("long")
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    r = F.xxhash64(F.lit(seed), "row")
    rows = units.join(side, _same(units["source"], targets["of"])).withColumns({"copies": whole, "r": r}).withColumn("bucket", F.pmod("r", buckets))
    rest = F.col("target") - F.col("copies") * F.col("source_size")
    sums = rows.groupBy("source", "bucket").agg(F.sum("words").alias("held"), F.first(rest).alias("rest"))
    before = F.coalesce(F.sum("held").over(Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    filled = sums.withColumn("left", F.col("rest") - before).select(F.col("source").alias("of2"), F.col("bucket").alias("bucket2"), "left", "held")
    filled = stage.keep(filled)
    met = rows.join(filled, _same(rows["source"], filled["of2"]) & (rows["bucket"] == filled["bucket2"]))
    ends = (F.col("left") > 0) & (F.col("left") < F.col("held"))
    plain = met.filter(~ends).withColumn("plus", F.when((F.col("left") > 0) & (F.col("left") >= F.col("held")), F.col("many")).otherwise(F.lit(0))).select(*_NAMES)
    last = met.filter(ends).groupBy("source", "bucket").applyInPandas(_fill, "row long, doc_id long, source string, size long, many long, source_size long, target double, copies long, plus long")
    return plain.unionByName(last)


def mix_counts(docs: DataFrame, **options) -> DataFrame:
    """(doc_id, size, source_size, target, taken) of every row."""
    each = mix_plan(docs.select("doc_id", "text", "source"), **options).withColumn("i", F.explode(F.sequence(F.lit(1).cast("long"), F.col("many"))))
    times = F.col("copies") + (F.col("i") <= F.col("plus")).cast("long")
    return each.select("doc_id", "size", "source_size", "target", (times * F.col("size")).alias("taken"))


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The documents as often as they are taken: rows with all their columns, none for those left out."""
    names = docs.columns
    times = (F.col("copies") * F.col("many") + F.col("plus")).cast("int")
    plan = mix_plan(docs, **options).select("row", times.alias("times"), (F.col("many") > 1).alias("again")).filter("times > 0")
    rows = docs.select(row_key(*names).alias("row"), F.struct(*[F.col(f"`{c}`") for c in names]).alias("whole"))
    met = rows.join(plan.hint("shuffle_hash"), "row")
    once = met.filter("not again").unionByName(met.filter("again").dropDuplicates(["row"]))
    return once.select(F.explode(F.array_repeat("whole", F.col("times"))).alias("whole")).select(*[F.col("whole").getField(c).alias(c) for c in names])
