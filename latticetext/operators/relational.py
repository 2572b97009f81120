"""Joins, aggregates, windows and set operations around tokens and events, as compositions of built-in operators."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from latticetext.plans.rules import sized


def semi_join(left: DataFrame, right: DataFrame, on: list[str]) -> DataFrame:
    return left.join(sized(right.select(*on).distinct()), on, "left_semi")


def anti_join(left: DataFrame, right: DataFrame, on: list[str]) -> DataFrame:
    return left.join(sized(right.select(*on).distinct()), on, "left_anti")


def count_changes(before: DataFrame, after: DataFrame) -> DataFrame:
    """(token, old, new, change) of every token that either side has: a full outer join of two count tables."""
    rows = before.select("token", F.col("n").alias("old")).join(after.select("token", F.col("n").alias("new")), "token", "full")
    old, new = F.coalesce("old", F.lit(0)), F.coalesce("new", F.lit(0))
    return rows.select("token", old.alias("old"), new.alias("new"), (new - old).alias("change"))


def grid(*axes: DataFrame) -> DataFrame:
    """Every combination of small option tables."""
    out = axes[0]
    for a in axes[1:]:
        out = out.crossJoin(F.broadcast(a))
    return out


def band_join(rows: DataFrame, bands: DataFrame, value: Column) -> DataFrame:
    """rows with the bands (low, high, band) that hold value, both ends included: a range join against a small table."""
    return rows.withColumn("_v", value).join(sized(bands), (F.col("_v") >= F.col("low")) & (F.col("_v") <= F.col("high"))).drop("_v")


def range_join(points: DataFrame, ranges: DataFrame, point: str, low: str, high: str, width: int) -> DataFrame:
    """points inside [low, high], for tables of any size: both are dealt by bins of `width`, so no row meets all others."""
    p = points.withColumn("_bin", F.floor(F.col(point) / width))
    r = ranges.withColumn("_bin", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return p.join(r, "_bin").filter((F.col(point) >= F.col(low)) & (F.col(point) <= F.col(high))).drop("_bin")


def asof_join(events: DataFrame, snapshots: DataFrame, time: str, value: str, by: list[str], slice_: str = "month") -> DataFrame:
    """events with the value of the latest snapshot (by, time, value) at or before them; a snapshot counts before an event of its time.

    Both tables are dealt by key and time slice and joined by one sorted window each; what a slice starts with comes from a window over
    slices, of which there are few. A key that holds most rows is so spread over its slices.
    """
    cut = F.date_trunc(slice_, F.col(time))
    e = events.select("*", F.lit(1).alias("_kind"), F.lit(None).cast(snapshots.schema[value].dataType).alias("_v"))
    names = [c for c in events.columns if c not in (time, *by)]
    s = snapshots.select(*by, time, *[F.lit(None).cast(events.schema[c].dataType).alias(c) for c in names], F.lit(0).alias("_kind"), F.col(value).alias("_v"))
    both = e.unionByName(s.select(e.columns)).withColumn("_slice", cut)
    last = both.filter("_kind = 0").groupBy(*by, "_slice").agg(F.max_by("_v", time).alias("_last"))
    slices = both.select(*by, "_slice").distinct().join(last, [*by, "_slice"], "left")
    earlier = Window.partitionBy(*by).orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1)
    start = slices.select(*by, "_slice", F.last("_last", ignorenulls=True).over(earlier).alias("_start"))
    inside = Window.partitionBy(*by, "_slice").orderBy(time, "_kind").rowsBetween(Window.unboundedPreceding, 0)
    rows = both.withColumn("_seen", F.last("_v", ignorenulls=True).over(inside)).filter("_kind = 1")
    return rows.join(start, [*by, "_slice"], "left").select(*events.columns, F.coalesce("_seen", "_start").alias(value))


def interval_join(predictions: DataFrame, labels: DataFrame, key: str, time: str, hours: int = 1) -> DataFrame:
    """Predictions with the labels of the same key that come within so many hours; both may be streams with watermarks."""
    late = labels.select(F.col(key).alias("_k"), F.col(time).alias("_t"), *[c for c in labels.columns if c not in (key, time)])
    return predictions.join(late, (F.col(key) == F.col("_k")) & (F.col("_t") >= F.col(time)) & (F.col("_t") <= F.col(time) + F.expr(f"INTERVAL {hours} HOURS"))).drop("_k")


def stem_pairs(chunks: DataFrame, stem: int = 6) -> DataFrame:
    """(stem, members, pairs): chunks of one stem, and how many pairs they would make; the pairs themselves aren't listed."""
    rows = chunks.select("chunk").distinct().filter(F.length("chunk") > stem).groupBy(F.substring("chunk", 1, stem).alias("stem")).agg(F.count("*").alias("members"))
    return rows.filter("members > 1").withColumn("pairs", (F.col("members") * (F.col("members") - 1) / 2).cast("long"))


def salted_sum(df: DataFrame, key: str, value: str, salts: int = 16) -> DataFrame:
    """(key, total) where one key may hold most rows and the sum can't be combined before the shuffle, e.g. of window results."""
    part = df.withColumn("_salt", F.pmod(F.xxhash64(F.struct("*")), F.lit(salts))).groupBy(key, "_salt").agg(F.sum(value).alias("_s"))
    return part.groupBy(key).agg(F.sum("_s").alias("total"))


def top_per_group(df: DataFrame, group: list[str], order: list[Column], k: int) -> DataFrame:
    """The first k rows of each group, with their rank; partial ranks are cut to k before the shuffle."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*group).orderBy(*order))).filter(F.col("rank") <= k)


def keyed_sample(df: DataFrame, key: Column, share: float) -> DataFrame:
    """Rows whose keyed uniform is below share: the same rows on every run."""
    return df.filter(key < share)


def count_maps(df: DataFrame, key: str, name: str, known: list[str]) -> DataFrame:
    """(key, counts, shares): maps from name to its count and to its share; names in known are there even with a count of zero.

    A map has an entry for each different name of its key, so names must be few; rows are counted before they meet. Null names count as ''."""
    pairs = df.groupBy(key, F.coalesce(F.col(name), F.lit("")).alias("_name")).agg(F.count("*").alias("_n"))
    seen = pairs.groupBy(key).agg(F.map_from_entries(F.collect_list(F.struct("_name", "_n"))).alias("_seen"), F.sum("_n").alias("_all"))
    zeros = F.create_map(*(x for k in known for x in (F.lit(k), F.lit(0).cast("long"))))
    missing = F.map_filter(zeros, lambda k, _: ~F.map_contains_key(F.col("_seen"), k))
    counts = seen.select(key, F.map_concat("_seen", missing).alias("counts"), "_all")
    return counts.select(key, "counts", F.transform_values("counts", lambda _, n: n / F.col("_all")).alias("shares"))


def sketched_distinct(df: DataFrame, key: str, value: str, bits: int = 14) -> DataFrame:
    """(key, sketch, estimate): a sketch of 2 ** bits registers for each key, so a shuffle moves sketches and not values; relative error some 1.04 / 2 ** (bits / 2)."""
    return df.groupBy(key).agg(F.hll_sketch_agg(value, bits).alias("sketch")).withColumn("estimate", F.hll_sketch_estimate("sketch"))
