"""The methods on streams: cuts with frozen counts, windowed token counts, an online model, and a bounded token list for each key."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from latticetext.operators import blocks, gibbs, kernel
from latticetext.operators.cache import TokenCache
from latticetext.operators.lm import token_counts


def stream_corpus(spark: SparkSession, path: str, schema: str, fmt: str = "parquet", files: int = 1) -> DataFrame:
    """A folder as a stream, so many files at a time."""
    return spark.readStream.schema(schema).format(fmt).option("maxFilesPerTrigger", files).load(path)


def stream_cut(stream: DataFrame, counts: kernel.Counts | blocks.Known, max_len: int = 8) -> DataFrame:
    """The stream with column tokens: best cuts of `text`. Without state, so it restarts anywhere."""
    from latticetext.functions.surface import best_cut_udf

    return stream.withColumn("tokens", best_cut_udf(counts, max_len)("text"))


def stream_token_counts(stream: DataFrame, time: str, token: str, length: str, slide: str | None = None, watermark: str = "1 hour", session: bool = False) -> DataFrame:
    """(start, end, token, n): tumbling, sliding or session windows; rows later than the watermark are dropped. Works on tables too."""
    stream = stream.withColumn(time, F.col(time).cast("timestamp"))  # watermarks need an instant
    rows = stream.withWatermark(time, watermark) if stream.isStreaming else stream
    w = F.session_window(time, length) if session else F.window(time, length, slide) if slide else F.window(time, length)
    out = rows.groupBy(w.alias("w"), F.col(token).alias("token")).agg(F.count("*").alias("n"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "token", "n")


def stream_dedup(stream: DataFrame, time: str, keys: list[str], watermark: str = "1 hour") -> DataFrame:
    """The first of equal rows within the watermark."""
    return stream.withWatermark(time, watermark).dropDuplicatesWithinWatermark(keys) if stream.isStreaming else stream.dropDuplicates(keys)


def late_counter(events: DataFrame, arrival: str, time: str, watermark: str) -> DataFrame:
    """(rows, late): on a table, how many rows came after the watermark that the rows before them had raised.

    The running maximum is kept by hour of arrival, then inside the hour, so that no task sorts all rows.
    """
    from pyspark.sql import Window

    hour = F.date_trunc("hour", F.col(arrival))
    rows = events.select(F.col(arrival).alias("_a"), F.col(time).alias("_t"), hour.alias("_h"))
    by_hour = rows.groupBy("_h").agg(F.max("_t").alias("m"))
    before = by_hour.select("_h", F.max("m").over(Window.orderBy("_h").rowsBetween(Window.unboundedPreceding, -1)).alias("_before"))
    inside = F.max("_t").over(Window.partitionBy("_h").orderBy("_a").rowsBetween(Window.unboundedPreceding, -1))
    seen = rows.withColumn("_in", inside).join(F.broadcast(before), "_h").withColumn("_high", F.greatest("_in", "_before"))
    late = F.col("_t") < F.col("_high") - F.expr(f"INTERVAL {watermark}")
    return seen.agg(F.count("*").alias("rows"), F.coalesce(F.sum(late.cast("long")), F.lit(0)).alias("late"))


def update_model(batch: DataFrame, batch_id: int, path: str) -> None:
    """Merges a micro-batch's tokens (column tokens) into the counts under path; a batch that comes again changes nothing.

    Versions are whole tables named by batch id. The newest one below batch_id is the base, so a repeated batch writes the same again.
    """
    spark = batch.sparkSession
    fs_path = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = fs_path.getFileSystem(spark._jsc.hadoopConfiguration())
    found = [s.getPath().getName() for s in fs.listStatus(fs_path)] if fs.exists(fs_path) else []
    old = [int(n.split("=")[1]) for n in found if n.startswith("batch=") and int(n.split("=")[1]) < batch_id]
    new = token_counts(batch)
    merged = gibbs.merge_counts(spark.read.parquet(f"{path}/batch={max(old)}").select("token", "n"), new) if old else new
    merged.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")


def stream_update_lm(stream: DataFrame, path: str, checkpoint: str):
    """Starts folding a stream of cut texts into the counts under path."""
    return stream.writeStream.foreachBatch(lambda df, i: update_model(df, i, path)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def stream_cache(stream: DataFrame, key: str, time: str, token: str, size: int, policy: str = "lru") -> DataFrame:
    """(key, contents, hits, misses) after each micro-batch: a bounded token list for each key, as state of at most `size` tokens."""

    def work(k: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        cache = TokenCache(size, policy)
        if state.exists:
            held, cache.hits, cache.misses = state.get
            for t in json.loads(held):
                cache.slots[t] = len(cache.slots)
        rows = pd.concat(list(frames)).sort_values([time, token], kind="stable")
        for t in rows[token]:
            cache.touch(t)
        state.update((json.dumps(cache.contents()), cache.hits, cache.misses))
        yield pd.DataFrame([(k[0], cache.contents(), cache.hits, cache.misses)], columns=["key", "contents", "hits", "misses"])

    return stream.select(F.col(key).alias("key"), time, token).groupBy("key").applyInPandasWithState(work, "key long, contents array<string>, hits long, misses long", "held string, hits long, misses long", "update", GroupStateTimeout.NoTimeout)
