"""What the operators share: staged tables in the shared folder, words, row keys."""

from __future__ import annotations

import contextlib
import ctypes
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from latticetext.sources.store import shared_folder

#: A word: a run of anything but ASCII white space. bytes.split() cuts at the same six bytes.
WORD = r"[^\x20\x09-\x0D]+"


class Stage:
    """Tables written to the shared folder, so that a lost executor costs a task and no lineage."""

    def __init__(self, spark: SparkSession, what: str):
        self.spark, self.base, self.n = spark, f"{shared_folder(spark)}/{what}-{uuid.uuid4().hex}", 0

    def keep(self, df: DataFrame) -> DataFrame:
        self.n += 1
        path = f"{self.base}/{self.n}"
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._latticetext_path = path
        return out

    def drop(self, df: DataFrame) -> None:
        """Deletes a table that keep() gave and nothing will read again."""
        jvm, path = self.spark._jvm, df._latticetext_path
        where = jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(where, True)


def row_key(*cols: str) -> Column:
    """64 bits that equal rows share; null is a value of its own."""
    return F.xxhash64(*[F.col(f"`{c}`") for c in cols], *[F.col(f"`{c}`").isNull() for c in cols])


def in_blocks(rows: DataFrame, code: str, blocks: str, by: Column) -> DataFrame:
    """rows (code, blocks, ...) once for each block of their bucket, with key and side: the rows of one key are a meeting of two blocks
    (sides 0 and 1) or of a block with itself (side 2)."""
    own = rows.withColumn("own", F.pmod(by, F.col(blocks)).cast("int"))
    each = own.withColumn("with", F.explode(F.sequence(F.lit(0), F.col(blocks).cast("int") - 1)))
    key = F.when(F.col(blocks) == 1, F.col(code)).otherwise(F.xxhash64(code, F.least("own", "with"), F.greatest("own", "with")))
    side = F.when(F.col("own") == F.col("with"), 2).when(F.col("own") < F.col("with"), 0).otherwise(1)
    return each.withColumns({"key": key, "side": side.cast("byte")}).drop("own", "with")


def meetings(work: Callable[[dict[str, np.ndarray]], Iterator[pd.DataFrame]]) -> Callable[[Iterator[pd.DataFrame]], Iterator[pd.DataFrame]]:
    """Calls work with the columns of each meeting, in rows sorted by key."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []

        def whole(f: pd.DataFrame) -> Iterator[pd.DataFrame]:
            cols = {k: f[k].to_numpy() for k in f.columns}
            cuts = np.flatnonzero(np.diff(cols["key"])) + 1
            for s, e in zip([0, *cuts], [*cuts, len(f)]):
                if e - s > 1:
                    yield from work({k: v[s:e] for k, v in cols.items()})

        for f in frames:  # a meeting may go on in the next frame; it is two blocks at most
            if not len(f):
                continue
            done = (f["key"] != f["key"].iloc[-1]).to_numpy()
            if done.any():
                yield from whole(pd.concat([*held, f[done]]))
                held = []
            held.append(f[~done])
        if held:
            yield from whole(pd.concat(held))

    return run


def sides(g: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray, bool]:
    """Rows of the one and of the other block, and whether it is a block with itself."""
    return np.flatnonzero(g["side"] != 1), np.flatnonzero(g["side"] != 0), g["side"][0] == 2


def dealt(rows: DataFrame, key: str = "key") -> DataFrame:
    return rows.repartition(key).sortWithinPartitions(key)


def at_least_double(df: DataFrame, column: str) -> bool:
    """Does any value of the column stand in more than one row?"""
    return bool(df.groupBy(column).count().filter("count > 1").limit(1).take(1))


def giving_back(work: Callable[[Iterator[pd.DataFrame]], Iterator[pd.DataFrame]]) -> Callable[[Iterator[pd.DataFrame]], Iterator[pd.DataFrame]]:
    """work, and then the worker's freed memory goes to the system: an idle worker would keep what its largest batches took."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        try:
            yield from work(frames)
        finally:
            pa.default_memory_pool().release_unused()
            with contextlib.suppress(AttributeError, OSError):
                ctypes.CDLL(None).malloc_trim(0)

    return run
