"""Splits and balanced draws by keyed hashes: repeatable, and the same whatever the partitioning."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from latticetext.functions.keyed import keyed_uniform


def split_by_source(df: DataFrame, source: str = "source") -> DataFrame:
    """Sources src0 to src15 train, 16 and 17 valid, 18 and 19 test: no source is in two splits."""
    k = F.regexp_extract(source, r"(\d+)$", 1).cast("int")
    return df.withColumn("split", F.when(k <= 15, "train").when(k <= 17, "valid").otherwise("test"))


def split_by_hash(df: DataFrame, key: list[str], parts: tuple[float, float] = (0.8, 0.1), seed: int = 0) -> DataFrame:
    """parts: shares of train and valid; the rest is test."""
    u = keyed_uniform("split", seed, *[F.col(k) for k in key])
    return df.withColumn("split", F.when(u < parts[0], "train").when(u < sum(parts), "valid").otherwise("test"))


def split_balanced(df: DataFrame, key: list[str], label: str = "label", per_class: int | None = None, ratio: tuple[int, int, int] = (18, 2, 1), seed: int = 0) -> DataFrame:
    """As many rows of each class, in the ratio of train, valid and test.

    per_class: rows of a class; by default those of the rarest. Rows are ranked within a class by keyed hash.
    """
    u = keyed_uniform("balanced", seed, *[F.col(k) for k in key])
    nth = F.row_number().over(Window.partitionBy(label).orderBy(u, *key))
    ranked = df.withColumn("_nth", nth)
    if per_class is None:
        per_class = df.groupBy(label).count().agg(F.min("count")).first()[0] or 0
    per_class = per_class // sum(ratio) * sum(ratio) or per_class
    first, second = per_class * ratio[0] // sum(ratio), per_class * (ratio[0] + ratio[1]) // sum(ratio)
    split: Column = F.when(F.col("_nth") <= first, "train").when(F.col("_nth") <= second, "valid").otherwise("test")
    return ranked.filter(F.col("_nth") <= per_class).withColumn("split", split).drop("_nth")
