"""Physical choices that are made from counted sizes, each with a way beyond its bound."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Tokens that a worker holds as a dictionary at most, about 150 bytes each.
BROADCAST_TOKENS = 1_000_000
#: Tokens that a worker holds as arrays of hashes and values at most, about 20 bytes each.
ARRAY_TOKENS = 8_000_000
#: Rows of a table that a join broadcasts at most.
BROADCAST_ROWS = 500_000


def fits_broadcast(counts: DataFrame, most: int = BROADCAST_TOKENS) -> bool:
    """Are there no more than `most` rows? Reads no further than that."""
    return counts.limit(most + 1).count() <= most


def sized(small: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """small with a broadcast hint where its counted rows are few, and without one beyond: AQE then joins by shuffle and splits skew."""
    return F.broadcast(small) if fits_broadcast(small, most) else small


def choose_lookup(model) -> dict[str, str]:
    """How a model's tables are looked up."""
    return {
        "characters": "broadcast" if model.types**2 <= BROADCAST_ROWS else "shuffle",
        "tokens": "broadcast" if fits_broadcast(model.tokens, BROADCAST_ROWS) else "shuffle",
        "draws": "kernel" if fits_broadcast(model.tokens) else "join",
    }
