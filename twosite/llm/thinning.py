"""Thinning of a wide table to the rows that a join can need, before its shuffle."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twosite.llm.url_filter import blocked_bloom, might_hold

#: Filters take 32 bytes for this many keys, and 8 MB at most; beyond that they pass more rows, never fewer.
KEYS_A_BLOCK, MOST_BLOCKS = 16, 1 << 18


def may_hold(keys: DataFrame):
    """Predicate on a column `k`: it may be among the column `k` of `keys`. A blocked Bloom filter of checked size, for use inside the scan."""
    n = keys.count()
    if n == 0:
        return F.lit(False)
    blocks = min(MOST_BLOCKS, max(64, 1 << (n // KEYS_A_BLOCK).bit_length()))
    words = blocked_bloom(keys.select(F.col("k").alias("key")), blocks).scalar()
    return F.coalesce(might_hold(words, F.col("k"), blocks), F.lit(True))


def settled(rows: DataFrame) -> DataFrame:
    """`rows` with column `k` as the output of a generator: Catalyst cannot push the test of each bit below it and compute a long key for each."""
    return rows.select(*[F.explode(F.array("k")).alias("k") if c == "k" else c for c in rows.columns])


def thin(rows: DataFrame, keys: DataFrame) -> DataFrame:
    """Rows whose column `k` may be among the column `k` of `keys`."""
    return settled(rows).where(may_hold(keys))
