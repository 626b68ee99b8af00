"""Functions for SQL: group key and predicate UDFs, a filter as an aggregate, a table function. Built-ins are the first choice in the library itself."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, BooleanType, IntegerType, LongType, StructType

from twosite.bloom import MIXERS, MULTIPLIERS, OFFSETS, PRIME

#: The fixed values of the hash family, as lists that ship with the functions.
_CONSTANTS = list(zip(MULTIPLIERS, OFFSETS, MIXERS, strict=True))


@F.pandas_udf(IntegerType())
def trailing_number(text: pd.Series) -> pd.Series:
    """Number at the end of a group text, in Arrow batches."""
    return text.str.extract(r"([0-9]+)$", expand=False).astype("float").astype("Int32")


@F.pandas_udf(BooleanType())
def is_even_number(value: pd.Series) -> pd.Series:
    """A predicate that the optimizer cannot look into."""
    return value % 2 == 0


def quad_positions(key: int, bits: int, hashes: int) -> list[int]:
    """Bit positions of the `quad31` family for one key."""
    out, x = [], key % PRIME
    for a, b, g in _CONSTANTS[:hashes]:
        y = (a * x + b) % PRIME
        out.append(((y * y % PRIME) * g + y) % PRIME % bits)
    return out


def bloom_bytes(bits: int, hashes: int):
    """Grouped aggregate: keys to the filter's bytes. For demonstration; the library aggregates positions natively."""

    @F.pandas_udf(BinaryType())
    def build(keys: pd.Series) -> bytes:
        out = bytearray(-(-bits // 8))
        for key in keys.dropna():
            for p in quad_positions(int(key), bits, hashes):
                out[p // 8] |= 1 << p % 8
        return bytes(out)

    return build


@F.udtf(returnType=StructType().add("part", IntegerType()).add("low", LongType()).add("high", LongType()))
class KeyRanges:
    """Even ranges of a key domain, one for each worker: what parallel readers are given."""

    def eval(self, keys: int, workers: int):
        for i in range(workers):
            yield i, keys * i // workers, keys * (i + 1) // workers


def register(spark: SparkSession) -> None:
    """Names for SQL."""
    spark.udf.register("trailing_number", trailing_number)
    spark.udf.register("is_even_number", is_even_number)
    spark.udtf.register("key_ranges", KeyRanges)
