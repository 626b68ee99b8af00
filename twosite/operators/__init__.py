"""Relational operators around the join methods, as compositions of native ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def interval_join_bucketed(left: DataFrame, right: DataFrame, key: str, left_day: str, right_day: str, most: int) -> DataFrame:
    """Pairs with `0 <= left_day - right_day <= most` by equi-join on a day bucket: each right row goes to the buckets that it can meet, at most two, so days become part of the hash."""
    width = most + 1
    day = lambda c: F.datediff(F.col(c), F.lit("1970-01-01").cast("date"))
    a = left.withColumn("__bucket", F.floor(day(left_day) / width))
    first, last = F.floor(day(right_day) / width), F.floor((day(right_day) + most) / width)
    b = right.withColumn("__bucket", F.explode(F.array_distinct(F.array(first, last))))
    return a.join(b, [key, "__bucket"]).where(F.datediff(left_day, right_day).between(0, most)).drop("__bucket")


def asof_join(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, value: str) -> DataFrame:
    """Each left row with the last right value of its key at or before its time: one union, one window, no pairs."""
    a = left.select("*", F.col(left_time).alias("__t"), F.lit(1).alias("__side"), F.lit(None).cast(right.schema[value].dataType).alias("__v"))
    b = right.select(key, F.col(right_time).alias("__t"), F.lit(0).alias("__side"), F.col(value).alias("__v"))
    w = Window.partitionBy(key).orderBy("__t", "__side").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b, allowMissingColumns=True).withColumn(value, F.last("__v", ignorenulls=True).over(w))
    return both.where("__side = 1").drop("__t", "__side", "__v")


def top_per_group(df: DataFrame, groups: list[str], order: list[Column | str], k: int) -> DataFrame:
    """First k rows of each group; Spark limits each group before the shuffle."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*groups).orderBy(*order))).where(F.col("rank") <= k)


def salted_join(big: DataFrame, small: DataFrame, key: str, salts: int) -> DataFrame:
    """Equi-join with a hot key on the big side dealt over `salts` tasks; the small side is repeated as often."""
    a = big.withColumn("__salt", F.pmod(F.xxhash64(*big.columns), F.lit(salts)).cast("int"))
    b = small.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b, [key, "__salt"]).drop("__salt")


def key_set(df: DataFrame, *keys: str) -> DataFrame:
    """Distinct keys without nulls."""
    out = df.select(*keys).distinct()
    for k in keys:
        out = out.where(F.col(k).isNotNull())
    return out
