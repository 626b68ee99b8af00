"""Bloom filters as Spark expressions: hash families, engines, and the arithmetic of error rates.

A filter is built by aggregating bit positions (partial ORs before the shuffle, so a retried task cannot spoil it) and probed inside
whole-stage codegen. Its size is fixed by the spec, whatever the number of rows.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed values of the `quad31` family: prime, multipliers, offsets, mixers.
PRIME = 2147483647
MULTIPLIERS = (1103515245, 1664525001, 1220703125, 1815976680, 1140671485, 1664525003)
OFFSETS = (12345, 1013904223, 2531011, 12820163, 54321, 907633385)
MIXERS = (1566083941, 1812433253, 1597334677, 1103547991, 1406868647, 1654615998)

#: Bytes beyond which a filter is not handed to every task as one value: four times the published size.
MOST_BYTES = 64 << 20
#: Words of a filter that are put in order together; larger filters are put in order piece by piece.
PIECE_WORDS = 1 << 13


@dataclass(frozen=True)
class BloomSpec:
    """Bits, hash functions, hash family and engine of a filter. `fan_in`: partial filters that meet in one merger of the first level, where a tree merges them; 0 for one level."""

    bits: int
    hashes: int = 2
    family: str = "xxhash64"
    engine: str = "words"
    fan_in: int = 0

    def __post_init__(self):
        if self.bits < 1 or not 1 <= self.hashes <= len(MIXERS):
            raise ValueError("a filter has bits and one to six hashes")
        if self.family not in ("xxhash64", "quad31", "md5") or self.engine not in ENGINES:
            raise ValueError("unknown hash family or engine")
        if self.bytes > MOST_BYTES:
            raise ValueError(f"{self.bytes} bytes: too large to hand to every task; use fewer bits a key or no filter")

    @property
    def bytes(self) -> int:
        return -(-self.bits // 8)

    @classmethod
    def for_keys(cls, keys: int, bits_per_key: int = 8, hashes: int = 2, **more) -> BloomSpec:
        """Spec for a number of keys, within the size that may be handed out; `expected_fpr` tells what a filter at that bound is still worth."""
        return cls(min(max(64, keys * bits_per_key), 8 * MOST_BYTES), hashes, **more)


ENGINES = ("words", "bit_table", "bitmap", "jvm")


def expected_fpr(keys: float, bits: float, hashes: int) -> float:
    """Share of foreign keys accepted, for independent uniform hashes."""
    return (1 - math.exp(-hashes * keys / bits)) ** hashes


def fpr_of_fill(bits_set: float, bits: float, hashes: int) -> float:
    """The same from the bits that are set."""
    return (bits_set / bits) ** hashes


def size_for(keys: int, fpr: float) -> tuple[int, int]:
    """Bits and hashes that reach an error rate with least space."""
    bits = math.ceil(-keys * math.log(fpr) / math.log(2) ** 2)
    return bits, max(1, min(len(MIXERS), round(bits / max(keys, 1) * math.log(2))))


def overlap_from_fill(a: int, b: int, both: int, bits: int, hashes: int) -> float:
    """Estimate of the keys in common from the bits set in two filters and in their AND."""
    count = lambda x: -bits / hashes * math.log(1 - min(x, bits - 1) / bits)
    return max(0.0, count(a) + count(b) - count(a + b - both))


def positions(key: Column, spec: BloomSpec) -> list[Column]:
    """Bit positions of a key, one for each hash."""
    if spec.family == "xxhash64":
        return [F.pmod(F.xxhash64(key, F.lit(i)), F.lit(spec.bits).cast("long")) for i in range(spec.hashes)]
    if spec.family == "md5":
        digit = lambda i: F.conv(F.substring(F.md5(F.concat(key.cast("string"), F.lit(f"#{i}"))), 1, 15), 16, 10).cast("long")
        return [digit(i) % F.lit(spec.bits).cast("long") for i in range(spec.hashes)]
    out = []
    x = F.pmod(key.cast("long"), F.lit(PRIME).cast("long"))
    for a, b, g in list(zip(MULTIPLIERS, OFFSETS, MIXERS, strict=True))[: spec.hashes]:
        y = (x * F.lit(a).cast("long") + F.lit(b).cast("long")) % F.lit(PRIME).cast("long")
        z = ((y * y) % F.lit(PRIME).cast("long") * F.lit(g).cast("long") + y) % F.lit(PRIME).cast("long")
        out.append(z % F.lit(spec.bits).cast("long"))
    return out


def key_of(columns: list[str]) -> Column:
    """One hashable value of one or several key columns."""
    return F.col(columns[0]) if len(columns) == 1 else F.xxhash64(*columns)


def _bit(place: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), place.cast("int"))


def words_table(df: DataFrame, key: Column, spec: BloomSpec) -> DataFrame:
    """Local build and merge: (word, bits) rows of the filter, only words with a bit."""
    rows = df.where(key.isNotNull()).select(F.explode(F.array(*positions(key, spec))).alias("pos"))
    return rows.groupBy(F.shiftright("pos", 6).alias("word")).agg(F.bit_or(_bit(F.pmod(F.col("pos"), F.lit(64)))).alias("bits"))


def merge(*words: DataFrame) -> DataFrame:
    """OR of filters given as words."""
    out = words[0]
    for w in words[1:]:
        out = out.unionByName(w)
    return out.groupBy("word").agg(F.bit_or("bits").alias("bits"))


def merge_tree(words: list[DataFrame], fan_in: int = 8) -> DataFrame:
    """OR of many filters in levels of `fan_in`, where one merger would read too many."""
    while len(words) > 1:
        words = [merge(*words[i : i + fan_in]) for i in range(0, len(words), fan_in)]
    return words[0]


def bits_in_common(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: bits set in each of two filters and in both, for `overlap_from_fill`."""
    both = a.select("word", F.col("bits").alias("x")).join(b.select("word", F.col("bits").alias("y")), "word", "full")
    total = lambda c: F.coalesce(F.sum(F.bit_count(c)), F.lit(0)).cast("long")
    return both.agg(total(F.col("x")).alias("a"), total(F.col("y")).alias("b"), total(F.col("x").bitwiseAND(F.col("y"))).alias("both"))


def _in_order(words: DataFrame, spec: BloomSpec) -> DataFrame:
    """One row from (word, bits) rows, one for each word: `filter`, all words in order. Pieces are ordered side by side; only they meet in one task."""
    arrayed = lambda by: F.transform(F.array_sort(F.collect_list(F.struct(by, "bits"))), lambda x: x["bits"])
    if spec.bits <= 64 * PIECE_WORDS:
        return words.agg(arrayed("word").alias("filter"))
    pieces = words.groupBy(F.floor(F.col("word") / PIECE_WORDS).alias("piece")).agg(arrayed("word").alias("bits"))
    return pieces.agg(F.flatten(arrayed("piece")).alias("filter"))


def dense_filter(df: DataFrame, key: Column, spec: BloomSpec) -> DataFrame:
    """One row: `filter`, all words in order. Empty words join the rows before the aggregation, so build, merge and finish take one shuffle and no join."""
    rows = df.where(key.isNotNull()).select(F.explode(F.array(*positions(key, spec))).alias("pos"))
    rows = rows.select(F.shiftright("pos", 6).alias("word"), _bit(F.pmod(F.col("pos"), F.lit(64))).alias("bits"))
    if spec.fan_in:
        rows = rows.groupBy("word", F.floor(F.spark_partition_id() / spec.fan_in).alias("merger")).agg(F.bit_or("bits").alias("bits")).drop("merger")
    zeros = df.sparkSession.range(0, -(-spec.bits // 64), 1, 1).select(F.col("id").alias("word"), F.lit(0).cast("long").alias("bits"))
    return _in_order(rows.unionByName(zeros).groupBy("word").agg(F.bit_or("bits").alias("bits")), spec)


def finalize(words: DataFrame, spec: BloomSpec) -> DataFrame:
    """One row: `filter`, all words in order, from those with a bit."""
    zeros = words.sparkSession.range(0, -(-spec.bits // 64), 1, 1).select(F.col("id").alias("word"), F.lit(0).cast("long").alias("bits"))
    return _in_order(merge(words, zeros), spec)


class Bloom:
    """A filter over the keys of a frame, to be applied to another frame. Lazy: it becomes a scalar subquery or a semi-join."""

    def __init__(self, df: DataFrame, key: Column, spec: BloomSpec):
        self.spec = spec
        self.key = key
        self.source = df
        self.engine = spec.engine
        if self.engine == "jvm" and not jvm_available(df):
            self.engine = "words"  # the session lacks the internal expressions

    def value(self) -> DataFrame:
        """One row with the whole filter, for the engines that have one."""
        if self.engine == "words":
            return dense_filter(self.source, self.key, self.spec)
        if self.engine == "bitmap":
            rows = self.source.where(self.key.isNotNull()).select(F.explode(F.array(*positions(self.key, self.spec))).alias("pos"))
            parts = rows.groupBy(F.expr("bitmap_bucket_number(pos)").alias("bucket")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(pos))").alias("part"))
            return parts.agg(F.map_from_entries(F.collect_list(F.struct("bucket", "part"))).alias("filter"))
        raise ValueError(f"engine {self.engine} has no such value")

    def apply(self, df: DataFrame, key: Column) -> DataFrame:
        """Rows of `df` whose key may be in the filter; null keys go."""
        df = df.where(key.isNotNull())
        places = positions(key, self.spec)
        if self.engine == "bit_table":
            bits = self.source.where(self.key.isNotNull()).select(F.explode(F.array(*positions(self.key, self.spec))).alias("bit")).distinct()
            for p in places:
                df = df.join(bits.select(F.col("bit").alias("__bit")), p == F.col("__bit"), "left_semi")
            return df
        if self.engine == "jvm":
            return jvm_apply(self.source, self.key, self.spec, df, key)
        value = self.value().scalar()
        test = F.lit(True)
        for p in places:
            if self.engine == "words":
                word = F.get(value, F.shiftright(p, 6).cast("int"))
                test = test & (word.bitwiseAND(_bit(F.pmod(p, F.lit(64)))) != 0)
            else:
                part = F.element_at(value, F.call_function("bitmap_bucket_number", p))
                at = F.call_function("bitmap_bit_position", p)
                byte = F.conv(F.hex(F.substring(part, F.floor(at / 8).cast("int") + 1, 1)), 16, 10).cast("long")
                test = test & (byte.bitwiseAND(_bit(F.pmod(at, F.lit(8)))) != 0)
        return df.where(F.coalesce(test, F.lit(False)))


def jvm_available(df: DataFrame) -> bool:
    """Whether the session's JVM lets us build columns from the optimizer's own Bloom filter expressions."""
    try:
        jvm = df.sparkSession._jvm
        return all("JavaClass" in type(x).__name__ for x in (jvm.org.apache.spark.sql.classic.ExpressionUtils, jvm.org.apache.spark.sql.catalyst.expressions.BloomFilterMightContain))
    except Exception:  # a remote session has no gateway
        return False


def jvm_apply(source: DataFrame, source_key: Column, spec: BloomSpec, df: DataFrame, key: Column) -> DataFrame:
    """Build with the public sketch aggregate and probe with the optimizer's expression: the filter is a literal of the plan."""
    jvm = df.sparkSession._jvm
    held = source.where(source_key.isNotNull()).select(F.xxhash64(source_key).alias("h"))
    expected = max(1, int(spec.bits * math.log(2) / max(spec.hashes, 1)))
    sketch = held._jdf.stat().bloomFilter("h", expected, spec.bits)
    stream = jvm.java.io.ByteArrayOutputStream()
    sketch.writeTo(stream)
    column = jvm.org.apache.spark.sql.classic.ExpressionUtils
    literal = column.expression(F.lit(bytes(stream.toByteArray()))._jc)
    probe = jvm.org.apache.spark.sql.catalyst.expressions.BloomFilterMightContain(literal, column.expression(F.xxhash64(key)._jc))
    return df.where(Column(column.column(probe)))
