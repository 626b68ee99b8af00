"""Selectivities, traffic, error rates, ratios, scan costs and timing."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import mean, median

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twosite.bloom import BloomSpec, expected_fpr, words_table
from twosite.model import JoinQuery, as_column
from twosite.plans.planner import JoinRun, filter_on, localize
from twosite.transfer import row_bytes


def local_selectivity(df: DataFrame, pred: Column | str) -> DataFrame:
    """One row: share of tuples that pass, as `sigma`."""
    return df.agg((F.count_if(as_column(pred)) / F.count(F.lit(1))).alias("sigma"))


def join_key_selectivity(t: DataFrame, lake: DataFrame, keys: list[str]) -> DataFrame:
    """One row: distinct keys of each side, of both, and the shares `s_db`, `s_lake`."""
    sides = t.select(*keys).distinct().withColumn("d", F.lit(1)).unionByName(lake.select(*keys).distinct().withColumn("d", F.lit(2)))
    both = sides.groupBy(*keys).agg(F.sum("d").alias("d"))
    counts = both.agg(F.count_if(F.col("d") != 2).alias("keys_db"), F.count_if(F.col("d") != 1).alias("keys_lake"), F.count_if(F.col("d") == 3).alias("keys_both"))
    return counts.select("*", F.try_divide("keys_both", "keys_db").alias("s_db"), F.try_divide("keys_both", "keys_lake").alias("s_lake"))


def approx_key_selectivity(t: DataFrame, lake: DataFrame, key: str) -> DataFrame:
    """The same from mergeable sketches, for inputs whose distinct keys are too many to shuffle."""
    a = t.agg(F.expr(f"theta_sketch_agg({key})").alias("a"))
    b = lake.agg(F.expr(f"theta_sketch_agg({key})").alias("b"))
    both = a.select("a", b.scalar().alias("b"))
    size = lambda e: F.expr(f"theta_sketch_estimate({e})")
    return both.select(size("a").alias("keys_db"), size("b").alias("keys_lake"), size("theta_intersection(a, b)").alias("keys_both"))


def frame_bytes(df: DataFrame) -> int:
    """Bytes of all values of a frame."""
    return df.agg(F.coalesce(F.sum(row_bytes(df)), F.lit(0)).alias("b")).first()["b"]


def observed_fpr(q: JoinQuery, spec: BloomSpec) -> DataFrame:
    """One row: lake tuples without a partner, how many of them the filter let through, and their share."""
    t, lake = localize(q, q.db), localize(q, q.lake)
    keys = t.select(*q.keys).distinct()
    foreign = lake.join(keys, q.keys, "left_anti")
    passed = filter_on(t, q, spec).apply(foreign, _key(q))
    return foreign.agg(F.count(F.lit(1)).alias("foreign")).select("foreign", passed.agg(F.count(F.lit(1))).scalar().alias("accepted")).withColumn("fpr", F.try_divide("accepted", "foreign"))


def _key(q: JoinQuery) -> Column:
    from twosite.bloom import key_of

    return key_of(q.keys)


def bits_set(df: DataFrame, key: Column, spec: BloomSpec) -> DataFrame:
    """One row: bits set in the filter over a key."""
    return words_table(df, key, spec).agg(F.coalesce(F.sum(F.bit_count("bits")), F.lit(0)).cast("long").alias("bits_set"))


def expected_fpr_table(df: DataFrame, keys: int, specs: list[BloomSpec]) -> DataFrame:
    return df.sparkSession.createDataFrame([(s.bits, s.hashes, expected_fpr(keys, s.bits, s.hashes)) for s in specs], "bits long, hashes int, expected double")


def timed(make: Callable[[], JoinRun], reps: int = 4, drop_first: bool = True) -> dict[str, float]:
    """Seconds of warm runs: the first is dropped, the others averaged."""
    seconds = []
    for _ in range(reps):
        began = time.perf_counter()
        make().collect()
        seconds.append(time.perf_counter() - began)
    kept = seconds[1:] if drop_first and reps > 1 else seconds
    return {"mean": mean(kept), "median": median(kept)}


def speedup(slow: dict[str, float], fast: dict[str, float]) -> float:
    return slow["mean"] / fast["mean"]


def filter_gain(plain: dict[str, float], filtered: dict[str, float]) -> float:
    """Seconds that a filter saves; negative where it costs more than it saves."""
    return plain["mean"] - filtered["mean"]


def reduction_report(runs: dict[str, JoinRun], base: str = "repartition") -> dict[str, tuple[float, float]]:
    """Factors by which each finished run lessens the lake shuffle and the database rows sent, against the base."""
    at = {n: (r.ledger.tuples("lake_shuffle"), r.ledger.tuples("db_to_lake")) for n, r in runs.items()}
    return {n: tuple(b / max(1, x) for b, x in zip(at[base], v, strict=True)) for n, v in at.items()}


def scan_cost(df: DataFrame, columns: list[str]) -> dict[str, float | str]:
    """Seconds to read some columns, bytes of the files, and what the scan reads."""
    out = df.select(*columns)
    began = time.perf_counter()
    out.write.format("noop").mode("overwrite").save()
    seconds = time.perf_counter() - began
    fs = df.sparkSession._jvm.org.apache.hadoop.fs
    total = 0
    for f in df.inputFiles():
        path = fs.Path(f)
        total += path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).getFileStatus(path).getLen()
    plan = out._jdf.queryExecution().executedPlan().toString()
    return {"seconds": seconds, "bytes": total, "read_schema": plan[plan.find("ReadSchema") :].split("\n")[0]}


def scan_report(df: DataFrame) -> DataFrame:
    """Rows of each task of a scan: how evenly blocks were dealt."""
    return df.groupBy(F.spark_partition_id().alias("task")).agg(F.count(F.lit(1)).alias("tuples"))


def scans_of(run: JoinRun, table_path_part: str) -> int:
    """Scans of a table in the executed plan, subqueries included; what is reused is scanned once."""
    return sum(name.startswith("Scan ") and table_path_part in text for name, text in run.nodes())
