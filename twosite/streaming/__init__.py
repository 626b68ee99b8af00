"""The log side as a stream: filtered stream-static joins, interval joins, windows, late rows, dedup, and zigzag for each micro-batch."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twosite.bloom import Bloom, BloomSpec
from twosite.model import Cluster, JoinQuery
from twosite.plans.algorithms import zigzag_join
from twosite.plans.planner import shared_path


def split_files(df: DataFrame, key: str, parts: int, path: str) -> str:
    """A table as `parts` groups of files, in the order in which a file stream shall take them."""
    for i in range(parts):
        df.where(F.pmod(F.col(key), F.lit(parts)) == i).coalesce(1).write.mode("append").parquet(path)
    return path


def file_stream(spark: SparkSession, path: str, schema, files_at_once: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_at_once).parquet(path)


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Take all that is there, in micro-batches, into a table. Recovers from its checkpoint in the shared folder."""
    spark = stream.sparkSession
    out, state = shared_path(spark, "stream"), shared_path(spark, "state")
    if mode == "append":
        query = stream.writeStream.outputMode("append").option("checkpointLocation", state).trigger(availableNow=True).format("parquet").start(out)
    else:  # the whole result with each batch: the last one stays
        query = stream.writeStream.outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True).foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(out)).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def tumbling(stream: DataFrame, time: str, width: str, *by: str) -> DataFrame:
    return stream.groupBy(F.window(time, width), *by).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), *by, "n")


def sliding(stream: DataFrame, time: str, width: str, step: str, *by: str) -> DataFrame:
    return stream.groupBy(F.window(time, width, step), *by).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), *by, "n")


def sessions(stream: DataFrame, time: str, gap: str, *by: str) -> DataFrame:
    return stream.groupBy(F.session_window(time, gap), *by).agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), *by, "n")


def dedup(stream: DataFrame, time: str, late: str, *keys: str) -> DataFrame:
    """First row of each key within the watermark."""
    return stream.withWatermark(time, late).dropDuplicatesWithinWatermark(list(keys))


def filtered_static_join(stream: DataFrame, static: DataFrame, key: str, spec: BloomSpec) -> DataFrame:
    """Stream rows reduced by a filter on the static side's keys, then joined. The filter is one value of fixed size."""
    value = Bloom(static, F.col(key), spec)
    return value.apply(stream, F.col(key)).join(static, key)


def interval_join(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, most: str, late: str = "1 day") -> DataFrame:
    """Pairs of one key with the right time from the left time on, up to `most` later. State goes with the watermarks."""
    a = left.withWatermark(left_time, late).alias("a")
    b = right.withWatermark(right_time, late).alias("b")
    near = (F.col(f"b.{right_time}") >= F.col(f"a.{left_time}")) & (F.col(f"b.{right_time}") <= F.expr(f"a.{left_time} + interval {most}"))
    return a.join(b, (F.col(f"a.{key}") == F.col(f"b.{key}")) & near)


def zigzag_batches(stream: DataFrame, query_for: Callable[[DataFrame], JoinQuery], spec: BloomSpec, cluster: Cluster = Cluster()) -> DataFrame:
    """Each micro-batch as the lake side of a zigzag join; partial results are appended, to be added up by the reader."""
    spark = stream.sparkSession
    out, state = shared_path(spark, "zigzag"), shared_path(spark, "state")

    def one(batch: DataFrame, number: int) -> None:
        run = zigzag_join(query_for(batch), cluster, spec, spec)
        try:
            run.result.write.mode("overwrite").parquet(f"{out}/batch={number}")  # a batch that is repeated replaces itself
        finally:
            run.release()

    stream.writeStream.option("checkpointLocation", state).trigger(availableNow=True).foreachBatch(one).start().awaitTermination()
    return spark.read.parquet(out)


def rolling_keys(stream: DataFrame, key: str, time: str, shards: int, days: int) -> DataFrame:
    """Keys seen in the last `days` days, by shard, kept in state with a time to live: (shard, keys) after each batch."""
    from pyspark.sql.streaming import StatefulProcessor
    from pyspark.sql.types import LongType, StructField, StructType

    class Rolling(StatefulProcessor):
        def init(self, handle):
            self.keys = handle.getMapState("keys", StructType([StructField("key", LongType())]), StructType([StructField("day", LongType())]))

        def handleInputRows(self, shard, rows, timers):
            import pandas as pd

            latest = 0
            for pdf in rows:
                # One state update for each key of a batch; a late row does not set its key back.
                for k, d in pdf.groupby("key")["day"].max().items():
                    before = self.keys.getValue((int(k),))
                    self.keys.updateValue((int(k),), (max(int(d), before[0]) if before else int(d),))
                latest = max(latest, int(pdf["day"].max()))
            old = [k for k, (d,) in self.keys.iterator() if d <= latest - days]
            for k in old:
                self.keys.removeKey(k)
            yield pd.DataFrame({"shard": [shard[0]], "keys": [sum(1 for _ in self.keys.keys())]})

        def close(self):
            pass

    rows = stream.select(F.pmod(F.col(key), F.lit(shards)).cast("int").alias("shard"), F.col(key).cast("long").alias("key"), F.datediff(F.col(time).cast("date"), F.lit("1970-01-01").cast("date")).cast("long").alias("day"))
    return rows.groupBy("shard").transformWithStateInPandas(Rolling(), "shard int, keys long", "Update", "None")
