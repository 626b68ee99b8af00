"""Helpers shared by the corpus operators."""

from __future__ import annotations

import ctypes
import re
import uuid
from collections.abc import Callable

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that a Python worker takes at once.
SLICE = 2 << 20
#: Used only where the session names no shared folder, as in local tests.
FALLBACK_DIR = "/tmp/checkpoints"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: `spark.checkpoint.dir`, or a local one where a local session has it unset. A cluster must name one."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder and not re.match(r"local(\[|$)", spark.sparkContext.master):
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    return (folder or FALLBACK_DIR).rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """Write `df` to the shared folder and read it back: later plans start there and survive lost executors. The table goes when the session ends."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/cut-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    hadoop = spark._jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(hadoop)  # with the session's JVM, at the latest
    out = spark.read.schema(df.schema).parquet(path)
    out._cut_path = path
    for written in _OPEN:
        written.append(out)
    return out


#: Tables written inside of each `settle` that runs.
_OPEN: list[list[DataFrame]] = []


def settle(make: Callable[[], DataFrame]) -> DataFrame:
    """`cut` of the frame that `make` returns; the tables that were cut on the way to it are deleted."""
    _OPEN.append([])
    try:
        out = cut(make())
    finally:
        written = _OPEN.pop()
    for df in written:
        if df is not out:
            drop_cut(df)
    return out


def drop_cut(df: DataFrame) -> None:
    """Delete the files behind a frame from `cut` that no later plan reads."""
    path = getattr(df, "_cut_path", None)
    if path is not None:
        jvm, spark = df.sparkSession._jvm, df.sparkSession
        hadoop = jvm.org.apache.hadoop.fs.Path(path)
        hadoop.getFileSystem(spark._jsc.hadoopConfiguration()).delete(hadoop, True)


def let(value, body):
    """Bind `value` once inside an expression: Catalyst cannot copy it into the lambdas of `body`."""
    return F.transform(F.array(value), body)[0]


#: How to forget what an operator keeps in a worker from one partition to the next, by its name.
KEPT: dict[str, Callable[[], None]] = {}


def _turn_to(keeps: str) -> None:
    for name, forget in KEPT.items():
        if name != keeps:
            forget()


def _give_back() -> None:
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def freed(run: Callable, keeps: str = "") -> Callable:
    """`run` for `mapInArrow`: a worker that turns to it forgets what other operators kept than `keeps`, and at the end of a partition, as it lives on, gives the memory that it freed back to the system."""

    def whole(batches):
        _turn_to(keeps)
        try:
            yield from run(batches)
        finally:
            _give_back()

    return whole


def slices(batch: pa.RecordBatch, text_col: str, most: int = SLICE):
    """A batch cut at so many bytes of its texts, one row at least: what a worker makes of them at once stays small."""
    at = held = 0
    for i, n in enumerate(pc.fill_null(pc.binary_length(batch.column(text_col)), 0).to_pylist()):
        if held and held + n > most:
            yield batch.slice(at, i - at)
            at, held = i, 0
        held += n
    if at < batch.num_rows:
        yield batch.slice(at)


def texts_of(column) -> list[str]:
    """Arrow binary or string column to Python strings; null is the empty text."""
    return ["" if x is None else x if isinstance(x, str) else x.decode("utf-8", "replace") for x in column.to_pylist()]
