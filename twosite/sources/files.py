"""Reading and writing of tables. Schemas are declared, never inferred."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

FORMATS = ("parquet", "orc", "csv", "json")


def load(spark: SparkSession, path: str, fmt: str = "parquet", schema: StructType | None = None) -> DataFrame:
    """A table of files. Text formats need their schema; columnar ones carry it."""
    if fmt not in FORMATS:
        raise ValueError(f"format is one of {FORMATS}")
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} needs a declared schema")
    reader = spark.read.format(fmt)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def store(df: DataFrame, path: str, fmt: str = "parquet", partition_by: list[str] | None = None, compression: str = "snappy") -> str:
    writer = df.write.format(fmt).mode("overwrite")
    if fmt in ("parquet", "orc"):
        writer = writer.option("compression", compression)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)
    return path


def convert_format(spark: SparkSession, source: str, target: str, from_fmt: str, to_fmt: str, schema: StructType | None = None) -> DataFrame:
    """Text to columnar, or any other way."""
    df = load(spark, source, from_fmt, schema)
    store(df, target, to_fmt)
    return load(spark, target, to_fmt, df.schema)


def register_table(spark: SparkSession, name: str, path: str, fmt: str, schema: StructType) -> DataFrame:
    """Catalog entry of a lake table: path, format, schema."""
    spark.catalog.dropTempView(name)
    df = load(spark, path, fmt, schema)
    df.createOrReplaceTempView(name)
    return df


def covering_copy(df: DataFrame, path: str, columns: list[str], sort_by: list[str] | None = None) -> DataFrame:
    """Narrow copy sorted by the predicate columns: row-group statistics skip what a predicate excludes, as an index would."""
    out = df.select(*columns)
    if sort_by:
        out = out.repartitionByRange(*sort_by).sortWithinPartitions(*sort_by)
    store(out, path)
    return df.sparkSession.read.schema(out.schema).parquet(path)


def bucketed_table(df: DataFrame, name: str, key: str, buckets: int, path: str) -> DataFrame:
    """Catalog table bucketed and sorted on a key."""
    df.write.bucketBy(buckets, key).sortBy(key).format("parquet").option("path", path).mode("overwrite").saveAsTable(name)
    return df.sparkSession.table(name)


def partitioned_jdbc(spark: SparkSession, url: str, table: str, column: str, bounds: tuple[int, int], workers: int) -> DataFrame:
    """The database side over JDBC: one connection for each worker's range, predicates and aggregates pushed down."""
    options = {"partitionColumn": column, "lowerBound": bounds[0], "upperBound": bounds[1], "numPartitions": workers, "pushDownPredicate": True, "pushDownAggregate": True}
    return spark.read.format("jdbc").option("url", url).option("dbtable", table).options(**{k: str(v) for k, v in options.items()}).load()
