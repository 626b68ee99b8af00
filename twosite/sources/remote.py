"""A lake read as the database sees it: by table name, predicate, columns and an optional filter; also as a Python data source."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThanOrEqual, InputPartition, LessThan
from pyspark.sql.types import StructType

from twosite.bloom import Bloom
from twosite.model import as_column


def read_lake(spark: SparkSession, name: str, pred: Column | str | None = None, columns: list[str] | None = None, bloom: Bloom | None = None, key: str | None = None) -> DataFrame:
    """Rows of a registered lake table, reduced where they are read."""
    df = spark.table(name)
    if pred is not None:
        df = df.where(as_column(pred))
    if bloom is not None:
        df = bloom.apply(df, F.col(key))
    return df.select(*columns) if columns else df


class _Slice(InputPartition):
    def __init__(self, path: str, group: int):
        super().__init__(None)
        self.path, self.group = path, group


class _Reader(DataSourceReader):
    """Row groups of parquet files, one for each task, with pushed comparisons."""

    def __init__(self, options: dict, schema: StructType):
        self.paths = options["path"].split(",")
        self.schema = schema
        self.pushed: list[tuple[str, str, object]] = []

    def pushFilters(self, filters: list[Filter]):
        for f in filters:
            kind = {EqualTo: "==", LessThan: "<", GreaterThanOrEqual: ">="}.get(type(f))
            if kind and len(f.attribute) == 1:
                self.pushed.append((f.attribute[0], kind, f.value))
            else:
                yield f

    def partitions(self):
        import pyarrow.parquet as pq

        return [_Slice(p, g) for p in self.paths for g in range(pq.ParquetFile(p).num_row_groups)]

    def read(self, partition: _Slice):
        import pyarrow.compute as pc
        import pyarrow.parquet as pq

        names = self.schema.fieldNames()
        wanted = list(dict.fromkeys([*names, *(c for c, _, _ in self.pushed)]))
        table = pq.ParquetFile(partition.path).read_row_group(partition.group, columns=wanted)
        for column, kind, value in self.pushed:
            table = table.filter({"==": pc.equal, "<": pc.less, ">=": pc.greater_equal}[kind](table[column], value))
        yield from table.select(names).to_batches()


class RemoteTable(DataSource):
    """`spark.read.format("remote_table").schema(...).load(path)`: only for paths that all workers can open."""

    @classmethod
    def name(cls) -> str:
        return "remote_table"

    def reader(self, schema: StructType) -> DataSourceReader:
        return _Reader(self.options, schema)
