"""Catalog, file formats, copies that stand for indexes, and a source that takes predicates and columns."""

from twosite.sources.files import FORMATS, bucketed_table, convert_format, covering_copy, load, partitioned_jdbc, register_table, store
from twosite.sources.remote import RemoteTable, read_lake

__all__ = ["FORMATS", "RemoteTable", "bucketed_table", "convert_format", "covering_copy", "load", "partitioned_jdbc", "read_lake", "register_table", "store"]
