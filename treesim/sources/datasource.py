"""A Python data source for bracket files: ``spark.read.format("brackets").load(path)`` gives TREE rows.

A partition is a file; files hold a line ``id<TAB>tree`` each and are opened through Arrow's file systems, by URI.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..functions.encode import TREE_DDL, shape
from ..shipping import ship
from .markup import parse_brackets


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        system, root = fs.FileSystem.from_uri(self.path)
        info = system.get_file_info(root)
        found = [info] if info.is_file else system.get_file_info(fs.FileSelector(root, recursive=True))
        scheme = self.path.split("://")[0] + "://" if "://" in self.path else ""
        return [_File(f"{scheme}{f.path}") for f in found if f.is_file and not f.base_name.startswith(("_", "."))]

    def read(self, partition: _File) -> Iterator[tuple]:
        from pyarrow import fs

        system, name = fs.FileSystem.from_uri(partition.path)
        with system.open_input_stream(name) as file:
            rest = b""
            while chunk := file.read(1 << 20):
                *lines, rest = (rest + chunk).split(b"\n")
                yield from map(_row, filter(None, lines))
            if rest:
                yield _row(rest)


def _row(line: bytes) -> tuple:
    i, _, text = line.decode().partition("\t")
    return shape(int(i), *parse_brackets(text))


class Brackets(DataSource):
    @classmethod
    def name(cls) -> str:
        return "brackets"

    def schema(self) -> str:
        return TREE_DDL

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])


def register(spark: SparkSession) -> None:
    ship(spark)
    spark.dataSource.register(Brackets)
