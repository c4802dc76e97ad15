"""A Python data source for answer files: JSON lines of one pair's votes each.

    spark.dataSource.register(CrowdAnswers)
    spark.read.format("crowd_answers").load("file:///answers")

Each line holds ``a``, ``b`` and ``votes``, a list of true and false. Every file is one partition, opened
through ``pyarrow.fs`` and read line by line, so neither size nor number of files is a limit.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyarrow.fs import FileSelector, FileSystem, FileType
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from crowddedup.schemas import ANSWERS


class CrowdAnswers(DataSource):
    @classmethod
    def name(cls) -> str:
        return "crowd_answers"

    def schema(self):
        return ANSWERS

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])


class _Reader(DataSourceReader):
    def __init__(self, uri: str):
        self.uri = uri if "://" in uri else f"file://{uri}"

    def partitions(self) -> list[InputPartition]:
        fs, root = FileSystem.from_uri(self.uri)
        if fs.get_file_info(root).type == FileType.File:
            return [InputPartition(root)]
        found = fs.get_file_info(FileSelector(root, recursive=True))
        return [InputPartition(f.path) for f in found if f.type == FileType.File and not f.base_name.startswith(("_", "."))]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        fs, _ = FileSystem.from_uri(self.uri)
        with fs.open_input_stream(partition.value) as raw:
            rest = b""
            while chunk := raw.read(1 << 20):
                *lines, rest = (rest + chunk).split(b"\n")
                yield from map(_row, filter(None, lines))
            if rest:
                yield _row(rest)


def _row(line: bytes) -> tuple:
    told = json.loads(line)
    yes, n = sum(map(bool, told["votes"])), len(told["votes"])
    a, b = sorted((told["a"], told["b"]))
    return a, b, yes, n, yes / n if n else None
