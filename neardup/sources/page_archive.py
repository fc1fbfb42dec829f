"""A Spark data source for archives of pages: text files with one JSON record a line."""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class ArchiveFile(InputPartition):
    def __init__(self, path: str):
        self.path = path


class PageArchive(DataSource):
    """``spark.read.format("page_archive").load(folder)``: a partition for each file, streamed line by line.

    Any file system that Arrow knows will do. Fields that a record lacks are null.
    """

    @classmethod
    def name(cls) -> str:
        return "page_archive"

    def schema(self) -> str:
        return "page_id long, url string, html string"

    def reader(self, schema) -> DataSourceReader:
        return ArchiveReader(self.options["path"])


class ArchiveReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        system, root = fs.FileSystem.from_uri(self.path)
        found = system.get_file_info(fs.FileSelector(root))
        return [ArchiveFile(f.path) for f in found if f.is_file and f.size and not f.base_name.startswith(("_", "."))]

    def read(self, partition: ArchiveFile | None) -> Iterator[tuple]:
        from pyarrow import fs

        if partition is None:  # an empty folder
            return
        system, _ = fs.FileSystem.from_uri(self.path)
        with system.open_input_stream(partition.path) as raw:
            rest = b""
            while chunk := raw.read(1 << 20):
                *lines, rest = (rest + chunk).split(b"\n")
                yield from map(self.row, filter(None, lines))
            if rest:
                yield self.row(rest)

    @staticmethod
    def row(line: bytes) -> tuple:
        record = json.loads(line)
        return record.get("page_id"), record.get("url"), record.get("html")
