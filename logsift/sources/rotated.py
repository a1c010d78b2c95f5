"""A data source for log rings, batch and stream: spark.read.format("log_ring").option("path", folder)."""

from __future__ import annotations

import re

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

SCHEMA = "file string, line_no long, stamp string, component string, body string"
LINE = re.compile(r"^(\d{4}/\d{2}/\d{2}-\d{2}:\d{2}:\d{2}\.\d{6})-(\d+)-(\d+)-([A-Za-z_0-9]+)-(.*)$")


def _open(path: str):
    from pyarrow import fs

    return (fs.LocalFileSystem(), path.removeprefix("file://")) if path.startswith(("/", "file:")) else fs.FileSystem.from_uri(path)


def _files(path: str) -> list[str]:
    from pyarrow import fs as pafs

    fs, folder = _open(path)
    return sorted(x.path for x in fs.get_file_info(pafs.FileSelector(folder, recursive=True)) if x.is_file and x.size and not x.base_name.startswith(("_", ".")))


def _rows(path: str, name: str):
    fs, _ = _open(path)
    with fs.open_input_file(name) as f:
        for k, raw in enumerate(f.read().decode("utf-8", "replace").split("\n")):
            if m := LINE.match(raw):
                yield (name.rpartition("/")[2], k, m[1], m[4], m[5])


class File(InputPartition):
    def __init__(self, name: str):
        self.name = name


class RingReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        return [File(n) for n in _files(self.path)]

    def read(self, partition):
        yield from _rows(self.path, partition.name)


class RingStream(SimpleDataSourceStreamReader):
    """New files, in the order of names, a batch for each look at the folder."""

    def __init__(self, path: str):
        self.path = path

    def initialOffset(self):
        return {"after": ""}

    def read(self, start):
        new = [n for n in _files(self.path) if n > start["after"]]
        return iter([r for n in new for r in _rows(self.path, n)]), {"after": new[-1] if new else start["after"]}

    def readBetweenOffsets(self, start, end):
        return iter([r for n in _files(self.path) if start["after"] < n <= end["after"] for r in _rows(self.path, n)])


class RingSource(DataSource):
    @classmethod
    def name(cls):
        return "log_ring"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return RingReader(self.options["path"])

    def simpleStreamReader(self, schema):
        return RingStream(self.options["path"])
