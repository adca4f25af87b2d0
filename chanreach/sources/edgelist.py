"""Blank-separated "src dst time" files as a data source of its own (O3): ``spark.read.format("contacts").load(folder)``.

A time range given as options (``first``, ``last``) is applied while lines are parsed, so rows outside never leave the reader;
one partition per file.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType


class File(InputPartition):
    def __init__(self, path: str):
        super().__init__(path)
        self.path = path


class ContactReader(DataSourceReader):
    def __init__(self, options: dict):
        self.path = options.get("path", "")
        self.first, self.last = int(options.get("first", -(1 << 62))), int(options.get("last", 1 << 62))

    def _fs(self):
        from pyarrow import fs

        return fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path.removeprefix("file:"))

    def partitions(self) -> list[InputPartition]:
        from pyarrow import fs

        system, base = self._fs()
        info = system.get_file_info(base)
        if info.type == fs.FileType.File:
            return [File(base)]
        found = system.get_file_info(fs.FileSelector(base, recursive=True))
        return [File(f.path) for f in found if f.type == fs.FileType.File and not f.base_name.startswith(("_", "."))]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        system, _ = self._fs()
        schema = pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("t", pa.int64())])
        columns: tuple[list, list, list] = ([], [], [])
        with system.open_input_stream(partition.path) as raw:
            rest = b""
            while True:
                block = raw.read(1 << 20)
                lines = (rest + block).split(b"\n")
                rest = lines.pop() if block else b""
                for line in lines:
                    parts = line.split()
                    if len(parts) >= 3 and self.first <= int(parts[2]) <= self.last:
                        for c, x in zip(columns, parts):
                            c.append(int(x))
                if len(columns[0]) >= 50_000 or not block:
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], schema=schema)
                    columns = ([], [], [])
                if not block:
                    break


class EdgeListSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "contacts"

    def schema(self) -> str:
        return "src long, dst long, t long"

    def reader(self, schema: StructType) -> DataSourceReader:
        return ContactReader(self.options)
