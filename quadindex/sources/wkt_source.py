"""A Python data source: folders of text lines ``polygon_id<TAB>WKT`` as tables, one partition a file.

``spark.dataSource.register(PolygonLines)``, then ``spark.read.format("polygon_lines").load(folder)``. The folder is one
that driver and executors share. The text stays text: ``formats.read_wkt`` makes edges of it inside the engine.
"""

from __future__ import annotations

from collections.abc import Iterator
from pathlib import Path

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _File(InputPartition):
    def __init__(self, path: str):
        super().__init__(path)
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, folder: str):
        self.folder = Path(folder.removeprefix("file://"))

    def partitions(self) -> list[_File]:
        files = [self.folder] if self.folder.is_file() else sorted(f for f in self.folder.iterdir() if f.is_file() and f.name[0] not in "._")
        return [_File(str(f)) for f in files]

    def read(self, partition: _File | None) -> Iterator[tuple]:
        if partition is None:  # an empty folder
            return
        with open(partition.path, encoding="utf-8") as lines:
            for line in lines:
                key, _, wkt = line.rstrip("\n").partition("\t")
                yield (int(key) if key.strip().lstrip("-").isdigit() else None, wkt or None)


class PolygonLines(DataSource):
    @classmethod
    def name(cls) -> str:
        return "polygon_lines"

    def schema(self) -> str:
        return "polygon_id bigint, wkt string"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])
