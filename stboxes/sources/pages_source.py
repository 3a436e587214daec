"""A data source that reads tree pages by time: only files whose slab meets the filter on q1 and q2 are planned.

    spark.dataSource.register(BoxSlabs)
    spark.read.format("box_slabs").option("path", folder).option("q1", 40).option("q2", 50).load()

The folder is what index.build.write_versioned writes. `box_slabs_pushing` also prunes by filters on `slab`.
"""

from __future__ import annotations

import re

import pyarrow as pa
import pyarrow.parquet as pq
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThanOrEqual, InputPartition, LessThanOrEqual

from .tables import BOX


class BoxSlabs(DataSource):
    @classmethod
    def name(cls) -> str:
        return "box_slabs"

    def schema(self) -> str:
        return f"{BOX}, slab bigint"

    def reader(self, schema) -> "SlabReader":
        return SlabReader(self.options)


class Slab(InputPartition):
    def __init__(self, path: str, slab: int):
        self.path, self.slab = path, slab


class SlabReader(DataSourceReader):
    def __init__(self, options: dict):
        self.root = options["path"]
        self.slab_size = int(options.get("slab", 16))
        self.low = int(options["q1"]) // self.slab_size if "q1" in options else None
        self.high = int(options["q2"]) // self.slab_size if "q2" in options else None

    def partitions(self) -> list[Slab]:
        from pyarrow import fs

        files, root = fs.FileSystem.from_uri(self.root) if "://" in self.root else (fs.LocalFileSystem(), self.root)
        found = []
        for info in files.get_file_info(fs.FileSelector(root, recursive=True)):
            slab = re.search(r"/slab=(-?\d+)/", info.path)
            if info.is_file and info.path.endswith(".parquet") and slab:
                number = int(slab[1])
                if (self.low is None or number >= self.low) and (self.high is None or number <= self.high):
                    found.append(Slab(info.path, number))
        return found or [Slab("", 0)]

    def read(self, partition: Slab):
        if not partition.path:
            return
        table = pq.ParquetFile(partition.path).read([c.split()[0] for c in BOX.split(", ")])
        table = table.append_column("slab", pa.array([partition.slab] * len(table), pa.int64()))
        yield from table.to_batches()


class PushingReader(SlabReader):
    """The reader for sessions with spark.sql.python.filterPushdown.enabled: filters on slab prune files."""

    def pushFilters(self, filters):
        for f in filters:
            on_slab = f.attribute == ("slab",) if hasattr(f, "attribute") else False
            if on_slab and isinstance(f, (EqualTo, GreaterThanOrEqual)):
                self.low = f.value if self.low is None else max(self.low, f.value)
            if on_slab and isinstance(f, (EqualTo, LessThanOrEqual)):
                self.high = f.value if self.high is None else min(self.high, f.value)
            yield f  # Spark still checks each row


class PushingBoxSlabs(BoxSlabs):
    @classmethod
    def name(cls) -> str:
        return "box_slabs_pushing"

    def reader(self, schema) -> PushingReader:
        return PushingReader(self.options)
