"""A stored index as a data source for SQL: `spark.read.format("slicetext")`.

Options: ``path`` of a sealed level (Parquet files sorted by slot), and ``slots`` and
``ranges`` of the store it is of (by default no files are left out). Equality on ``slot``
is pushed down (where `spark.sql.python.filterPushdown.enabled` is on): files of other
slot ranges aren't read, and row groups that can't hold it are skipped. Rows are handed
over as Arrow batches.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, InputPartition
from pyspark.sql.types import StructType


class IndexSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "slicetext"

    def schema(self) -> str:
        return "slot long, code long, bucket_no long, ptrs array<long>"

    def reader(self, schema: StructType) -> IndexReader:
        return IndexReader(self.options["path"], int(self.options.get("slots", 0)), int(self.options.get("ranges", 16)))


class IndexReader(DataSourceReader):
    def __init__(self, path: str, slots: int = 0, ranges: int = 16):
        self.path, self.slots, self.ranges, self.slot = path, slots, ranges, None

    def pushFilters(self, filters: list[Filter]) -> Iterable[Filter]:
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("slot",):
                self.slot = f.value
            else:
                yield f

    def partitions(self) -> list[InputPartition]:
        import pyarrow.dataset as ds

        files = ds.dataset(self.path, format="parquet", partitioning="hive").files
        if self.slot is not None and self.slots:
            own = f"/slot_range={self.slot * self.ranges // self.slots}/"
            files = [f for f in files if own in f]
        return [InputPartition(f) for f in files]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        import pyarrow.compute as pc
        import pyarrow.dataset as ds

        found = ds.dataset(partition.value, format="parquet")
        yield from found.to_batches(columns=["slot", "code", "bucket_no", "ptrs"], filter=None if self.slot is None else pc.field("slot") == self.slot)
