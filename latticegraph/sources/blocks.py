"""A data source over a stored cube: one input partition per slice file, filters on slices and strips pushed down.

For cubes in a folder that all executors mount; ``storage.layout.read_cube`` reads any store.
"""

from __future__ import annotations

import os
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, InputPartition

COLUMNS = {"src": "bigint", "dst": "bigint", "weight": "double", "prob": "double", "strip_id": "int", "dice_id": "int"}


class BlockFile(InputPartition):
    def __init__(self, path: str, slice_id: int):
        super().__init__(path)
        self.path, self.slice_id = path, slice_id


class BlockReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path[5:] if path.startswith("file:") else path
        self.slices: set[int] | None = None
        self.strips: set[int] | None = None

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        """Equality on slice_id picks folders; on strip_id it is passed to the Parquet reader. Others go back to Spark."""
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("slice_id",):
                self.slices = {f.value} if self.slices is None else self.slices & {f.value}
            elif isinstance(f, EqualTo) and f.attribute == ("strip_id",):
                self.strips = {f.value} if self.strips is None else self.strips & {f.value}
            else:
                yield f

    def partitions(self) -> list[BlockFile]:
        found = []
        for top in ("edges_in", "edges_out"):
            base = os.path.join(self.path, top)
            for folder in sorted(os.listdir(base)) if os.path.isdir(base) else ():
                if folder.startswith("slice_id="):
                    k = int(folder.split("=")[1])
                    if self.slices is None or k in self.slices:
                        found += [BlockFile(os.path.join(base, folder, f), k) for f in sorted(os.listdir(os.path.join(base, folder))) if f.endswith(".parquet")]
        return found or [BlockFile("", -1)]

    def read(self, partition: BlockFile):
        import pyarrow as pa
        import pyarrow.dataset as ds

        if not partition.path:
            return
        where = ds.field("strip_id").isin(sorted(self.strips)) if self.strips is not None else None
        for batch in ds.dataset(partition.path).to_batches(columns=list(COLUMNS), filter=where):
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([partition.slice_id] * batch.num_rows, pa.int32())], [*COLUMNS, "slice_id"])


class CubeSource(DataSource):
    """spark.read.format("latticegraph").load(path) after ``spark.dataSource.register(CubeSource)``."""

    @classmethod
    def name(cls) -> str:
        return "latticegraph"

    def schema(self) -> str:
        return ", ".join(f"{k} {v}" for k, v in COLUMNS.items()) + ", slice_id int"

    def reader(self, schema) -> BlockReader:
        return BlockReader(self.options["path"])
