"""format('gridtop'): a stored grid of dense blocks as a Python data source, one input partition for each block file."""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual

from ..spec import GridSpec


def open_folder(path: str):
    """(file system, path) of a local or remote folder, by its address."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (fs.LocalFileSystem(), path)


class BlockPart(InputPartition):
    def __init__(self, file: str):
        self.file = file


class GridReader(DataSourceReader):
    """The crop option, {"d_x": [lo, hi]} as JSON, limits dims; blocks that lie outside are not decoded."""

    def __init__(self, options):
        self.spec = GridSpec.from_json(options["spec"])
        self.attr, self.folder = options["attr"], options["blocks"].replace("file:///", "/").replace("file:/", "/")
        self.ranges = {d.cell: [d.lo, d.hi] for d in self.spec.dims} | json.loads(options.get("crop", "{}"))

    def partitions(self):
        from pyarrow import fs

        files, path = open_folder(self.folder)
        return [BlockPart(i.path) for i in files.get_file_info(fs.FileSelector(path)) if i.path.endswith(".parquet")]

    def read(self, partition):
        import pyarrow.parquet as pq

        files, _ = open_folder(self.folder)
        for r in pq.read_table(partition.file, filesystem=files).to_pylist():
            shape, lo = tuple(r["shape"]), r["lo"]
            if any(a > self.ranges[d.cell][1] or a + n - 1 < self.ranges[d.cell][0] for d, a, n in zip(self.spec.dims, lo, shape, strict=True)):
                continue
            mask = np.unpackbits(np.frombuffer(r["mask"], np.uint8), count=int(np.prod(shape))).astype(bool).reshape(shape)
            at = np.argwhere(mask) + np.array(lo)
            data = np.frombuffer(r["data"], np.int64).reshape(shape)[mask]
            keep = np.ones(len(at), bool)
            for i, d in enumerate(self.spec.dims):
                keep &= (at[:, i] >= self.ranges[d.cell][0]) & (at[:, i] <= self.ranges[d.cell][1])
            yield pa.RecordBatch.from_arrays([*(pa.array(at[keep, i]) for i in range(len(shape))), pa.array(data[keep])], names=[*self.spec.cells, self.attr])


class PushingReader(GridReader):
    """Filters on dims become ranges."""

    def pushFilters(self, filters) -> Iterator:
        for f in filters:
            name = f.attribute[0] if hasattr(f, "attribute") and len(f.attribute) == 1 else None
            if name in self.ranges and isinstance(f, (EqualTo, GreaterThan, GreaterThanOrEqual, LessThan, LessThanOrEqual)):
                r = self.ranges[name]
                if isinstance(f, (EqualTo, GreaterThanOrEqual, GreaterThan)):
                    r[0] = max(r[0], f.value + isinstance(f, GreaterThan))
                if isinstance(f, (EqualTo, LessThanOrEqual, LessThan)):
                    r[1] = min(r[1], f.value - isinstance(f, LessThan))
            else:
                yield f


class GridSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "gridtop"

    def schema(self) -> str:
        spec = GridSpec.from_json(self.options["spec"])
        return ", ".join(f"{c} long" for c in spec.cells) + f", {self.options['attr']} long"

    def reader(self, schema) -> GridReader:
        return GridReader(self.options)


class PushingSource(GridSource):
    def reader(self, schema) -> GridReader:
        return PushingReader(self.options)


def register(spark: SparkSession) -> None:
    """Takes filters over where the session has that switched on, as it is."""
    pushes = spark.conf.get("spark.sql.python.filterPushdown.enabled", "false") == "true"
    spark.dataSource.register(PushingSource if pushes else GridSource)
