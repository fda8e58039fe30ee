"""A data source that serves one cuboid of a saved cube: spark.read.format("interval_cube").

Options: path (of `IntervalCube.save`), dims (the cube's, in order), cuboid (names, by comma), push ("true": equality filters on
shown dimensions are pushed down, where the session allows that for Python sources). Only folders of FIXED masks that the cuboid can have are listed. Files are read by pyarrow, through the
file system of the path's scheme, one partition for each file.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations
from urllib.parse import urlparse

import pyarrow as pa
import pyarrow.dataset as ds
from pyarrow import fs
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, InputPartition
from pyspark.sql.pandas.types import from_arrow_schema


def _open(path: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(path) if urlparse(path).scheme else (fs.LocalFileSystem(), path)


class CubeSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "interval_cube"

    def _parts(self) -> tuple[list[str], list[str], str]:
        return self.options["dims"].split(","), [x for x in self.options.get("cuboid", "").split(",") if x], self.options["path"]

    def _files(self) -> dict[int, list[str]]:
        dims, cuboid, path = self._parts()
        places = sorted(dims.index(x) for x in cuboid)
        masks = {sum(1 << i for i in (places[0], *c)) for k in range(len(places)) for c in combinations(places[1:], k)} if places else {0}
        system, root = _open(f"{path}/intervals")
        out: dict[int, list[str]] = {}
        for f in system.get_file_info(fs.FileSelector(root, recursive=True)):
            folder = f.path.rpartition("/")[0].rpartition("/")[2]
            if f.path.endswith(".parquet") and folder.startswith("fixed_mask=") and (mask := int(folder.split("=")[1])) in masks:
                out.setdefault(mask, []).append(f.path)
        return out

    def schema(self):
        _, cuboid, path = self._parts()
        files = self._files()
        system, _ = _open(path)
        any_file = next(iter(files.values()))[0]
        held = ds.dataset(any_file, filesystem=system, format="parquet").schema
        dims = set(self._parts()[0])
        names = [*cuboid, *(n for n in held.names if n not in dims and n != "implied_mask")]
        return from_arrow_schema(pa.schema([held.field(n) for n in names]))

    def reader(self, schema) -> CubeReader:
        return (PushingReader if self.options.get("push") == "true" else CubeReader)(self, schema)


class CubeReader(DataSourceReader):
    def __init__(self, source: CubeSource, schema):
        self.schema = schema
        self.dims, self.cuboid, self.path = source._parts()
        self.files = source._files()
        self.equal: list[tuple[str, object]] = []

    def partitions(self) -> list[InputPartition]:
        return [InputPartition((mask, f)) for mask, found in sorted(self.files.items()) for f in found]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        mask, path = partition.value
        need = sum(1 << self.dims.index(x) for x in self.cuboid) & ~mask
        system, _ = _open(self.path)
        data = ds.dataset(path, filesystem=system, format="parquet")
        keep = None
        for x, v in self.equal:
            keep = (ds.field(x) == v) if keep is None else keep & (ds.field(x) == v)
        names = [f.name for f in self.schema.fields]
        for batch in data.to_batches(columns=[*names, "implied_mask"], filter=keep):
            implied = batch.column(len(names)).to_numpy()
            rows = batch.filter(pa.array((implied & need) == need))
            if rows.num_rows:
                yield rows.select(names)


class PushingReader(CubeReader):
    def pushFilters(self, filters: list) -> Iterator:  # noqa: N802
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute[0] in self.cuboid:
                self.equal.append((f.attribute[0], f.value))
            else:
                yield f


def register(spark: SparkSession) -> None:
    spark.dataSource.register(CubeSource)
