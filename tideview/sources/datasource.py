"""A Python data source for stored change logs: spark.read.format("changelog").options(path=..., lo=..., hi=...).load(), a partition for each
bucket of each append that the manifest shows. Paths are URIs of any file system that pyarrow knows, or local ones."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.dataset as ds
from pyarrow import fs
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..operators.algebra import SEQ
from .changelog import BUCKET, buckets_of


class ChangeLogSource(DataSource):
    """Options: path, schema by .schema(), lo and hi (commits of (lo, hi])."""

    @classmethod
    def name(cls) -> str:
        return "changelog"

    def schema(self) -> str:
        raise ValueError("a changelog needs an explicit schema")

    def reader(self, schema) -> DataSourceReader:  # noqa: ANN001
        return _Reader(self.options, [f.name for f in schema.fields])


class _Reader(DataSourceReader):
    def __init__(self, options, columns: list[str]):  # noqa: ANN001
        self.path, self.columns = options["path"].rstrip("/"), columns
        self.lo, self.hi = int(options.get("lo", -1)), int(options["hi"])

    def _files(self) -> tuple[fs.FileSystem, str]:
        return fs.FileSystem.from_uri(self.path) if "://" in self.path else (fs.LocalFileSystem(), self.path.removeprefix("file:"))

    def partitions(self) -> list[InputPartition]:
        files, root = self._files()
        versions = sorted(x.path for x in files.get_file_info(fs.FileSelector(f"{root}/manifest/log")) if x.path.endswith(".json"))
        with files.open_input_stream(versions[-1]) as f:
            manifest = json.loads(f.read())
        if self.lo < manifest.get("vacuumed", -1):
            raise ValueError(f"changes up to {manifest['vacuumed']} are gone")
        first, last = buckets_of(self.lo, self.hi, manifest["width"])
        return [InputPartition((p, k)) for p, found in manifest["parts"].items() for k in found if first <= int(k) <= last]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        files, root = self._files()
        part, bucket = partition.value
        where = (ds.field(SEQ) > self.lo) & (ds.field(SEQ) <= self.hi)
        yield from ds.dataset(f"{root}/changes/part={part}/{BUCKET}={bucket}", filesystem=files, format="parquet").to_batches(columns=self.columns, filter=where)


def register(spark) -> None:  # noqa: ANN001
    spark.dataSource.register(ChangeLogSource)
