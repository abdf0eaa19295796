"""``spark.read.format('ladder')``: index rows of chosen lists, one input partition for each file."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.dataset as ds
import pyarrow.fs as pafs
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.pandas.types import from_arrow_schema


class LadderPart(InputPartition):
    def __init__(self, path: str):
        super().__init__(path)
        self.path = path


def _place(path: str) -> tuple[pafs.FileSystem, str]:
    """File system and path of a URI (file, hdfs, s3, ...) or of a plain path."""
    return pafs.FileSystem.from_uri(path if "://" in path else "file://" + path.removeprefix("file:"))


class LadderReader(DataSourceReader):
    def __init__(self, options: dict):
        self.root = options["path"].rstrip("/")
        self.cells = [int(c) for c in options.get("cells", "").split(",") if c.strip()]

    def dataset(self, files: list[str] | None = None) -> ds.Dataset:
        fs, path = _place(f"{self.root}/rows")
        return ds.dataset(files or path, format="parquet", filesystem=fs)

    def partitions(self) -> list[InputPartition]:
        return [LadderPart(f) for f in sorted(self.dataset().files)]

    def read(self, partition: LadderPart) -> Iterator[pa.RecordBatch]:
        wanted = ds.field("cell").isin(self.cells) if self.cells else None
        yield from self.dataset([partition.path]).to_batches(filter=wanted, batch_size=8192)


class LadderSource(DataSource):
    """Options: ``path`` (an index folder that every executor can open) and ``cells`` (numbers with commas; all without it)."""

    @classmethod
    def name(cls) -> str:
        return "ladder"

    def schema(self):
        return from_arrow_schema(LadderReader(self.options).dataset().schema)

    def reader(self, schema) -> DataSourceReader:
        return LadderReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(LadderSource)
