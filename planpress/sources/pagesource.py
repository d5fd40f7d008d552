"""Compressed tables as a data source: spark.read.format("planpress").load(path).

The reader runs on executors, a partition for each part file of the pages, and decodes only the columns of the schema it
is asked for. It opens part files itself, so the path must be one that Python can reach on every executor; for stores
that only Spark reads, read_compressed() and decompress() do the same through Spark's Parquet scan.
"""

from __future__ import annotations

import json

from pyspark.sql import SparkSession
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from planpress.plans.execute import PageCodec
from planpress.plans.plan import parse_plan


def _store(path: str):
    import pyarrow.fs as pafs

    return pafs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (pafs.LocalFileSystem(), path)


def _files(path: str, suffix: str) -> list[str]:
    import pyarrow.fs as pafs

    store, root = _store(path)
    found = store.get_file_info(pafs.FileSelector(root))
    return sorted(f.path for f in found if f.is_file and f.base_name.startswith("part-") and f.base_name.endswith(suffix))


def _spec(path: str) -> tuple[object, T.StructType]:
    store, _ = _store(path)
    with store.open_input_stream(_files(f"{path}/plan", ".txt")[0]) as f:
        raw = json.loads(f.read().decode())
    return parse_plan(raw["plan"]), T.StructType.fromJson(raw["schema"])


class PagePart(InputPartition):
    def __init__(self, file: str):
        self.file = file


class PageReader(DataSourceReader):
    def __init__(self, path: str, schema: T.StructType):
        self.path, self.wanted = path, schema

    def partitions(self):
        return [PagePart(f) for f in _files(f"{self.path}/pages", ".parquet")]

    def read(self, partition):
        import pyarrow.parquet as pq
        from pyspark.sql.pandas.types import to_arrow_schema

        import pyarrow as pa

        plan, schema = _spec(self.path)
        codec, names, fields = PageCodec(plan, schema), self.wanted.names, to_arrow_schema(self.wanted)
        blobs = codec.blobs_of(names)
        store, _ = _store(self.path)
        with pq.ParquetFile(store.open_input_file(partition.file)) as file:
            for batch in file.iter_batches(1, columns=["n_rows", *[f"b:{c}" for c in blobs]]):
                for row in batch.to_pylist():
                    found = codec.decode({c: row[f"b:{c}"] for c in blobs}, row["n_rows"], names)
                    yield pa.RecordBatch.from_arrays([found[c].cast(fields.field(c).type) for c in names], schema=fields)


class PlanpressSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "planpress"

    def schema(self) -> T.StructType:
        return _spec(self.options["path"])[1]

    def reader(self, schema: T.StructType) -> PageReader:
        return PageReader(self.options["path"], schema)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(PlanpressSource)
