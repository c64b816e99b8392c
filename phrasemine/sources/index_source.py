"""A Python data source over a saved index: band folders are partitions, and filters on band and doc_id are taken over.

Register with spark.dataSource.register(IndexSource) and read with spark.read.format("phrase_index").load(path). Filters
arrive when spark.sql.python.filterPushdown.enabled is true; without them everything is read and Spark filters.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.dataset as ds
import pyarrow.fs as pafs
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, In, InputPartition, LessThan, LessThanOrEqual
from pyspark.sql.pandas.types import from_arrow_schema
from pyspark.sql.types import StructType

_COMPARE = {EqualTo: "eq", GreaterThan: "gt", GreaterThanOrEqual: "ge", LessThan: "lt", LessThanOrEqual: "le"}
_HANDLED = ("band", "doc_id")


@dataclass
class Fragment(InputPartition):
    path: str


class IndexSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "phrase_index"

    def _dataset(self) -> ds.Dataset:
        fs, path = pafs.FileSystem.from_uri(self.options["path"] if "://" in self.options["path"] else f"file://{self.options['path']}")
        return ds.dataset(f"{path}/data", filesystem=fs, format="parquet", partitioning=ds.partitioning(pa.schema([("band", pa.int32())]), flavor="hive"))

    def schema(self) -> StructType:
        return from_arrow_schema(self._dataset().schema)

    def reader(self, schema: StructType) -> DataSourceReader:
        return IndexReader(self._dataset())


class IndexReader(DataSourceReader):
    def __init__(self, dataset: ds.Dataset) -> None:
        self.dataset, self.where = dataset, None

    def pushFilters(self, filters: list[Filter]) -> Iterable[Filter]:  # noqa: N802
        for f in filters:
            column = f.attribute[0] if len(f.attribute) == 1 else None
            if column in _HANDLED and column in self.dataset.schema.names and (type(f) in _COMPARE or isinstance(f, In)):
                x = ds.field(column)
                test = x.isin(list(f.value)) if isinstance(f, In) else {"eq": x == f.value, "gt": x > f.value, "ge": x >= f.value, "lt": x < f.value, "le": x <= f.value}[_COMPARE[type(f)]]
                self.where = test if self.where is None else self.where & test
            else:
                yield f

    def partitions(self) -> list[Fragment]:
        return [Fragment(p.path) for p in self.dataset.get_fragments(filter=self.where)]

    def read(self, partition: Fragment) -> Iterator[pa.RecordBatch]:
        one = next(f for f in self.dataset.get_fragments() if f.path == partition.path)
        yield from one.to_batches(schema=self.dataset.schema, filter=self.where)
