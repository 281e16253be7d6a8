"""A Python data source over a stored index: format "strsim_index", with filters on tokens and lengths pushed to the files."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
import pyarrow.dataset as ds
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThanOrEqual, In, InputPartition, LessThanOrEqual

SCHEMA = "t string, sid long, len double"


class _File(InputPartition):
    def __init__(self, path: str):
        super().__init__(path)


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path
        self.tokens: list[str] | None = None
        self.low: float | None = None
        self.high: float | None = None

    def pushFilters(self, filters: list[Filter]) -> Iterable[Filter]:
        for f in filters:
            column = f.attribute[0] if hasattr(f, "attribute") else None
            if isinstance(f, EqualTo) and column == "t":
                self.tokens = [f.value]
            elif isinstance(f, In) and column == "t":
                self.tokens = list(f.value)
            elif isinstance(f, GreaterThanOrEqual) and column == "len":
                self.low = f.value
            elif isinstance(f, LessThanOrEqual) and column == "len":
                self.high = f.value
            else:
                yield f

    def partitions(self) -> list[InputPartition]:
        files = ds.dataset(self.path, format="parquet", exclude_invalid_files=True).files
        return [_File(f) for f in sorted(files)]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        want = None
        for e in (
            ds.field("t").isin(self.tokens) if self.tokens is not None else None,
            ds.field("len") >= self.low if self.low is not None else None,
            ds.field("len") <= self.high if self.high is not None else None,
        ):
            want = e if want is None else want & e if e is not None else want
        yield from ds.dataset(partition.value, format="parquet").to_batches(columns=["t", "sid", "len"], filter=want)


class StrsimIndexSource(DataSource):
    """spark.read.format("strsim_index").load(<entries of one segment>), on file systems that pyarrow opens."""

    @classmethod
    def name(cls) -> str:
        return "strsim_index"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])


def register(spark) -> None:
    from ..plans.shipping import ship

    ship(spark)
    spark.dataSource.register(StrsimIndexSource)
