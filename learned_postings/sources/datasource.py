"""A Python data source over stored segments: `spark.read.format("learned_postings")`.

Filters on list_id and key are pushed down: they skip whole segments by their key
range before any residual is decoded.
"""

from __future__ import annotations

import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.dataset as ds
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, In, InputPartition, LessThan, LessThanOrEqual
from pyspark.sql.types import StructType

from ..operators.plafit import predict


class _Part(InputPartition):
    def __init__(self, file: str):
        self.file = file


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path.removeprefix("file://")
        self.lists: list[str] | None = None
        self.lo, self.hi = None, None

    def pushFilters(self, filters: list[Filter]):
        for f in filters:
            column = f.attribute[0]
            if column == "list_id" and isinstance(f, (EqualTo, In)):
                self.lists = [f.value] if isinstance(f, EqualTo) else list(f.value)
            elif column == "key" and isinstance(f, (GreaterThan, GreaterThanOrEqual)):
                self.lo = f.value
            elif column == "key" and isinstance(f, (LessThan, LessThanOrEqual)):
                self.hi = f.value
            elif column == "key" and isinstance(f, EqualTo):
                self.lo = self.hi = f.value
            yield f  # rows of a kept segment are still checked

    def partitions(self):
        return [_Part(f) for f in ds.dataset(self.path, format="parquet").files]

    def read(self, part: _Part):
        keep = None
        for c in (
            pc.field("list_id").isin(self.lists) if self.lists is not None else None,
            pc.field("last_key") >= self.lo if self.lo is not None else None,
            pc.field("first_key") <= self.hi if self.hi is not None else None,
        ):
            if c is not None:
                keep = c if keep is None else keep & c
        import numpy as np

        for b in ds.dataset(part.file, format="parquet").to_batches(filter=keep, columns=["list_id", "s", "n", "dx", "dy", "x_lo", "y_lo", "residuals"]):
            for g in b.to_pylist():
                i = np.arange(g["s"], g["s"] + g["n"])
                k = predict(i, g["dx"], g["dy"], g["x_lo"], g["y_lo"]) + np.array(g["residuals"], np.int64)
                yield pa.RecordBatch.from_arrays([pa.array([g["list_id"]] * g["n"]), pa.array(i), pa.array(k)], names=["list_id", "pos", "key"])


class LearnedPostingsSource(DataSource):
    """Options: path of a folder of segment files in array layout."""

    @classmethod
    def name(cls) -> str:
        return "learned_postings"

    def schema(self) -> str:
        return "list_id string, pos long, key long"

    def reader(self, schema: StructType) -> DataSourceReader:
        return _Reader(self.options["path"])
