"""A data source for SQL: ``spark.read.format("striped").option("path", ...).option("catalog", ...)``.

The path is a table of ``write_striped``, the catalogue one of ``index.save``. Equality and IN filters on indexed columns are looked up while the scan is
planned, segment by segment, and only candidate stripes of each file are read; files without an index are read whole, and the filters stay in the query. Reading
goes through Arrow, so both paths have to be such that the driver and the executors can open. Needs ``spark.sql.python.filterPushdown.enabled``.
"""

from __future__ import annotations

import os
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.dataset as ds
import pyarrow.parquet as pq
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, In, InputPartition
from pyspark.sql.pandas.types import from_arrow_schema

from ..operators.index import Packed
from ..operators.layout import segment_of_name


def text_of(value) -> str | None:
    """The canonical text of a pushed literal."""
    if value is None:
        return None
    if isinstance(value, bool):
        return str(int(value))
    if isinstance(value, int):
        return str(value)
    return value if isinstance(value, str) else None


class Stripe(InputPartition):
    def __init__(self, path: str, groups: list[int]):
        self.path, self.groups = path, groups


class StripedReader(DataSourceReader):
    def __init__(self, path: str, catalog: str | None, schema: pa.Schema):
        self.path, self.catalog, self.schema, self.asked = path, catalog, schema, {}

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if isinstance(f, (EqualTo, In)) and len(f.attribute) == 1:
                values = [f.value] if isinstance(f, EqualTo) else list(f.value)
                texts = [text_of(v) for v in values]
                if all(t is not None for t in texts) and not pa.types.is_floating(self.schema.field(f.attribute[0]).type):
                    self.asked.setdefault(f.attribute[0], []).append(texts)
            yield f  # Spark applies it again

    def candidates(self) -> dict[int, set[int]]:
        """Candidate stripes of each segment that every filter on an indexed column could be looked up in; other segments are read whole."""
        out: dict[int, set[int]] = {}
        for column, lists in self.asked.items() if self.catalog else ():
            folder = os.path.join(self.catalog, f"column_name={column}")
            if not os.path.isdir(folder):
                continue
            found: dict[int, list[set[int]]] = {}  # for each segment what each list may be in, over the parts of its index
            for batch in ds.dataset(folder).to_batches(batch_size=1):
                for row in batch.to_pylist():
                    own = Packed(row | {"column_name": column})
                    known = found.setdefault(own.segment, [set() for _ in lists])
                    for hits, texts in zip(known, lists, strict=True):
                        hits |= own.stripes_of(texts)
            for segment, known in found.items():
                for hit in known:
                    out[segment] = out[segment] & hit if segment in out else hit
        return out

    def partitions(self) -> list[Stripe]:
        chosen = self.candidates()
        out = []
        for f in sorted(ds.dataset(self.path).files):
            own = chosen.get(segment_of_name(f))
            if own is not None and not own:
                continue
            meta = pq.ParquetFile(f).metadata
            at = meta.schema.names.index("stripe_id")
            groups = [g for g in range(meta.num_row_groups) if own is None or meta.row_group(g).column(at).statistics.min in own]
            if groups:
                out.append(Stripe(f, groups))
        return out or [Stripe("", [])]

    def read(self, partition: Stripe) -> Iterator[pa.RecordBatch]:
        if partition.path:
            f = pq.ParquetFile(partition.path)
            for g in partition.groups:
                yield from f.read_row_group(g).cast(self.schema).to_batches()


class StripedSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "striped"

    def _arrow(self) -> pa.Schema:
        schema = ds.dataset(self.options["path"]).schema
        fix = lambda t: pa.timestamp("us", t.tz) if pa.types.is_timestamp(t) else t
        return pa.schema([pa.field(f.name, fix(f.type)) for f in schema])

    def schema(self):
        return from_arrow_schema(self._arrow())

    def reader(self, schema) -> StripedReader:
        return StripedReader(self.options["path"], self.options.get("catalog"), self._arrow())


def register(spark) -> None:
    spark.dataSource.register(StripedSource)
