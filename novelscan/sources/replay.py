"""A streaming source that replays a stored series at a fixed rate.

``spark.dataSource.register(SeriesReplay)``, then ``spark.readStream.format("series_replay")`` with the
options path (Parquet with series_id, pos, value), rate (positions a micro-batch) and parts (tasks a
micro-batch). Offsets are positions, so a restarted query goes on where it was.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.dataset as ds
from pyarrow import fs
from pyspark.sql.datasource import DataSource, DataSourceStreamReader, InputPartition

SCHEMA = "series_id string, pos long, value double"


class _Range(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _Reader(DataSourceStreamReader):
    def __init__(self, options: dict):
        self.path, self.rate, self.parts = options["path"], int(options.get("rate", 1000)), int(options.get("parts", 1))
        self.sent = self.last = None

    def _rows(self) -> ds.Dataset:
        system, path = fs.FileSystem.from_uri(self.path) if "://" in self.path or self.path.startswith("file:") else (fs.LocalFileSystem(), self.path)
        return ds.dataset(path, filesystem=system, format="parquet")

    def initialOffset(self) -> dict:
        return {"pos": 0}

    def latestOffset(self) -> dict:
        """One rate further than the last call, up to the end of the series."""
        if self.last is None:
            tops = [pc.max(b.column("pos")).as_py() for b in self._rows().to_batches(columns=["pos"]) if b.num_rows]
            self.last = max(tops, default=0)
        self.sent = min(self.last, (self.sent or 0) + self.rate)
        return {"pos": self.sent}

    def partitions(self, start: dict, end: dict) -> list[InputPartition]:
        lo, hi = start["pos"], end["pos"]
        self.sent = max(self.sent or 0, hi)  # after a restart the rate counts from here
        step = max(1, -(-(hi - lo) // self.parts))
        return [_Range(a + 1, min(hi, a + step)) for a in range(lo, hi, step)] or [_Range(lo + 1, lo)]

    def read(self, partition: _Range) -> Iterator[pa.RecordBatch]:
        at = ds.field("pos")
        yield from self._rows().to_table(columns=["series_id", "pos", "value"], filter=(at >= partition.first) & (at <= partition.last)).cast(
            pa.schema([("series_id", pa.string()), ("pos", pa.int64()), ("value", pa.float64())])).to_batches()


class SeriesReplay(DataSource):
    @classmethod
    def name(cls) -> str:
        return "series_replay"

    def schema(self) -> str:
        return SCHEMA

    def streamReader(self, schema) -> DataSourceStreamReader:
        return _Reader(self.options)
