"""A Python data source for the lattice's trails: format("trails"), options path and users (a slice of them)."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _Slice(InputPartition):
    def __init__(self, group: int):
        self.group = group


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.slices = options["path"], int(options.get("slices", 4))

    def partitions(self):
        return [_Slice(i) for i in range(self.slices)]

    def read(self, partition: _Slice):
        import json

        import pyarrow.parquet as pq

        for batch in pq.ParquetFile(self.path).iter_batches(columns=["event_id", "user_id", "event_type", "props"]):
            for e, u, kind, props in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if u % self.slices == partition.group:
                    k = json.loads(props)["k"]
                    yield e, u, k % 10 * 120 + e * 37 % 121 - 60, k // 10 * 120 + e * 53 % 121 - 60, [kind]


class TrailSource(DataSource):
    """Event trails straight from a file that every executor can open."""

    @classmethod
    def name(cls) -> str:
        return "trails"

    def schema(self) -> str:
        return "post_id long, user_id long, gx long, gy long, kws array<string>"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)
