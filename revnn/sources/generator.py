"""Generated normal objects as a data source: spark.read.format("normal_objects").option("rows", n)...; partitions are ranges of ids."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Ids(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class NormalObjects(DataSource):
    """Options: rows, attributes (3), cells (50), partitions (8). Columns o_1 (id) and v_1.. : the integers of workloads.generated."""

    @classmethod
    def name(cls) -> str:
        return "normal_objects"

    def _number(self, key: str, default: int) -> int:
        return int(self.options.get(key, default))

    def schema(self) -> str:
        return "o_1 bigint, " + ", ".join(f"v_{i} int" for i in range(1, self._number("attributes", 3) + 1))

    def reader(self, schema) -> DataSourceReader:
        return NormalReader(self._number("rows", 0), self._number("attributes", 3), self._number("cells", 50), self._number("partitions", 8))


class NormalReader(DataSourceReader):
    def __init__(self, rows: int, m: int, cells: int, parts: int):
        self.rows, self.m, self.cells, self.parts = rows, m, cells, max(1, min(parts, rows or 1))

    def partitions(self) -> list[Ids]:
        edges = [self.rows * i // self.parts for i in range(self.parts + 1)]
        return [Ids(a, b) for a, b in zip(edges[:-1], edges[1:])]

    def read(self, part: Ids) -> Iterator:
        import numpy as np
        import pyarrow as pa

        for first in range(part.first, part.last, 10_000):
            ids = np.arange(first, min(part.last, first + 10_000), dtype=np.int64)
            columns = [pa.array(ids)]
            for i in range(self.m):
                total = np.zeros(len(ids), np.int64)
                for j in range(12):
                    n = 12 * i + j
                    total += (ids * (7919 + 2 * n * 104_729 + 1) + n * 15_485_863 + 12_345) % 1_000_003 * (48_271 + 2 * j) % 1_000_003 % 1000
                columns.append(pa.array(np.clip((total - 4000) * self.cells // 4000, 0, self.cells - 1).astype(np.int32)))
            yield pa.record_batch(columns, ["o_1", *[f"v_{i}" for i in range(1, self.m + 1)]])
