"""Sinks of windows and patterns, and the simulator as a data source."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def save_windows(index: DataFrame, table: str, buckets: int = 64) -> None:
    """Windows as a table bucketed by segment, so that later joins by segment need no shuffle."""
    index.write.mode("overwrite").bucketBy(buckets, "seg").sortBy("wid").saveAsTable(table)


def save_patterns(patterns: DataFrame, path: str, kind: str = "parquet") -> None:
    """Patterns with nested arrays as Parquet, or one JSON document per line."""
    if kind == "parquet":
        patterns.write.mode("overwrite").parquet(path)
    else:
        patterns.select(F.to_json(F.struct(*patterns.columns)).alias("value")).write.mode("overwrite").text(path)


class _Slice(InputPartition):
    def __init__(self, start: int, stop: int):
        self.start, self.stop = start, stop


class _PulseReader(DataSourceReader):
    def __init__(self, options: dict):
        self.rows, self.symbols, self.parts = int(options.get("rows", 1000)), int(options.get("symbols", 50)), int(options.get("partitions", 4))

    def partitions(self) -> list[InputPartition]:
        step = -(-self.rows // self.parts)
        return [_Slice(a, min(a + step, self.rows)) for a in range(0, self.rows, step)]

    def read(self, partition: _Slice) -> Iterator[tuple]:
        for i in range(partition.start, partition.stop):
            x = (i * 2654435761 + 12345) % 2**32
            x = (x ^ x >> 15) * 2246822519 % 2**32
            yield (x % self.symbols, i)


class PulseSource(DataSource):
    """Format `pulses`: seeded background events (sym INT, t BIGINT); options rows, symbols, partitions."""

    @classmethod
    def name(cls) -> str:
        return "pulses"

    def schema(self) -> str:
        return "sym int, t bigint"

    def reader(self, schema) -> DataSourceReader:
        return _PulseReader(self.options)
