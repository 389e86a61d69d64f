"""A data source of keyed uniforms: batch reads of (draw_id, u), split in even partitions."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..functions.rng import SCALE


class KeyedDraws(DataSource):
    """Options: rows, seed, tag, partitions (4). Equal options give equal rows, whatever the partitions."""

    @classmethod
    def name(cls) -> str:
        return "keyed_draws"

    def schema(self) -> str:
        return "draw_id bigint, u double"

    def reader(self, schema) -> DataSourceReader:
        return KeyedDrawsReader(self.options)


class KeyedDrawsReader(DataSourceReader):
    def __init__(self, options) -> None:
        self.rows, self.parts = int(options.get("rows", "0")), max(1, int(options.get("partitions", "4")))
        self.key = f"{options.get('seed', '7')}|{options.get('tag', 'draw')}|"

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        for i in range(self.rows * partition.value // self.parts, self.rows * (partition.value + 1) // self.parts):
            yield i, int(hashlib.md5(f"{self.key}{i}".encode()).hexdigest()[:13], 16) / SCALE
