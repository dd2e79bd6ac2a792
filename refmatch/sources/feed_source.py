"""A Python data source of dirty tuples: spark.read.format("dirty_tuples").option("rows", n).load()."""

from __future__ import annotations

import random
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class DirtyTuples(DataSource):
    """Made-up organisations with a typo in every second name. Options: rows, partitions, seed."""

    @classmethod
    def name(cls) -> str:
        return "dirty_tuples"

    def schema(self) -> str:
        return "input_id long, a1 string, a2 string, a3 string, a4 string"

    def reader(self, schema: object) -> DataSourceReader:
        return _Reader({k.lower(): v for k, v in dict(self.options).items()})


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.rows, self.parts, self.seed = int(options.get("rows", 100)), int(options.get("partitions", 2)), int(options.get("seed", 0))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        for i in range(partition.value, self.rows, self.parts):
            r = random.Random(self.seed * 1_000_003 + i)
            head = "".join(r.choice("abcdefghijklmnop") for _ in range(6))
            if i % 2:
                at = r.randrange(5)
                head = head[:at] + head[at + 1] + head[at] + head[at + 2 :]
            yield i, f"{head} {r.choice(['company', 'corporation', 'limited'])}", r.choice(["seattle", "boston", "denver"]), r.choice(["wa", "ma", "co"]), f"{98000 + i % 50}"


def register(spark: SparkSession) -> None:
    spark.dataSource.register(DirtyTuples)
