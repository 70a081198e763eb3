"""A data source of synthetic sequences: length, number of items, and an optional motif that returns with faults."""

from __future__ import annotations

import random
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from motifloom.sources.sequences import ALPHABET

BLOCK = 100_000


class PlantedSequence(DataSource):
    """``spark.read.format("planted_sequence").options(length=, items=, motif=, every=, seed=)``: positions are generated in
    independent blocks, so a partition can be read again anywhere."""

    @classmethod
    def name(cls) -> str:
        return "planted_sequence"

    def schema(self) -> str:
        return "seq_id string, pos long, item string"

    def reader(self, schema) -> DataSourceReader:
        return PlantedReader({k.lower(): v for k, v in self.options.items()})


class PlantedReader(DataSourceReader):
    def __init__(self, options: dict):
        self.length, self.items = int(options.get("length", 1000)), int(options.get("items", 5))
        self.motif, self.every, self.seed = options.get("motif", ""), int(options.get("every", 100)), int(options.get("seed", 1))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(k) for k in range(-(-self.length // BLOCK))]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        rng = random.Random(self.seed * 1_000_003 + partition.value)
        for p in range(partition.value * BLOCK, min(self.length, (partition.value + 1) * BLOCK)):
            item, place = ALPHABET[rng.randrange(self.items)], p % self.every
            faulty = place == len(self.motif) // 2 and p // self.every % 4 == 1
            yield "all", p + 1, self.motif[place] if place < len(self.motif) and not faulty else item
