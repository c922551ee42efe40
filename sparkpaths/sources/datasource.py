"""A partitioned data source of uniform random edges: the draws are those of ``synthetic.gnm``, whatever the number of partitions."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Slots(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class EdgeReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.nodes, self.edges = int(options.get("nodes", 1000)), int(options.get("edges", 4000))
        self.n_parts, self.seed = int(options.get("parts", 1)), int(options.get("seed", 1))

    def partitions(self) -> list[Slots]:
        cuts = [self.edges * i // self.n_parts for i in range(self.n_parts + 1)]
        return [Slots(a, z) for a, z in zip(cuts, cuts[1:], strict=False) if a < z]

    def read(self, partition: Slots) -> Iterator[tuple[int, int, int]]:
        draw = lambda slot, k: int(hashlib.md5(f"{self.seed}|{slot}|{k}".encode()).hexdigest()[:8], 16) % self.nodes
        for slot in range(partition.lo, partition.hi):
            yield draw(slot, 0), draw(slot, 1), slot


class EdgeSource(DataSource):
    """Options: nodes, edges, parts, seed."""

    @classmethod
    def name(cls) -> str:
        return "random_edges"

    def schema(self) -> str:
        return "src long, dst long, slot long"

    def reader(self, schema) -> EdgeReader:
        return EdgeReader(self.options)
