"""A Python data source of synthetic graphs, for trying the engine without tables.

    spark.dataSource.register(SyntheticGraph)
    spark.read.format("synthetic_graph").option("kind", "random").option("n", 1000).option("degree", 4).load()
"""

from __future__ import annotations

import random
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _Range(InputPartition):
    def __init__(self, low: int, high: int) -> None:
        self.low, self.high = low, high


class SyntheticGraph(DataSource):
    """``(src, dst)`` edges. kind: path, star, clique, tree (binary) or random; a vertex's edges depend on its number alone."""

    @classmethod
    def name(cls) -> str:
        return "synthetic_graph"

    def schema(self) -> str:
        return "src long, dst long"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


class _Reader(DataSourceReader):
    def __init__(self, options) -> None:
        self.kind = options.get("kind", "random")
        self.n, self.degree, self.seed = int(options.get("n", 100)), int(options.get("degree", 3)), int(options.get("seed", 1))
        self.parts = int(options.get("partitions", 4))

    def partitions(self) -> list[_Range]:
        step = max(1, -(-self.n // self.parts))
        return [_Range(a, min(self.n, a + step)) for a in range(0, self.n, step)]

    def read(self, part: _Range) -> Iterator[tuple[int, int]]:
        for u in range(part.low, part.high):
            if self.kind == "path":
                targets = [u + 1] if u + 1 < self.n else []
            elif self.kind == "star":
                targets = list(range(1, self.n)) if u == 0 else []
            elif self.kind == "clique":
                targets = [v for v in range(self.n) if v != u]
            elif self.kind == "tree":
                targets = [v for v in (2 * u + 1, 2 * u + 2) if v < self.n]
            else:
                r = random.Random(self.seed * 1_000_003 + u)
                targets = [v for v in {r.randrange(self.n) for _ in range(self.degree)} if v != u]
            yield from ((u, v) for v in targets)
