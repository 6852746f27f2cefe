"""spark.read.format("dp_stream"): draws from a random measure as a data source.

Options: rows (default 1000), alpha (default 100), seed (default 42), partitions (default 4).
"""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class DrawReader(DataSourceReader):
    def __init__(self, options: dict):
        self.rows, self.alpha = int(options.get("rows", 1000)), float(options.get("alpha", 100))
        self.seed, self.n = int(options.get("seed", 42)), int(options.get("partitions", 4))

    def partitions(self):
        cuts = [self.rows * i // self.n for i in range(self.n + 1)]
        return [InputPartition((lo, hi)) for lo, hi in zip(cuts, cuts[1:], strict=False)]

    def read(self, partition):
        import numpy as np

        from countlens.sources.synth import stick_weights

        lo, hi = partition.value
        edges = np.cumsum(stick_weights(self.alpha, self.seed))
        for seq in range(lo, hi):
            u = np.random.default_rng((self.seed, seq)).random()
            yield seq, int(min(np.searchsorted(edges, u, side="right"), len(edges) - 1))


class DrawSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "dp_stream"

    def schema(self) -> str:
        return "seq long, token long"

    def reader(self, schema) -> DrawReader:
        return DrawReader(self.options)


def register(spark) -> None:
    spark.dataSource.register(DrawSource)
