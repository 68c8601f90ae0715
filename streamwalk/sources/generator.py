"""A Spark data source of generated graphs with known mixing: cycle, barbell, random regular."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Span(InputPartition):
    def __init__(self, lo: int, hi: int):
        super().__init__((lo, hi))
        self.lo, self.hi = lo, hi


class GraphSource(DataSource):
    """``spark.read.format("streamwalk_graph")`` with options shape, n, degree, seed, partitions."""

    @classmethod
    def name(cls):
        return "streamwalk_graph"

    def schema(self):
        return "src bigint, dst bigint, mult bigint"

    def reader(self, schema):
        return GraphReader(self.options)


class GraphReader(DataSourceReader):
    def __init__(self, options):
        self.shape, self.n = options.get("shape", "cycle"), int(options.get("n", 100))
        self.degree, self.seed, self.parts = int(options.get("degree", 4)), int(options.get("seed", 1)), int(options.get("partitions", 4))

    def partitions(self):
        cuts = [self.n * i // self.parts for i in range(self.parts + 1)]
        return [Span(a, b) for a, b in zip(cuts, cuts[1:]) if b > a]

    def read(self, partition):
        """Edges whose first end lies in the span; both orientations."""
        n, half = self.n, self.n // 2
        if self.shape == "cycle":
            pairs = ((v, (v + 1) % n) for v in range(partition.lo, partition.hi))
        elif self.shape == "barbell":  # two cliques and a bridge
            pairs = ((v, u) for v in range(partition.lo, partition.hi) for u in range(v + 1, n) if (v < half) == (u < half) or (v, u) == (half - 1, half))
        elif self.shape == "regular":  # union of affine permutations of a prime-free step
            import random

            rng = random.Random(self.seed)
            steps = [rng.randrange(1, n) for _ in range(max(1, self.degree // 2))]
            pairs = ((v, (v + s) % n) for v in range(partition.lo, partition.hi) for s in steps)
        else:
            raise ValueError(f"unknown shape {self.shape}")
        for a, b in pairs:
            yield a, b, 1
            yield b, a, 1
