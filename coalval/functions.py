"""What SQL users need: table functions of weights and coalitions, and a data source of drawn coalitions."""

from __future__ import annotations

import random
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.functions import udtf

from coalval.shipping import ship


class SizeWeightsTable:
    """size_weights(n, family, a, b): k, p, a, w, q of each size; family shapley, equal or beta."""

    def eval(self, n: int, kind: str, a: float, b: float) -> Iterator[tuple]:
        from coalval.weights import family

        p = family(n, kind, a, b)
        yield from zip(range(1, n + 1), map(float, p.p), map(float, p.a), map(float, p.w), map(float, p.q), strict=True)


class SubsetsTable:
    """coalition_subsets(n): mask, size and members of every coalition of up to 20 players."""

    def eval(self, n: int) -> Iterator[tuple]:
        if not 0 <= n <= 20:
            raise ValueError("0 to 20 players")
        for mask in range(1 << n):
            members = [i for i in range(1, n + 1) if mask >> (i - 1) & 1]
            yield mask, len(members), members


class Slice(InputPartition):
    def __init__(self, start: int, stop: int) -> None:
        super().__init__((start, stop))


class CoalitionReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.n, self.m, self.seed = (int(options.get(k, v)) for k, v in (("n", 10), ("m", 1000), ("seed", 42)))
        self.parts = int(options.get("partitions", max(1, min(200, self.m // 10_000 + 1))))
        self.law = [float(x) for x in options["law"].split(",")] if options.get("law") else [1.0] * self.n
        if self.n < 1 or self.m < 0 or len(self.law) != self.n:
            raise ValueError("n must be positive, m not negative, and law have a weight for each size")

    def partitions(self) -> list[Slice]:
        ends = [self.m * i // self.parts for i in range(self.parts + 1)]
        return [Slice(a, b) for a, b in zip(ends, ends[1:], strict=False)]

    def read(self, partition: Slice) -> Iterator[tuple]:
        start, stop = partition.value
        for t in range(start + 1, stop + 1):
            rng = random.Random(f"{self.seed}:{t}")  # a draw depends on its number alone, not on its partition
            k = rng.choices(range(1, self.n + 1), self.law)[0]
            yield t, k, sorted(rng.sample(range(self.n + 1), k))


class CoalitionSource(DataSource):
    """format('coalitions'), options n, m, seed, law (comma-separated weights of the sizes) and partitions."""

    @classmethod
    def name(cls) -> str:
        return "coalitions"

    def schema(self) -> str:
        return "t long, k int, members array<int>"

    def reader(self, schema) -> CoalitionReader:
        return CoalitionReader(self.options)


def register(spark: SparkSession) -> SparkSession:
    """The session, with the functions and the source in it."""
    ship(spark)
    spark.udtf.register("size_weights", udtf(SizeWeightsTable, returnType="k int, p double, a double, w double, q double"))
    spark.udtf.register("coalition_subsets", udtf(SubsetsTable, returnType="mask long, size int, members array<int>"))
    spark.dataSource.register(CoalitionSource)
    return spark
