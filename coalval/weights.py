"""Size-weight vectors and what is derived from them."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession

SCHEMA = "k int, p double, a double, w double, q double"


def log_choose(n: int, k: int) -> float:
    return math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1)


@dataclass(frozen=True)
class SizeWeights:
    """p[k-1]: the probability that a player joins as the k-th, k = 1..n."""

    p: tuple[float, ...]
    name: str = "custom"

    def __post_init__(self) -> None:
        if not self.p or min(self.p) < 0 or abs(sum(self.p) - 1) > 1e-9:
            raise ValueError("size weights must be non-negative and sum to 1")

    @staticmethod
    def shapley(n: int) -> SizeWeights:
        return SizeWeights((1 / n,) * _at_least_one(n), "shapley")

    @staticmethod
    def equal_coalition(n: int) -> SizeWeights:
        return _scaled([log_choose(n - 1, k) - (n - 1) * math.log(2) for k in range(_at_least_one(n))], "equal_coalition")

    @staticmethod
    def beta(n: int, a: float, b: float) -> SizeWeights:
        """The mass of joining after s = k-1 others is C(n-1, s) B(b+s, n-s-1+a) / B(a, b)."""
        if a <= 0 or b <= 0:
            raise ValueError("a and b must be positive")
        base = math.lgamma(a) + math.lgamma(b) - math.lgamma(a + b)
        logs = [log_choose(n - 1, s) + math.lgamma(b + s) + math.lgamma(n - s - 1 + a) - math.lgamma(n - 1 + a + b) - base for s in range(_at_least_one(n))]
        return _scaled(logs, f"beta({a:g},{b:g})")

    @staticmethod
    def custom(p: list[float]) -> SizeWeights:
        return SizeWeights(tuple(p))

    @cached_property
    def n(self) -> int:
        return len(self.p)

    @cached_property
    def a(self) -> list[float]:
        return [self.n / (self.n - k + 1) * p for k, p in enumerate(self.p, 1)]

    @cached_property
    def c(self) -> float:
        return math.fsum(self.a)

    @cached_property
    def w(self) -> list[float]:
        return [x / self.c for x in self.a]

    @cached_property
    def q(self) -> list[float]:
        """Law of the size of a drawn coalition that makes the size seen by a member follow w."""
        raw = [p / (k * (self.n + 1 - k)) for k, p in enumerate(self.p, 1)]
        total = math.fsum(raw)
        return [x / total for x in raw]

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(k, *row) for k, row in enumerate(zip(self.p, self.a, self.w, self.q, strict=True), 1)], SCHEMA)


def _at_least_one(n: int) -> int:
    if n < 1:
        raise ValueError("a game has at least one player")
    return n


def _scaled(logs: list[float], name: str) -> SizeWeights:
    raw = [math.exp(x) for x in logs]
    total = math.fsum(raw)
    return SizeWeights(tuple(x / total for x in raw), name)


def family(n: int, kind: str, a: float = 1.0, b: float = 1.0) -> SizeWeights:
    return {"shapley": lambda: SizeWeights.shapley(n), "equal": lambda: SizeWeights.equal_coalition(n), "beta": lambda: SizeWeights.beta(n, a, b)}[kind]()
