"""Reproducible draws: sizes and members come from keyed hashes, never from a random state."""

from __future__ import annotations

import bisect
import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

GRID = 1 << 40


def thresholds(law: list[float]) -> list[float]:
    """Cumulative law on a coarse grid, without its last value: another order of sums can't flip a draw."""
    out, run = [], 0.0
    for x in law[:-1]:
        run += x
        out.append(round(run * GRID) / GRID)
    return out


def uniform(key: Column) -> Column:
    return F.conv(F.substring(F.md5(key), 1, 13), 16, 10).cast("double") / F.lit(float(1 << 52))


def size_of(u: Column, law: list[float]) -> Column:
    marks = ", ".join(f"{x!r}D" for x in thresholds(law))
    if not marks:
        return F.lit(1)
    return F.transform(F.array(u), lambda x: F.size(F.filter(F.expr(f"array({marks})"), lambda c: c <= x)) + 1)[0]


def draws(spark: SparkSession, n: int, m: int, law: list[float] | None, schedule: list[tuple[int, list[int], list[float]]] | None = None, seed: int = 42, runs: int = 1, first: int = 1, hash_: str = "md5") -> DataFrame:
    """(run_id, t, k, stratum, members sorted) for t in 1..m of each run, from ids {0..n}.

    ``schedule`` has (draws, sizes, law within) of each band instead of one law. ``hash_='xx'`` is the quicker hash.
    """
    if m < 1:
        raise ValueError("m must be positive")
    rows = spark.range(first, first + m * runs).select(F.expr(f"CAST((id - {first}) div {m} AS int)").alias("run_id"), F.expr(f"(id - {first}) % {m} + {first}").alias("t"))
    u = uniform(F.concat_ws(":", F.lit(str(seed)), "run_id", F.lit("k"), "t"))
    rows = rows.withColumn("x", u)
    if schedule is None:
        rows = rows.withColumn("k", size_of(F.col("x"), law)).withColumn("stratum", F.col("k"))
    else:
        size, stratum, last = F.lit(None).cast("int"), F.lit(None).cast("int"), 0
        for r, (count, sizes, inner) in enumerate(schedule, 1):
            inside = (F.col("t") > last) & (F.col("t") <= last + count)
            table = F.array(*[F.lit(k) for k in sizes])
            size = F.when(inside, F.element_at(table, size_of(F.col("x"), inner))).otherwise(size)
            stratum = F.when(inside, F.lit(r)).otherwise(stratum)
            last += count
        rows = rows.withColumn("k", size).withColumn("stratum", stratum)
    key = "md5(concat(p, i))" if hash_ == "md5" else "xxhash64(p, i)"
    ranked = f"transform(slice(array_sort(transform(sequence(0, {n}), i -> named_struct('h', {key}, 'i', i))), 1, k), z -> z.i)"
    return rows.withColumn("p", F.concat(F.lit(f"{seed}:"), "run_id", F.lit(":"), "t", F.lit(":"))).withColumn("members", F.expr(f"array_sort({ranked})")).drop("x", "p")


class Permuter:
    """A keyed bijection of 0..n by a small Feistel network with cycle walking: membership of one player in a draw of
    k is one evaluation, with no sort and nothing stored. For numbers of players where ranking is too dear."""

    def __init__(self, n: int, rounds: int = 4) -> None:
        self.n, self.rounds = n, rounds
        self.half = max(1, math.ceil(math.log2(max(2, n + 1)) / 2))

    def column(self, player: Column, key: Column) -> Column:
        mask = (1 << self.half) - 1

        def once(x: Column) -> Column:
            left, right = F.shiftright(x, self.half), x.bitwiseAND(F.lit(mask))
            for r in range(self.rounds):
                left, right = right, left.bitwiseXOR(F.xxhash64(key, right, F.lit(r)).bitwiseAND(F.lit(mask)))
            return F.shiftleft(left, self.half).bitwiseOR(right)

        start = once(player.cast("long"))
        steps = F.sequence(F.lit(1), F.lit(64))
        return F.aggregate(steps, start, lambda x, _: F.when(x > self.n, once(x)).otherwise(x))


def band_of(value: float, marks: list[float]) -> int:
    """Driver twin of ``size_of`` for tests."""
    return bisect.bisect_right(marks, value) + 1
