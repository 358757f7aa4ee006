"""Baselines: permutation, complement, direct and kernel-regression sampling. Budgets count utility evaluations."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from coalval import blocks
from coalval.games import Game
from coalval.sampling import size_of, uniform
from coalval.shipping import ship
from coalval.weights import SizeWeights


def _ranked(rows: DataFrame, ids: str, seed: int) -> DataFrame:
    """Adds ``order``: the ids by their hash in this draw."""
    key = f"concat('{seed}:', run_id, ':', t, ':')"
    return rows.withColumn("order", F.expr(f"transform(array_sort(transform({ids}, i -> named_struct('h', md5(concat({key}, i)), 'i', i))), z -> z.i)"))


def _numbered(spark: SparkSession, count: int, runs: int) -> DataFrame:
    return spark.range(count * runs).select(F.expr(f"CAST(id div {count} AS int)").alias("run_id"), F.expr(f"id % {count} + 1").alias("t"))


def perm_mc(spark: SparkSession, game: Game, m: int, p: SizeWeights | None = None, seed: int = 42, runs: int = 1, engine: str = "hash") -> DataFrame:
    """Random orders give every player one marginal each; m // n orders. Another p reweights positions by n * p."""
    n = game.n
    if engine == "blocks":
        cells = blocks.marginals(spark, game, max(1, m // n), [n * x for x in (p or SizeWeights.shapley(n)).p], seed, runs)
        return cells.select("run_id", "player", (F.col("sum_u") / F.col("cnt")).alias("phi"))
    rows = _ranked(_numbered(spark, max(1, m // n), runs), f"sequence(1, {n})", seed)
    rows = rows.select("run_id", F.col("t").alias("perm"), F.posexplode(F.expr(f"transform(sequence(0, {n}), j -> slice(order, 1, j))")).alias("pos", "members"), "order")
    rows = game.evaluate(rows.withColumn("t", F.expr(f"perm * {n + 1} + pos")))
    w = Window.partitionBy("run_id", "perm").orderBy("pos")
    rows = rows.withColumn("marginal", F.col("u") - F.lag("u").over(w)).where("pos > 0").select("run_id", "pos", F.expr("element_at(order, pos)").alias("player"), "marginal")
    scale = F.element_at(F.array(*[F.lit(float(n * x)) for x in (p or SizeWeights.shapley(n)).p]), F.col("pos"))
    return rows.groupBy("run_id", "player").agg(F.avg(F.col("marginal") * scale).alias("phi"))


def complement_mc(spark: SparkSession, game: Game, m: int, seed: int = 42, runs: int = 1, engine: str = "hash") -> DataFrame:
    """A coalition against its complement: its members are credited the difference at its size, the others its negative
    at theirs; cells are averaged over sizes, empty ones are 0."""
    n = game.n
    if engine == "blocks":
        cells = blocks.complements(spark, game, max(1, m // 2), seed, runs)
        return cells.groupBy("run_id", "player").agg((F.sum(F.col("sum_u") / F.col("cnt")) / n).alias("phi"))
    rows = _numbered(spark, max(1, m // 2), runs).withColumn("x", uniform(F.concat_ws(":", F.lit(str(seed)), "run_id", F.lit("k"), "t")))
    rows = _ranked(rows, f"sequence(1, {n})", seed).withColumn("k", size_of(F.col("x"), [1 / n] * n))
    both = rows.select("run_id", "t", "k", F.explode(F.array(F.struct(F.lit(1).alias("sign"), F.slice("order", 1, F.col("k")).alias("members")), F.struct(F.lit(-1).alias("sign"), F.expr("slice(order, k + 1, size(order))").alias("members")))).alias("s"))
    both = game.evaluate(both.select("run_id", F.expr("2 * t + IF(s.sign > 0, 0, 1)").alias("t"), F.expr("t").alias("pair"), "k", F.col("s.sign").alias("sign"), F.col("s.members").alias("members")))
    gap = F.sum(F.col("sign") * F.col("u")).over(Window.partitionBy("run_id", "pair"))
    both = both.withColumn("gap", gap)  # before the explode: a window beside a generator would see exploded rows
    credit = both.select("run_id", "sign", F.expr(f"IF(sign > 0, k, {n} - k)").alias("size"), "gap", F.explode("members").alias("player"))
    cells = credit.groupBy("run_id", "player", "size").agg(F.avg(F.expr("sign * gap")).alias("mean"))
    return cells.groupBy("run_id", "player").agg((F.sum("mean") / n).alias("phi"))


def direct_mc(spark: SparkSession, game: Game, p: SizeWeights, m: int, seed: int = 42, runs: int = 1) -> DataFrame:
    """Each player draws its own subsets of the others by p; nothing is shared; 2 evaluations a draw."""
    n = game.n
    each = max(1, m // (2 * n))
    rows = _numbered(spark, each, runs).select("run_id", "t", F.explode(F.sequence(F.lit(1), F.lit(n))).alias("player"))
    key = F.concat_ws(":", F.lit(str(seed)), "run_id", F.lit("k"), "t", "player")
    rows = rows.withColumn("k", size_of(uniform(key), list(p.p)))
    rest = f"filter(transform(array_sort(transform(sequence(1, {n}), i -> named_struct('h', md5(concat('{seed}:', run_id, ':', t, ':', player, ':', i)), 'i', i))), z -> z.i), i -> i <> player)"
    rows = rows.withColumn("others", F.expr(f"slice({rest}, 1, k - 1)"))
    both = rows.select("run_id", "t", "player", F.explode(F.expr("array(named_struct('sign', 1, 'members', array_append(others, player)), named_struct('sign', -1, 'members', others))")).alias("s"))
    both = game.evaluate(both.select("run_id", F.expr(f"(t * {n + 1} + player) * 2 + IF(s.sign > 0, 0, 1)").alias("t"), "player", F.col("s.sign").alias("sign"), F.col("s.members").alias("members")))
    return both.groupBy("run_id", "player").agg((F.sum(F.col("sign") * F.col("u")) / each).alias("phi"))


def kernel_law(n: int) -> list[float]:
    """Sizes 1..n-1 by the kernel of the regression."""
    raw = [1 / (k * (n - k)) for k in range(1, n)]
    return [x / sum(raw) for x in raw]


def kernel_moments(spark: SparkSession, game: Game, m: int, paired: bool = False, seed: int = 42, runs: int = 1) -> DataFrame:
    """(run_id, i, j, a, b): means of z_i z_j and of z_i u over draws by the kernel's size law; j = 0 has b."""
    n = game.n
    law = kernel_law(n)
    count = max(1, m // 2 if paired else m)
    rows = _numbered(spark, count, runs).withColumn("k", size_of(uniform(F.concat_ws(":", F.lit(str(seed)), "run_id", F.lit("k"), "t")), law))
    rows = _ranked(rows, f"sequence(1, {n})", seed).withColumn("members", F.slice("order", 1, F.col("k")))
    if paired:
        rows = rows.select("run_id", F.expr("explode(array(named_struct('t', 2 * t, 'members', members), named_struct('t', 2 * t + 1, 'members', array_except(order, members))))").alias("s")).select("run_id", "s.t", "s.members")
    rows = game.evaluate(rows.select("run_id", "t", "members"))
    total = count * (2 if paired else 1)
    pairs = rows.select("run_id", "u", "members", F.explode("members").alias("i")).select("run_id", "u", "i", F.explode(F.array_append("members", F.lit(0))).alias("j"))
    return pairs.groupBy("run_id", "i", "j").agg((F.count(F.lit(1)) / total).alias("a"), (F.sum("u") / total).alias("b"))


def kernel_ls(spark: SparkSession, game: Game, m: int, paired: bool = False, seed: int = 42, runs: int = 1, engine: str = "hash") -> DataFrame:
    """Least squares under the sum constraint; each run's n x n moments are solved in a task of their own, none on the driver."""
    n = game.n
    ends = game.evaluate(spark.createDataFrame([(0, 0, []), (0, 1, list(range(1, n + 1)))], "run_id int, t long, members array<int>")).orderBy("t").collect()
    v0, v1 = ends[0]["u"], ends[1]["u"]

    def solved(run: int, a: np.ndarray, b: np.ndarray) -> pd.DataFrame:
        a = a + 1e-9 * np.eye(n)
        x, one = np.linalg.solve(a, b), np.linalg.solve(a, np.ones(n))
        phi = x - one * (x.sum() - (v1 - v0)) / one.sum()
        return pd.DataFrame({"run_id": np.full(n, run, np.int32), "player": np.arange(1, n + 1, dtype=np.int32), "phi": phi})

    def solve_rows(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("i")
        a, cnt = np.stack(rows["a"].to_list()), rows["cnt"].iloc[0]
        return solved(rows["run_id"].iloc[0], a / cnt, (rows["b"].to_numpy() - v0 * np.diag(a)) / cnt)

    def solve(rows: pd.DataFrame) -> pd.DataFrame:
        a, b = np.zeros((n, n)), np.zeros(n)
        i, j = rows["i"].to_numpy() - 1, rows["j"].to_numpy() - 1
        both = j >= 0
        a[i[both], j[both]] = rows["a"].to_numpy()[both]
        b[i[~both]] = (rows["b"] - v0 * rows["a"]).to_numpy()[~both]
        return solved(rows["run_id"].iloc[0], a, b)

    ship(spark)
    if engine == "blocks":
        return blocks.moments(spark, game, m, kernel_law(n), paired, seed, runs).groupBy("run_id").applyInPandas(solve_rows, "run_id int, player int, phi double")
    return kernel_moments(spark, game, m, paired, seed, runs).groupBy("run_id").applyInPandas(solve, "run_id int, player int, phi double")
