"""Experiment drivers: error curves, the published table's shape, time and state, early stops, pilots, replicates."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coalval import baselines, estimators, measures
from coalval.games import Game
from coalval.sampling import draws
from coalval.weights import SizeWeights

#: Any weights: method -> estimator. Shapley alone: the baselines.
METHODS = {"pooled": estimators.pooled, "static_strat": estimators.static_strat, "after_strat": estimators.after_strat, "before_strat": estimators.before_strat}
SHAPLEY_ONLY = {
    "perm_mc": lambda s, g, p, m, **more: baselines.perm_mc(s, g, m, **more),
    "complement_mc": lambda s, g, p, m, **more: baselines.complement_mc(s, g, m, **more),
    "kernel_ls": lambda s, g, p, m, **more: baselines.kernel_ls(s, g, m, **more),
    "paired_kernel_ls": lambda s, g, p, m, **more: baselines.kernel_ls(s, g, m, paired=True, **more),
}


def estimate(spark: SparkSession, method: str, game: Game, p: SizeWeights, m: int, seed: int = 42, runs: int = 1) -> DataFrame:
    """One method's values; in blocks where the game scores them."""
    return (METHODS | SHAPLEY_ONLY)[method](spark, game, p, m, seed=seed, runs=runs, engine=engine_of(game))


def engine_of(game: Game) -> str:
    return "hash" if game.score is None else "blocks"


def union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out


def reference(spark: SparkSession, game: Game, p: SizeWeights, m: int, seed: int = 7) -> DataFrame:
    """Benchmark values of a game without closed form: the pooled estimate of many draws of another seed."""
    return estimators.pooled(spark, game, p, m, seed=seed, engine=engine_of(game)).select("player", "phi")


def curve(spark: SparkSession, game: Game, p: SizeWeights, truth: DataFrame, methods: list[str], budgets: list[int], runs: int = 5) -> DataFrame:
    """(game, method, m, runs' mean RMSE and its 95 % interval) for each method and budget."""
    return union([measures.rmse_ci(estimate(spark, x, game, p, m, runs=runs), truth).select(F.lit(game.name).alias("game"), F.lit(x).alias("method"), F.lit(m).alias("m"), "*") for m in budgets for x in methods])


def published_table(spark: SparkSession, game: Game, families: dict[str, SizeWeights], m: int, runs: int, truth_m: int) -> DataFrame:
    """RMSE and interval of the four methods under each weight family."""
    parts = []
    for name, p in families.items():
        # every method is held against the same benchmark, so its rows (one a player) are fixed once
        rows = reference(spark, game, p, truth_m).collect()
        truth = spark.createDataFrame(rows, "player int, phi double")
        parts.append(curve(spark, game, p, truth, list(METHODS), [m], runs).withColumn("family", F.lit(name)))
    return union(parts)


def time_to_target(spark: SparkSession, game: Game, p: SizeWeights, truth: DataFrame, methods: list[str], target: float, start: int = 250, doublings: int = 6) -> DataFrame:
    """(method, m, rmse, seconds, reached): budgets double until a method's RMSE is at most ``target``; seconds are of
    the last estimate alone."""
    rows = []
    for x in methods:
        m = start
        for step in range(doublings + 1):
            at = time.perf_counter()
            got = estimate(spark, x, game, p, m).select("player", "phi").collect()  # one row a player
            took = time.perf_counter() - at
            frame = spark.createDataFrame([(0, r["player"], r["phi"]) for r in got], "run_id int, player int, phi double")
            error = measures.rmse(frame, truth).first()["rmse"]
            reached = error is not None and error <= target
            if reached or step == doublings:
                rows.append((x, m, error, took, reached))
                break
            m *= 2
    return spark.createDataFrame(rows, "method string, m int, rmse double, seconds double, reached boolean")


def state_curve(spark: SparkSession, game: Game, p: SizeWeights, budgets: list[int]) -> DataFrame:
    """(method, m, cells, bytes): filled cells of each method's state, at 32 bytes a cell (ids, count and two sums)."""
    parts = []
    for m in budgets:
        same = estimators.sampled(spark, game, p, m)
        flat = estimators.sampled(spark, game, p, m, law=[1 / p.n] * p.n)
        for name, samples in (("pooled", same.withColumn("stratum", F.lit(0))), ("static_strat", flat), ("after_strat", same)):
            parts.append(estimators.accumulate(samples).agg(F.count(F.lit(1)).alias("cells")).select(F.lit(name).alias("method"), F.lit(m).alias("m"), "cells"))
        plan = estimators.schedule_of(p, *_banded(p, m))
        parts.append(estimators.accumulate(game.evaluate(draws(spark, game.n, m, None, plan))).agg(F.count(F.lit(1)).alias("cells")).select(F.lit("before_strat").alias("method"), F.lit(m).alias("m"), "cells"))
    return union(parts).withColumn("bytes", F.col("cells") * 32)


def _banded(p: SizeWeights, m: int):
    strata = estimators.equal_mass_bands(p, estimators.band_count(p.n, m))
    return strata, estimators.allocate(strata, p, m)


def replicate_errors(spark: SparkSession, game: Game, p: SizeWeights, m: int, replicates: int = 20, seed: int = 42) -> DataFrame:
    """(player, phi, se): phi of all draws, and the spread of estimates from disjoint parts of them, which holds the covariance of a
    player's mean and the dummy's, which the sum of their own errors doesn't."""
    samples = estimators.sampled(spark, game, p, m, seed).withColumn("run_id", F.expr(f"CAST(pmod(xxhash64(t), {replicates}) AS int)"))
    cells, weight = estimators.accumulate(samples), dict(enumerate(p.w, 1))
    parts = estimators.combine_strata(cells, p, weight)
    whole = estimators.combine_strata(estimators.merge(cells.withColumn("run_id", F.lit(0))), p, weight)
    se = parts.groupBy("player").agg((F.stddev_samp("phi") / F.sqrt(F.count("phi"))).alias("se"))
    return whole.select("player", "phi").join(se, "player", "left")


def until(spark: SparkSession, game: Game, p: SizeWeights, eps: float, start: int = 500, rounds: int = 6, replicates: int = 10, seed: int = 42) -> tuple[DataFrame, int, bool]:
    """Rounds of draws, each as large as all before, until no player's 95 % half width exceeds ``eps``: (values, draws,
    reached). The draws are numbered on, so no round draws anew; only the widest half width comes to the driver."""
    total, cells = start, None
    for step in range(rounds):
        first, count = (1, start) if step == 0 else (total // 2 + 1, total // 2)
        fresh = game.evaluate(draws(spark, game.n, count, p.q, seed=seed, first=first)).withColumn("run_id", F.expr(f"CAST(pmod(xxhash64(t), {replicates}) AS int)"))
        fresh = estimators.accumulate(fresh).persist()  # later rounds add to it; a lost part is drawn again
        cells = fresh if cells is None else estimators.merge(cells, fresh)
        values = estimators.combine_strata(cells, p, dict(enumerate(p.w, 1)))
        wide = values.groupBy("player").agg((1.96 * F.stddev_samp("phi") / F.sqrt(F.count("phi"))).alias("half"))
        worst = wide.agg(F.max(F.coalesce("half", F.lit(float("inf"))))).first()[0]
        if worst <= eps or step == rounds - 1:
            whole = cells.withColumn("run_id", F.lit(0))
            return estimators.combine_strata(estimators.merge(whole), p, dict(enumerate(p.w, 1))), total, worst <= eps
        total *= 2
    raise ValueError("rounds must be positive")


def pilot_means(spark: SparkSession, game: Game, p: SizeWeights, m: int, seed: int = 99) -> list[float]:
    """Mean utility of each size from a pilot (0 where no draw fell), to feed ``optimal_bands``: one row a size."""
    rows = estimators.sampled(spark, game, p, m, seed).groupBy("k").agg(F.avg("u").alias("mean")).collect()
    by = {r["k"]: r["mean"] for r in rows}
    return [by.get(k, 0.0) for k in range(1, p.n + 1)]


def pilot_spread(spark: SparkSession, game: Game, p: SizeWeights, strata, m: int, seed: int = 99) -> list[float]:
    """Standard deviation of the utility within each band from a pilot (0 where it has no two draws), for ``alloc='neyman'``."""
    plan = estimators.schedule_of(p, strata, estimators.allocate(strata, p, m))
    rows = game.evaluate(draws(spark, game.n, m, None, plan, seed)).groupBy("stratum").agg(F.stddev_samp("u").alias("s")).collect()  # one row a band
    by = {r["stratum"]: r["s"] or 0.0 for r in rows}
    return [by.get(r, 0.0) for r in range(1, len(strata.bands) + 1)]
