"""Accuracy, coverage, variance and cost measures, and the sample sizes that bounds ask for."""

from __future__ import annotations

import math
from statistics import NormalDist

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from coalval.weights import SizeWeights

#: Student's t at 97.5 % for 1..30 degrees of freedom (fixed values).
T975 = (12.706, 4.303, 3.182, 2.776, 2.571, 2.447, 2.365, 2.306, 2.262, 2.228, 2.201, 2.179, 2.160, 2.145, 2.131, 2.120, 2.110, 2.101, 2.093, 2.086, 2.080, 2.074, 2.069, 2.064, 2.060, 2.056, 2.052, 2.048, 2.045, 2.042)


def rmse(estimate: DataFrame, reference: DataFrame) -> DataFrame:
    """(run_id, rmse) over players."""
    both = estimate.join(reference.select("player", F.col("phi").alias("ref")), "player")
    return both.groupBy("run_id").agg(F.sqrt(F.avg(F.pow(F.col("phi") - F.col("ref"), 2))).alias("rmse"))


def rmse_ci(estimate: DataFrame, reference: DataFrame) -> DataFrame:
    """(mean, half, runs): mean RMSE of the runs and the half width of its 95 % interval."""
    table = F.array(*[F.lit(x) for x in T975])
    out = rmse(estimate, reference).agg(F.avg("rmse").alias("mean"), F.stddev_samp("rmse").alias("s"), F.count(F.lit(1)).alias("runs"))
    return out.select("mean", (F.when(F.col("runs") > 1, F.element_at(table, F.least(F.col("runs") - 1, F.lit(30)).cast("int"))) * F.col("s") / F.sqrt("runs")).alias("half"), "runs")


def bias(estimate: DataFrame, reference: DataFrame) -> DataFrame:
    """(player, bias, z): mean error over runs, and in standard errors."""
    both = estimate.join(reference.select("player", F.col("phi").alias("ref")), "player").withColumn("e", F.col("phi") - F.col("ref"))
    return both.groupBy("player").agg(F.avg("e").alias("bias"), F.try_divide(F.avg("e"), F.stddev_samp("e") / F.sqrt(F.count("e"))).alias("z"))


def coverage(cells: DataFrame, n: int, strata: int) -> DataFrame:
    """(run_id, filled, total, affected) over players 0..n and strata."""
    return cells.groupBy("run_id").agg(F.count(F.lit(1)).alias("filled")).select("run_id", "filled", F.lit((n + 1) * strata).cast("long").alias("total"), (F.col("filled") < (n + 1) * strata).alias("affected"))


def _moments(cells: DataFrame, weight: dict[int, float]) -> DataFrame:
    table = cells.sparkSession.createDataFrame([(k, float(v)) for k, v in weight.items()], "stratum int, w double")
    rows = cells.join(F.broadcast(table), "stratum").withColumn("mean", F.col("sum_u") / F.col("cnt"))
    return rows.withColumn("var", F.when(F.col("cnt") > 1, (F.col("sum_u2") - F.col("sum_u") * F.col("sum_u") / F.col("cnt")) / (F.col("cnt") - 1)))


def variances(cells: DataFrame, weight: dict[int, float]) -> DataFrame:
    """(run_id, player, var_strat, var_pooled, var_gap, ratio_bound): within-stratum variance of the stratified mean, the
    pooled one's, the spread between strata over the player's draws, and E / (E + V) of the stratum means."""
    rows = _moments(cells, weight)
    out = rows.groupBy("run_id", "player").agg(
        F.sum(F.expr("w * w * coalesce(var, 0) / cnt")).alias("var_strat"), F.sum("cnt").alias("m"), F.sum(F.expr("w * coalesce(var, 0)")).alias("within"),
        F.sum("w").alias("ww"), F.sum(F.expr("w * mean")).alias("wm"), F.sum(F.expr("w * mean * mean")).alias("wmm"),
    )
    between = F.expr("greatest(wmm / ww - (wm / ww) * (wm / ww), 0)")
    return out.select("run_id", "player", "var_strat", ((F.col("within") / F.col("ww") + between) / F.col("m")).alias("var_pooled"), (between / F.col("m")).alias("var_gap"), F.try_divide(F.expr("wmm / ww"), F.expr("wmm / ww") + between).alias("ratio_bound"))


def error_slope(curve: DataFrame) -> DataFrame:
    """Slope of log RMSE on log m; -1/2 is expected."""
    return curve.agg(F.regr_slope(F.log("rmse"), F.log("m")).alias("slope"))


def coverage_bound(n: int) -> float:
    return n * (n - 1) * math.fsum(1 / k for k in range(1, n + 1))


def expected_empty(p: SizeWeights, m: int, law: list[float] | None = None) -> float:
    """Expected number of empty size cells of one player after m draws."""
    return math.fsum((1 - q * k / (p.n + 1)) ** m for k, q in enumerate(law or p.q, 1))


def required_samples(kind: str, eps: float, delta: float = 0.05, sigma: float = 1.0, n: int = 1, u0: float = 1.0) -> float:
    if eps <= 0 or not 0 < delta < 1:
        raise ValueError("eps must be positive and delta in (0, 1)")
    if kind == "normal":
        return (2 * NormalDist().inv_cdf(1 - delta / 2) * sigma / eps) ** 2
    if kind == "chebyshev":
        return 4 * sigma**2 / (delta * eps**2)
    if kind == "hoeffding":
        return 2 * n * u0**2 / eps**2 * math.log(4 * n / delta)
    raise ValueError(kind)


def state_cells(method: str, n: int, m: int, bands: int = 1) -> int:
    """Most cells that a method may hold."""
    return {"pooled": n + 1, "static_strat": n * (n + 1), "after_strat": min(n, m) * (n + 1), "before_strat": bands * (n + 1)}[method]


def method_catalog(spark: SparkSession) -> DataFrame:
    """The methods' strata, draws to cover, space and draws for an error, as a table."""
    rows = [("pooled", "1", "1", "n", "n/eps^2 ln(n/delta)"), ("static_strat", "n", "n^2 ln n", "n^2", None), ("after_strat", "<= n", "1", "n^2", "n/eps^2 ln(n/delta)"), ("before_strat", "L", "L^2 ln L", "L n", "n/eps^2 ln(n/delta)")]
    return spark.createDataFrame(rows, "method string, strata string, draws_to_cover string, space string, draws_for_error string")


def two_half_demo(spark: SparkSession, m: int = 100, runs: int = 400, seed: int = 42) -> DataFrame:
    """(pooled, halves, ratio): variances over runs of the mean of uniforms on [0, 2] without and with two strata."""
    u = F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(seed), "run", "t")), 1, 13), 16, 10).cast("double") / F.lit(float(1 << 52))
    rows = spark.range(m * runs).select(F.expr(f"id div {m}").alias("run"), F.expr(f"id % {m}").alias("t")).withColumn("u", u)
    each = rows.groupBy("run").agg(F.avg(2 * F.col("u")).alias("a"), F.avg(F.expr("u + t % 2")).alias("b"))
    return each.agg(F.var_samp("a").alias("pooled"), F.var_samp("b").alias("halves")).withColumn("ratio", F.col("pooled") / F.col("halves"))


def monotone_sizes(cells: DataFrame) -> DataFrame:
    """(run_id, player, rising): whether the means of a player's filled strata never fall."""
    w = Window.partitionBy("run_id", "player").orderBy("stratum")
    rows = cells.withColumn("mean", F.col("sum_u") / F.col("cnt"))
    return rows.withColumn("up", F.col("mean") >= F.coalesce(F.lag("mean").over(w), F.col("mean"))).groupBy("run_id", "player").agg(F.bool_and("up").alias("rising"))


def ledger(samples: DataFrame) -> DataFrame:
    """(run_id, draws, evaluations, distinct_coalitions, memo_hits) of evaluated draws: with a memo by coalition, only the
    distinct ones are evaluated."""
    each = samples.groupBy("run_id", F.expr("filter(members, i -> i > 0)").alias("members")).agg(F.count(F.lit(1)).alias("c"))
    return each.groupBy("run_id").agg(F.sum("c").alias("draws"), F.sum("c").alias("evaluations"), F.count(F.lit(1)).alias("distinct_coalitions"), F.sum(F.col("c") - 1).alias("memo_hits"))


def empty_cells(cells: DataFrame, n: int, strata: int) -> DataFrame:
    """(run_id, player, stratum) without a draw."""
    runs = cells.select("run_id").distinct()
    grid = runs.select("run_id", F.explode(F.sequence(F.lit(0), F.lit(n))).alias("player")).select("run_id", "player", F.explode(F.sequence(F.lit(1), F.lit(strata))).alias("stratum"))
    return grid.join(cells, ["run_id", "player", "stratum"], "left_anti")
