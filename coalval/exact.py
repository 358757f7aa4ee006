"""Exact values by enumeration, closed forms, and checks of the axioms."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from coalval.strata import Stratification
from coalval.weights import SizeWeights


def exact_by_subsets(table: DataFrame, p: SizeWeights) -> DataFrame:
    """(player, phi): weighted marginals over all subsets without the player; ``table`` (mask, u) has all 2^n."""
    n = p.n
    base = table.select(F.col("mask"), F.col("u").cast("double").alias("u"))
    rows = base.select("mask", "u", F.explode(F.sequence(F.lit(1), F.lit(n))).alias("player")).where("(mask & shiftleft(1L, player - 1)) = 0")
    rows = rows.withColumn("with", F.expr("mask | shiftleft(1L, player - 1)"))
    each = F.broadcast(table.sparkSession.createDataFrame([(s, p.p[s] / math.comb(n - 1, s)) for s in range(n)], "s int, g double"))
    up = base.select(F.col("mask").alias("with"), F.col("u").alias("v"))
    return rows.join(up, "with").withColumn("s", F.expr("CAST(bit_count(mask) AS int)")).join(each, "s").groupBy("player").agg(F.sum(F.expr("g * (v - u)")).alias("phi"))


def exact_strata(table: DataFrame, p: SizeWeights) -> DataFrame:
    """(player, k, star): means over the k-subsets of {0..n} that hold the player; the dummy adds nothing."""
    n = p.n
    base = table.select(F.col("mask"), F.col("u").cast("double").alias("u"))
    both = base.select(F.explode(F.array(F.expr("shiftleft(mask, 1)"), F.expr("shiftleft(mask, 1) | 1"))).alias("m"), "u").where("m <> 0")
    rows = both.select("u", F.expr("CAST(bit_count(m) AS int)").alias("k"), "m", F.explode(F.sequence(F.lit(0), F.lit(n))).alias("player")).where(f"(m & shiftleft(1L, player)) <> 0 AND k <= {n}")
    return rows.groupBy("player", "k").agg(F.avg("u").alias("star"))


def exact_by_membership(table: DataFrame, p: SizeWeights) -> DataFrame:
    """(player, phi) as the scaled difference of the player's and the dummy's weighted size means."""
    w = F.broadcast(p.to_df(table.sparkSession).select("k", "w"))
    stars = exact_strata(table, p).join(w, "k").groupBy("player").agg(F.sum(F.expr("w * star")).alias("star"))
    zero = F.broadcast(stars.where("player = 0").select(F.col("star").alias("zero")))
    return stars.where("player > 0").crossJoin(zero).select("player", (F.lit(p.c) * (F.col("star") - F.col("zero"))).alias("phi"))


def exact_bands(table: DataFrame, p: SizeWeights, strata: Stratification) -> DataFrame:
    """(player, stratum, star): band means, sizes weighted by w within the band."""
    of = strata.of_size()
    w = F.broadcast(table.sparkSession.createDataFrame([(k, of[k], p.w[k - 1]) for k in of], "k int, stratum int, w double"))
    return exact_strata(table, p).join(w, "k").groupBy("player", "stratum").agg((F.sum(F.expr("w * star")) / F.sum("w")).alias("star"))


def marginal_ledger(table: DataFrame, n: int) -> DataFrame:
    """(perm, pos, player, marginal) of all n! orders, n at most 8."""
    if n > 8:
        raise ValueError("orders are listed for at most 8 players")
    spark = table.sparkSession
    left = ", ".join(map(str, range(1, n + 1)))
    state = f"named_struct('rest', array({left}), 'out', CAST(array() AS array<int>), 'c', perm)"
    pick = "element_at(s.rest, CAST(s.c % size(s.rest) AS int) + 1)"
    order = f"aggregate(sequence(1, {n}), {state}, (s, i) -> named_struct('rest', array_remove(s.rest, {pick}), 'out', array_append(s.out, {pick}), 'c', s.c div size(s.rest)), s -> s.out)"
    rows = spark.range(math.factorial(n)).select(F.col("id").alias("perm")).select("perm", F.posexplode(F.expr(order)).alias("pos", "player"))
    w = Window.partitionBy("perm").orderBy("pos")
    rows = rows.withColumn("mask", F.sum(F.expr("shiftleft(1L, player - 1)")).over(w)).join(F.broadcast(table.select("mask", F.col("u").cast("double").alias("u"))), "mask")
    empty = F.broadcast(table.where("mask = 0").select(F.col("u").cast("double").alias("none")))
    return rows.crossJoin(empty).select("perm", "pos", "player", (F.col("u") - F.coalesce(F.lag("u").over(w), F.col("none"))).alias("marginal"))


def exact_by_permutations(table: DataFrame, n: int) -> DataFrame:
    return marginal_ledger(table, n).groupBy("player").agg(F.avg("marginal").alias("phi"))


def airport_values(players: DataFrame, p: SizeWeights, cost: str = "cost") -> DataFrame:
    """(player, phi) of the game whose utility is the largest cost: steps of the sorted costs, shared by those that reach
    them. The running sum is over at most n players, whose ranks the weights list anyway."""
    n = p.n
    share = [math.fsum(p.p[k - 1] * math.exp(_log_share(n, j, k)) for k in range(1, j + 1)) for j in range(1, n + 1)]
    table = F.broadcast(players.sparkSession.createDataFrame([(j, s) for j, s in enumerate(share, 1)], "j int, share double"))
    w = Window.orderBy(cost, "player")
    rows = players.withColumn("j", F.row_number().over(w)).withColumn("step", F.col(cost) - F.coalesce(F.lag(cost).over(w), F.lit(0.0))).join(table, "j")
    return rows.select("player", F.sum(F.expr("step * share")).over(Window.orderBy("j").rowsBetween(Window.unboundedPreceding, 0)).alias("phi"))


def _log_share(n: int, j: int, k: int) -> float:
    """log of C(j-1, k-1) / C(n-1, k-1): the chance that all who came before are among the j-1 cheaper."""
    lg = math.lgamma
    return lg(j) - lg(j - k + 1) - lg(n) + lg(n - k + 1)


def voting_values(weights: list[int], p: SizeWeights, quota: int | None = None) -> list[float]:
    """Values of a weighted vote (1 if twice the weight reaches the total): counts of the others' coalitions by size and
    weight, from one table by taking each player out."""
    import numpy as np

    n, total = len(weights), sum(weights)
    need = (total + 1) // 2 if quota is None else quota
    table = np.zeros((n + 1, total + 1), dtype=object)
    table[0, 0] = 1
    for x in weights:
        grown = table.copy()
        grown[1:, x:] += table[:-1, : total + 1 - x]
        table = grown
    out = []
    for x in weights:
        rest = table.copy()
        for s in range(1, n + 1):  # remove the player: coalitions of s without it
            rest[s, x:] -= rest[s - 1, : total + 1 - x]
        out.append(math.fsum(float(p.p[s] * int(sum(rest[s, max(0, need - x) : need])) / math.comb(n - 1, s)) for s in range(n)))
    return out


def check_axioms(values: DataFrame, full: float, empty: float = 0.0) -> DataFrame:
    """(sum_phi, target, residual) of efficiency, which Shapley values keep and others generally don't."""
    return values.agg(F.sum("phi").alias("sum_phi")).select("sum_phi", F.lit(full - empty).alias("target"), (F.col("sum_phi") - F.lit(full - empty)).alias("residual"))


def symmetric_pairs(table: DataFrame, n: int) -> DataFrame:
    """(i, j) of players, i < j, that every coalition without both gains as much from."""
    base = table.select("mask", F.col("u").cast("double").alias("u"))
    rows = base.select("mask", F.explode(F.sequence(F.lit(1), F.lit(n))).alias("i")).select("mask", "i", F.explode(F.sequence(F.lit(1), F.lit(n))).alias("j"))
    rows = rows.where("i < j AND (mask & (shiftleft(1L, i - 1) | shiftleft(1L, j - 1))) = 0").selectExpr("i", "j", "mask | shiftleft(1L, i - 1) AS a", "mask | shiftleft(1L, j - 1) AS b")
    both = rows.join(base.selectExpr("mask AS a", "u AS x"), "a").join(base.selectExpr("mask AS b", "u AS y"), "b")
    return both.groupBy("i", "j").agg(F.max(F.abs(F.col("x") - F.col("y"))).alias("gap")).where("gap = 0").select("i", "j")


def check_symmetry(table: DataFrame, n: int, values: DataFrame) -> DataFrame:
    """(i, j, residual): difference of the values of symmetric players, 0 for any semivalue."""
    x, y = (values.select(F.col("player").alias(c), F.col("phi").alias(f"p{c}")) for c in ("i", "j"))
    return symmetric_pairs(table, n).join(x, "i").join(y, "j").select("i", "j", (F.col("pi") - F.col("pj")).alias("residual"))


def check_dummy(table: DataFrame, n: int, values: DataFrame) -> DataFrame:
    """(player, alone, residual): of players that add the same to every coalition, the value less that."""
    base = table.select("mask", F.col("u").cast("double").alias("u"))
    rows = base.select("mask", "u", F.explode(F.sequence(F.lit(1), F.lit(n))).alias("player")).where("(mask & shiftleft(1L, player - 1)) = 0").withColumn("b", F.expr("mask | shiftleft(1L, player - 1)"))
    gain = rows.join(base.selectExpr("mask AS b", "u AS v"), "b").groupBy("player").agg(F.min(F.expr("v - u")).alias("low"), F.max(F.expr("v - u")).alias("high")).where("low = high")
    return gain.join(values.select("player", "phi"), "player").select("player", F.col("low").alias("alone"), (F.col("phi") - F.col("low")).alias("residual"))


def check_additivity(one: DataFrame, other: DataFrame, p: SizeWeights) -> DataFrame:
    """(player, residual): values of the sum of two games less the sum of their values."""
    both = one.join(other.select("mask", F.col("u").alias("v")), "mask").select("mask", (F.col("u") + F.col("v")).alias("u"))
    a, b, c = (exact_by_subsets(t, p) for t in (one, other, both))
    return c.join(a.withColumnRenamed("phi", "x"), "player").join(b.withColumnRenamed("phi", "y"), "player").select("player", (F.col("phi") - F.col("x") - F.col("y")).alias("residual"))
