"""Worked values, identities, degenerate cases."""

import itertools
import math

import pytest
from pyspark.sql import functions as F

from coalval import baselines, estimators, exact, games, measures, strata, workloads
from coalval.weights import SizeWeights


def phi(df):
    return [r["phi"] for r in df.orderBy("player").collect()]


def test_weights():
    p = SizeWeights.shapley(3)
    assert p.c == pytest.approx(11 / 6)
    assert p.w == pytest.approx([2 / 11, 3 / 11, 6 / 11])
    assert p.q == pytest.approx([4 / 11, 3 / 11, 4 / 11])
    assert SizeWeights.beta(3, 4, 1).p == pytest.approx([2 / 3, 4 / 15, 1 / 15])
    assert sum(SizeWeights.equal_coalition(1000).p) == pytest.approx(1)
    assert SizeWeights.beta(9, 1, 1).p == pytest.approx(SizeWeights.shapley(9).p)
    with pytest.raises(ValueError):
        SizeWeights.custom([0.5, 0.4])


def test_toy_exact(spark):
    t = workloads.toy3(spark)
    for p, want in ((SizeWeights.shapley(3), [8 / 3, 11 / 3, 14 / 3]), (SizeWeights.equal_coalition(3), [2.5, 3.5, 4.5]), (SizeWeights.beta(3, 2, 2), [2.6, 3.6, 4.6])):
        assert phi(exact.exact_by_subsets(t, p)) == pytest.approx(want)
        assert phi(exact.exact_by_membership(t, p)) == pytest.approx(want)
    assert phi(exact.exact_by_permutations(t, 3)) == pytest.approx([8 / 3, 11 / 3, 14 / 3])


def test_toy_estimates(spark):
    """The worked sample of seven coalitions, with the corrected arithmetic."""
    sample = [[0], [1], [0, 1], [1, 2], [1, 3], [0, 1, 3], [0, 2, 3]]
    rows = spark.createDataFrame([(0, t, len(s), s) for t, s in enumerate(sample)], "run_id int, t long, stratum int, members array<int>")
    u = games.table_lookup("toy", 3, workloads.toy3(spark)).evaluate(rows)
    p = SizeWeights.shapley(3)
    cells = estimators.accumulate(u)
    w = dict(enumerate(p.w, 1))
    assert phi(estimators.combine_pooled(cells, p)) == pytest.approx([11 / 30, 11 / 3, 77 / 18])
    assert phi(estimators.combine_strata(cells, p, w, "zero")) == pytest.approx([1, 2, 2])
    assert phi(estimators.combine_strata(cells, p, w)) == pytest.approx([1, 34 / 9, 34 / 9])
    bands = u.withColumn("stratum", F.expr("IF(stratum < 3, 1, 2)"))
    assert phi(estimators.combine_strata(estimators.accumulate(bands), p, {1: 5 / 11, 2: 6 / 11})) == pytest.approx([11 / 8, 41 / 12, 15 / 4])


def test_closed_forms():
    weights = [4, 3, 2, 1, 1]
    p = SizeWeights.beta(5, 2, 2)
    total = sum(weights)
    v = lambda s: 2 * sum(weights[i] for i in s) >= total
    want = []
    for i in range(5):
        rest = [j for j in range(5) if j != i]
        want.append(sum(p.p[k] / math.comb(4, k) * (v((*s, i)) - v(s)) for k in range(5) for s in itertools.combinations(rest, k)))
    assert exact.voting_values(weights, p) == pytest.approx(want)


def test_strata():
    assert [strata.band_count(n, m) for n, m in ((600, 600_000), (1000, 100_000), (51, 5000), (100, 20_000), (1, 10))] == [78, 7, 12, 21, 1]
    assert strata.equal_mass_bands(SizeWeights.shapley(3), 2).bands == ((1, 2), (3,))
    with pytest.raises(ValueError):
        strata.Stratification(((1, 2), (2, 3)))
    means = [1.0, 1.1, 5.0, 5.2, 9.0, 9.1]
    assert strata.optimal_bands(means, 3).bands == ((1, 2), (3, 4), (5, 6))


def test_estimators_near_truth(spark):
    game = games.largest("airport", [float(i) for i in range(1, 11)])
    p = SizeWeights.shapley(10)
    truth = exact.airport_values(spark.range(1, 11).select(F.col("id").cast("int").alias("player"), F.col("id").cast("double").alias("cost")), p)
    err = {f: measures.rmse_ci(getattr(estimators, f)(spark, game, p, 2000, runs=5), truth).first()["mean"] for f in ("pooled", "after_strat", "before_strat")}
    assert err["after_strat"] < err["pooled"] and err["before_strat"] < err["pooled"]
    one = estimators.before_strat(spark, game, p, 500, bands=1)
    same = estimators.pooled(spark, game, p, 500)
    assert phi(one) == pytest.approx(phi(same))
    for f in (baselines.perm_mc, baselines.complement_mc, baselines.kernel_ls):
        assert measures.rmse(f(spark, game, 4000), truth).first()["rmse"] < 0.5
    paired = measures.rmse(baselines.kernel_ls(spark, game, 4000, paired=True), truth).first()["rmse"]
    assert paired < measures.rmse(baselines.kernel_ls(spark, game, 500), truth).first()["rmse"]


def test_bounds():
    assert measures.required_samples("hoeffding", 0.1, 0.05, n=51) == pytest.approx(84801.3, rel=1e-5)
    assert round(measures.coverage_bound(51)) == 11523
