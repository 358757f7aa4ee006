"""The airport workload with all of its players."""

import pytest
from pyspark.sql import functions as F

from coalval import exact, registry
from coalval.weights import SizeWeights


def parts(spark, path, n):
    # prices fall as keys rise, with ties
    spark.range(1, n + 1).select(F.col("id").alias("p_partkey"), F.expr(f"CAST({n} - id div 2 AS double)").alias("p_retailprice")).write.parquet(f"{path}/part.parquet")
    return str(path)


def phi(df):
    return [r["phi"] for r in df.orderBy("player").collect()]


def test_thousand_players(spark, tmp_path):
    sf, want, run = parts(spark, tmp_path, 1010), [], 0.0
    for j in range(1, 1001):
        run += 1 / (1000 - j + 1)
        want.append(run)
    assert phi(registry.QUERIES["airport1000_shapley"](spark, sf)) == pytest.approx(want, abs=1e-7)
    assert phi(registry.QUERIES["airport1000_equal"](spark, sf))[-2:] == pytest.approx([1, 2], abs=1e-7)
    assert registry.airport_runs(spark, sf, "after_strat", 2, 1, full=True).count() == 1000


def test_few_parts_by_brute_force(spark, tmp_path):
    sf = parts(spark, tmp_path, 7)
    table = spark.createDataFrame([(mask, float(mask.bit_length())) for mask in range(1 << 7)], "mask long, u double")
    want = phi(exact.exact_by_subsets(table, SizeWeights.shapley(7)))
    assert phi(registry.QUERIES["airport1000_shapley"](spark, sf)) == pytest.approx(want, abs=1e-7)
    for name in ("pooled", "static", "after", "before"):
        assert phi(registry.QUERIES[f"{name}_airport1000"](spark, sf)) == pytest.approx(want, abs=0.35)
