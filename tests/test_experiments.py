"""The experiments' shape: tasks, players, budgets, runs and benchmark."""

import inspect

import pytest

from coalval import experiment_queries as eq
from coalval import experiments

SF = "/root/testdata/sf0.01"


@pytest.fixture
def asked(monkeypatch):
    """Queries without their draws: (game, players, methods, budgets, runs) of curves, and draws of benchmarks."""
    curves, truths = [], []

    def curve(spark, game, p, truth, methods, budgets, runs=5):
        curves.append((game.name, game.n, len(methods), tuple(budgets), runs))
        return spark.createDataFrame([(game.name,)], "game string")

    def reference(spark, game, p, m, seed=7):
        truths.append((game.name, m))
        return spark.createDataFrame([(i, 0.0) for i in range(1, game.n + 1)], "player int, phi double")

    monkeypatch.setattr(experiments, "curve", curve)
    monkeypatch.setattr(experiments, "reference", reference)
    return curves, truths


def test_curves_have_all_tasks_and_players(spark, asked):
    curves, truths = asked
    for query, methods in (("rmse_curve_shapley", 8), ("rmse_curve_beta22", 4)):
        del curves[:], truths[:]
        eq_query(query)(spark, SF)
        # sf0.01 has 300 players of the two-class task
        assert [c[:3] for c in curves] == [("airport", 1000, methods), ("vote51", 51, methods), ("lang_svm", 100, methods), ("quality_svm", 300, methods)]
        assert all(runs == 20 for *_, runs in curves) and len(truths) == 2
        assert all(m >= 100 * max(curves[0][3]) for _, m in truths)


def test_table_and_extreme_weights(spark, asked):
    curves, truths = asked
    eq_query("rmse_extreme_beta")(spark, SF)
    assert [c[0] for c in curves] == ["quality_svm"] * 4 + ["airport"] * 4 + ["vote51"] * 4
    del curves[:], truths[:]
    eq_query("published_table_quality_svm")(spark, SF)
    assert len(curves) == len(truths) == 3 and all(c[4] == 20 and t[1] >= 100 * c[3][0] for c, t in zip(curves, truths, strict=True))
    published = {k: v.default for k, v in inspect.signature(eq._published).parameters.items()}
    assert (published["m"], published["runs"]) == (600_000, 20)


def test_small_curve(spark):
    """Draws and all: few, on two tasks."""
    out = eq.error_curve(spark, SF, "equal", (20,), 2, ("vote51", "lang_svm"), 2).collect()
    assert len(out) == 8 and {r["game"] for r in out} == {"vote51", "lang_svm"} and all(r["runs"] == 2 for r in out)


def test_until_vote_says_if_it_got_there(spark, monkeypatch):
    values = spark.createDataFrame([(1, 0.5)], "player int, phi double")
    monkeypatch.setattr(experiments, "until", lambda *a, **b: (values, 16_000, False))
    assert [tuple(r) for r in eq_query("until_vote")(spark, SF).collect()] == [(1, 0.5, 16_000, False)]


def test_ladder_reaches_16000_draws_and_more(spark, monkeypatch):
    monkeypatch.setattr(experiments, "time_to_target", lambda s, g, p, truth, methods, target, start, doublings: (start, doublings))
    start, doublings = eq_query("time_to_target_airport25")(spark, SF)
    assert start <= 250 and start * 2**doublings > 16_000


def eq_query(name):
    from coalval.registry import QUERIES

    return QUERIES[name]
