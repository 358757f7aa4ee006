"""Draws in blocks: the same laws as hashed draws, exact scores, repeatable cells."""

import numpy as np
import pytest

from coalval import blocks, estimators, exact, experiments, games, measures
from coalval.weights import SizeWeights

N = 8
COST = [float(i * i) for i in range(1, N + 1)]


@pytest.fixture(scope="module")
def airport(spark):
    p = SizeWeights.shapley(N)
    cost = spark.createDataFrame(list(enumerate(COST, 1)), "player int, cost double")
    return games.largest("airport8", COST), p, exact.airport_values(cost, p)


def test_scores_are_the_utilities(spark):
    masks = [[i for i in range(1, N + 1) if b >> (i - 1) & 1] for b in range(1 << N)]
    rows = spark.createDataFrame([(t, x) for t, x in enumerate(masks)], "t long, members array<int>")
    matrix = np.array([[i in x for i in range(1, N + 1)] for x in masks])
    for game in (games.largest("l", COST), games.quorum("q", COST), games.quorum("q2", COST, 30.0), games.additive("a", COST)):
        want = [r["u"] for r in game.evaluate(rows).orderBy("t").collect()]
        assert np.allclose(game.score(matrix), want)


def test_subsets_are_uniform_and_of_their_size():
    k = np.tile(np.arange(0, 6), 4000)
    got = blocks.subsets(blocks.generator(1, 0, 0), 5, k)
    assert (got.sum(1) == k).all()
    assert np.allclose(got[k == 2].mean(0), 0.4, atol=0.04)


def test_methods_come_near_the_closed_form(spark, airport):
    game, p, truth = airport
    for method in experiments.METHODS | experiments.SHAPLEY_ONLY:
        got = measures.rmse(experiments.estimate(spark, method, game, p, 8000, runs=2), truth).collect()
        assert len(got) == 2 and all(r["rmse"] < 1.5 for r in got), (method, got)


def test_cells_do_not_depend_on_tasks_or_flushes(spark, airport, monkeypatch):
    game, p, _ = airport

    def rows():
        got = estimators.cells_of(spark, game, 900, p.q, None, 5, 3, "blocks").collect()
        return {(r["run_id"], r["player"], r["stratum"]): (r["cnt"], round(r["sum_u"], 6)) for r in got}

    monkeypatch.setattr(blocks, "ENTRIES", 900)  # 100 draws a block
    want = rows()
    monkeypatch.setattr(blocks, "MOST_CELLS", 1)
    real = blocks.numbered
    monkeypatch.setattr(blocks, "numbered", lambda s, b, r: real(s, b, r).coalesce(1))
    assert rows() == want
    for run in range(3):  # a draw of size k is in k cells
        assert sum(c / k for (r, _, k), (c, _) in want.items() if r == run) == pytest.approx(900)


def test_a_game_without_scores_is_refused(spark, airport):
    with pytest.raises(ValueError):
        estimators.pooled(spark, games.python_utility("p", 3, len), SizeWeights.shapley(3), 10, engine="blocks")
    with pytest.raises(ValueError):
        estimators.pooled(spark, airport[0], airport[1], 0, engine="blocks")
