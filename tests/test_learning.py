"""Accuracies of trained coalitions against plain loops, grouped players, and the experiment drivers."""

import numpy as np

from coalval import estimators, exact, experiments, games, learning
from coalval.weights import SizeWeights


def task():
    rng = np.random.default_rng(3)
    y = np.arange(30) % 3
    x = rng.integers(0, 20, (30, 3)) + 6.0 * y[:, None]
    return learning.Task(x[:18], y[:18], x[18:], y[18:])


def masks(n):
    rng = np.random.default_rng(4)
    m = (rng.random((40, n)) < rng.random((40, 1))).astype(float)
    m[0] = 0
    m[1] = 1
    m[2] = np.arange(n) == 4
    return m


def test_centroid_and_neighbours():
    t = task()
    for mask, c, k in zip(masks(t.n), learning.centroid_accuracy(t)(masks(t.n)), learning.neighbour_accuracy(t, 3)(masks(t.n)), strict=True):
        own = np.flatnonzero(mask)
        right_c = right_k = 0
        for f, y in zip(t.vx, t.vy, strict=True):
            if not len(own):
                continue
            far = [(((f - t.x[own][t.y[own] == z].mean(0)) ** 2).sum(), z) for z in set(t.y[own])]
            right_c += min(far)[1] == y
            near = sorted(own, key=lambda i: (((f - t.x[i]) ** 2).sum(), i))[:3]
            right_k += min((-sum(t.y[i] == z for i in near), z) for z in range(3))[1] == y
        assert np.isclose(c, right_c / len(t.vy)) and np.isclose(k, right_k / len(t.vy))


def test_svm():
    t = task()
    u = learning.svm_accuracy(t)(masks(t.n))
    assert u[0] == 0 and u[1] > 0.6 and np.isclose(u[2], (t.vy == t.y[4]).mean())
    assert np.allclose(u, [learning.svm_accuracy(t)(m[None])[0] for m in masks(t.n)])


def test_learned_game(spark):
    t = task()
    df = spark.createDataFrame([(0, 1, [0]), (0, 2, [0, 3, 5]), (0, 3, list(range(t.n + 1)))], "run_id int, t long, members array<int>")
    game = learning.learned("x", t, learning.centroid_accuracy(t))
    got = [r["u"] for r in game.evaluate(df).orderBy("t").collect()]
    m = np.zeros((3, t.n))
    m[1, [2, 4]] = 1
    m[2] = 1
    assert np.allclose(got, learning.centroid_accuracy(t)(m))


def test_groups_and_states(spark):
    base = games.additive("a", [1.0, 2.0, 4.0])
    every = spark.range(4).selectExpr("0 AS run_id", "id AS t", "filter(sequence(1, 2), i -> (id & shiftleft(1L, i - 1)) <> 0) AS members")
    got = {r["t"]: r["u"] for r in learning.precoalition("g", base, [1, 2, 1]).evaluate(every).collect()}
    assert got == {0: 0.0, 1: 5.0, 2: 2.0, 3: 7.0}
    states = spark.createDataFrame([(1, 6.0, 2), (2, 4.0, 2)], "player int, s double, c long")
    got = {r["t"]: r["u"] for r in learning.decomposable("d", 2, states, "s / c").evaluate(every).collect()}
    assert got == {0: 0.0, 1: 3.0, 2: 2.0, 3: 2.5}


def test_drivers(spark):
    p = SizeWeights.shapley(4)
    game = games.additive("a", [1.0, 2.0, 3.0, 4.0])
    truth = spark.createDataFrame([(i, float(i)) for i in range(1, 5)], "player int, phi double")
    values, draws, reached = experiments.until(spark, game, p, 50.0, start=200, rounds=2)
    assert reached and draws == 200 and values.count() == 4
    one = {r["player"]: r["phi"] for r in estimators.after_strat(spark, game, p, 200).collect()}
    assert all(abs(r["phi"] - one[r["player"]]) < 1e-9 for r in values.collect())
    two = experiments.until(spark, game, p, 0.0, start=100, rounds=2)
    assert two[1:] == (200, False) and all(abs(r["phi"] - one[r["player"]]) < 1e-9 for r in two[0].collect())
    reached = experiments.time_to_target(spark, game, p, truth, ["pooled"], 100.0).first()
    assert reached["reached"] and reached["m"] == 250
