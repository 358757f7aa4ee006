"""Queries of the learning games and the experiments, and SQL where it gives the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coalval import estimators, exact, experiments, games, learning, workloads
from coalval.registry import FAMILIES, M, NATIONS, VOTE_W, add, airport_game, draws_sql, p_sql, rounded
from coalval.strata import optimal_bands
from coalval.weights import SizeWeights, family
from coalval.workloads import table

GAMES = {
    "lang_svm": (learning.lang_task, learning.svm_accuracy), "lang_centroid": (learning.lang_task, learning.centroid_accuracy), "lang_knn": (learning.lang_task, learning.neighbour_accuracy),
    "quality_svm": (learning.quality_task, learning.svm_accuracy), "embed_centroid": (learning.embedding_task, learning.centroid_accuracy),
}


def game_of(spark: SparkSession, sf: str, name: str) -> games.Game:
    task, score = GAMES[name]
    rows = task(spark, sf)
    return learning.learned(name, rows, score(rows))


def utilities(spark: SparkSession, sf: str, name: str, m: int = 400) -> DataFrame:
    """(t, u) of hashed draws: the accuracy of each coalition."""
    game = game_of(spark, sf, name)
    return rounded(estimators.sampled(spark, game, SizeWeights.shapley(game.n), m).select("t", "u"), "u")


_Q = SizeWeights.shapley(100).q
_F = ", ".join(f"CAST(floor(1000 * (length(text) - length(translate(text, '{c}', ''))) / greatest(length(text), 1)) AS DOUBLE) AS f{i}" for i, c in enumerate(("e", "nr", "uo", " ")))
_TASK = f"""r AS (SELECT md5(CAST(doc_id AS VARCHAR)) AS ord, list_position(['de', 'en', 'fr'], lang) - 1 AS y, text FROM documents WHERE lang IN ('de', 'en', 'fr') AND text IS NOT NULL QUALIFY row_number() OVER (PARTITION BY lang ORDER BY ord) <= 50),
o AS (SELECT row_number() OVER (ORDER BY ord) AS i, y, {_F} FROM r), tr AS (SELECT * FROM o WHERE i <= 100), va AS (SELECT * FROM o WHERE i > 100 AND i <= 150), d AS (SELECT t, i FROM ({draws_sql(100, 400, _Q)}) WHERE i > 0)"""
_FAR = " + ".join(f"(va.f{j} - c.f{j}) * (va.f{j} - c.f{j})" for j in range(4))
_ACC = "SELECT g.t, round(coalesce(a.u, 0), 8) AS u FROM (SELECT unnest(range(1, 401)) AS t) g LEFT JOIN a ON a.t = g.t"
CENTROID_SQL = f"""WITH {_TASK}, c AS (SELECT t, y, {", ".join(f"sum(f{j}) / count(*) AS f{j}" for j in range(4))} FROM d JOIN tr USING (i) GROUP BY t, y),
n AS (SELECT c.t, va.i, va.y = c.y AS ok FROM c, va QUALIFY row_number() OVER (PARTITION BY c.t, va.i ORDER BY {_FAR}, c.y) = 1), a AS (SELECT t, avg(CAST(ok AS DOUBLE)) AS u FROM n GROUP BY t) {_ACC}"""
KNN_SQL = f"""WITH {_TASK}, n AS (SELECT d.t, va.i, va.y AS truth, c.y FROM d JOIN tr c USING (i), va QUALIFY row_number() OVER (PARTITION BY d.t, va.i ORDER BY {_FAR}, c.i) <= 5),
w AS (SELECT t, i, truth, y FROM (SELECT t, i, truth, y, count(*) AS votes FROM n GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY t, i ORDER BY votes DESC, y) = 1), a AS (SELECT t, avg(CAST(truth = y AS DOUBLE)) AS u FROM w GROUP BY t) {_ACC}"""
add("utility_lang_centroid", lambda s, d: utilities(s, d, "lang_centroid"), CENTROID_SQL)
add("utility_lang_knn", lambda s, d: utilities(s, d, "lang_knn"), KNN_SQL)
for _name in GAMES:
    add(f"after_{_name}", lambda s, d, n=_name: _valued(s, d, n, "after_strat"))
    add(f"before_{_name}", lambda s, d, n=_name: _valued(s, d, n, "before_strat"))


def _valued(spark: SparkSession, sf: str, name: str, method: str) -> DataFrame:
    game = game_of(spark, sf, name)
    return rounded(experiments.estimate(spark, method, game, SizeWeights.shapley(game.n), M).select("player", "phi", "cells_filled"), "phi")


# ---------------------------------------------------------------- the experiments


def small_airport(spark: SparkSession, p: SizeWeights, n: int = 25) -> tuple[games.Game, DataFrame]:
    cost = spark.range(1, n + 1).select(F.col("id").cast("int").alias("player"), F.col("id").cast("double").alias("cost"))
    return games.largest(f"airport{n}", [float(i) for i in range(1, n + 1)]), exact.airport_values(cost, p)


def voting(spark: SparkSession, sf: str, p: SizeWeights) -> tuple[games.Game, DataFrame]:
    w = workloads.vote51_weights(spark, sf)
    return games.quorum("vote51", [float(x) for x in w]), spark.createDataFrame(list(enumerate(exact.voting_values(w, p), 1)), "player int, phi double")


def airport(spark: SparkSession, sf: str, p: SizeWeights) -> tuple[games.Game, DataFrame]:
    return airport_game(spark, sf, p.n), exact.airport_values(workloads.airport_players(spark, sf, p.n), p)


#: The registered queries have this share of the published draws (600,000 a run); runs, tasks and players are not scaled.
SCALE, PUBLISHED_M, RUNS = 1 / 500, 600_000, 20
#: A benchmark by sampling has so many times the draws of the largest budget that it judges.
TRUTH = 100
TASKS = ("airport", "vote51", "lang_svm", "quality_svm")


def judged(spark: SparkSession, sf: str, task: str, kind: str, truth_m: int) -> tuple[games.Game, SizeWeights, DataFrame]:
    """A task's game, weights and benchmark values: in closed form, or from ``truth_m`` draws of another seed, fixed once."""
    if task in ("airport", "vote51"):
        p = family(workloads.airport_size(spark, sf) if task == "airport" else len(workloads.vote51_weights(spark, sf)), *FAMILIES[kind])
        game, truth = (airport if task == "airport" else voting)(spark, sf, p)
    else:
        game = game_of(spark, sf, task)
        p = family(game.n, *FAMILIES[kind])
        truth = spark.createDataFrame(experiments.reference(spark, game, p, truth_m).collect(), "player int, phi double")  # one row a player
    return game, p, truth


def error_curve(spark: SparkSession, sf: str, kind: str, budgets: tuple[int, ...] = (PUBLISHED_M // 4, PUBLISHED_M), runs: int = RUNS, tasks: tuple[str, ...] = TASKS, truth: int = TRUTH) -> DataFrame:
    """RMSE against the budget on the four tasks: eight methods under Shapley, four otherwise."""
    methods = [*experiments.METHODS, *(experiments.SHAPLEY_ONLY if kind == "shapley" else ())]
    out = []
    for task in tasks:
        game, p, values = judged(spark, sf, task, kind, truth * max(budgets))
        out.append(experiments.curve(spark, game, p, values, methods, list(budgets), runs))
    return experiments.union(out)


for _kind in ("shapley", "equal", "beta22"):
    add(f"rmse_curve_{_kind}", lambda s, d, k=_kind: error_curve(s, d, k, (int(PUBLISHED_M * SCALE / 4), int(PUBLISHED_M * SCALE))))


def extreme_beta(spark: SparkSession, sf: str, m: int = PUBLISHED_M, runs: int = RUNS, tasks: tuple[str, ...] = ("quality_svm", "airport", "vote51"), truth: int = TRUTH) -> DataFrame:
    """RMSE of the four methods at the four extreme settings, on the figure's task and on two with closed forms."""
    out = []
    for task in tasks:
        for name in ("beta41", "beta14", "beta_q1", "beta_1q"):
            game, p, values = judged(spark, sf, task, name, truth * m)
            out.append(experiments.curve(spark, game, p, values, list(experiments.METHODS), [m], runs).withColumn("family", F.lit(name)))
    return experiments.union(out)


add("rmse_extreme_beta", lambda s, d: extreme_beta(s, d, int(PUBLISHED_M * SCALE)))
add("published_table_quality_svm", lambda s, d: _published(s, d, int(PUBLISHED_M * SCALE)))


def _published(spark: SparkSession, sf: str, m: int = PUBLISHED_M, runs: int = RUNS, truth_m: int | None = None, name: str = "quality_svm") -> DataFrame:
    game = game_of(spark, sf, name)
    return experiments.published_table(spark, game, {k: family(game.n, *FAMILIES[k]) for k in ("shapley", "equal", "beta22")}, m, runs, truth_m or TRUTH * m)


#: First budget and doublings of time_to_target: up to 250 * 2^12, over a million draws, before a method counts as not there.
LADDER = (250, 12)


def _target(spark: SparkSession, sf: str) -> DataFrame:
    p = SizeWeights.shapley(25)
    game, truth = small_airport(spark, p)
    return experiments.time_to_target(spark, game, p, truth, [*experiments.METHODS, *experiments.SHAPLEY_ONLY], 0.3, LADDER[0], LADDER[1])


add("time_to_target_airport25", _target)
add("state_curve_vote", lambda s, d: experiments.state_curve(s, workloads.vote_nation(s, d), SizeWeights.shapley(NATIONS), [250, 1000, 4000]))
add("replicate_errors_vote", lambda s, d: rounded(experiments.replicate_errors(s, workloads.vote_nation(s, d), SizeWeights.shapley(NATIONS), M), "phi", "se"))


def until_vote(spark: SparkSession, sf: str) -> DataFrame:
    """Values, the draws they took, and whether the half widths came down to the target before the cap of rounds."""
    values, total, reached = experiments.until(spark, workloads.vote_nation(spark, sf), SizeWeights.shapley(NATIONS), 0.05)
    return rounded(values.select("player", "phi", F.lit(total).alias("draws"), F.lit(reached).alias("reached")), "phi")


add("until_vote", until_vote)


def _pilot(spark: SparkSession, sf: str) -> DataFrame:
    """Bands by the pilot's size means (an ablation: the pilot's draws are extra)."""
    p = SizeWeights.shapley(NATIONS)
    game = workloads.vote_nation(spark, sf)
    bands = optimal_bands(experiments.pilot_means(spark, game, p, 500), 6, p.w)
    return rounded(estimators.before_strat(spark, game, p, M, strata=bands).select("player", "phi", "cells_filled"), "phi")


add("pilot_bands_vote", _pilot)

# ---------------------------------------------------------------- grouped players and non-additive aggregates


def segment_states(spark: SparkSession, sf: str) -> DataFrame:
    names = F.array(*[F.lit(x) for x in ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")])
    rows = table(spark, sf, "customer").select("c_custkey", F.array_position(names, F.col("c_mktsegment")).cast("int").alias("player")).join(table(spark, sf, "orders").select("o_custkey", "o_totalprice"), F.col("c_custkey") == F.col("o_custkey"))
    return rows.groupBy("player").agg(F.sum(F.expr("CAST(o_totalprice AS DECIMAL(18,2))")).cast("double").alias("s"), F.count(F.lit(1)).alias("c"))


def segment_mean(spark: SparkSession, sf: str) -> DataFrame:
    """Exact values of the mean order price of a coalition of segments (empty: 0)."""
    game = learning.decomposable("segment_mean", 5, segment_states(spark, sf), "s / c")
    every = spark.range(32).selectExpr("0 AS run_id", "id AS t", "filter(sequence(1, 5), i -> (id & shiftleft(1L, i - 1)) <> 0) AS members")
    return rounded(exact.exact_by_subsets(game.evaluate(every).select(F.col("t").alias("mask"), "u"), SizeWeights.shapley(5)), "phi", digits=4)


_SEG = "SELECT list_position(['AUTOMOBILE', 'BUILDING', 'FURNITURE', 'HOUSEHOLD', 'MACHINERY'], c_mktsegment) AS player, CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) AS DOUBLE) AS s, count(*) AS c FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY 1"
add("exact_segment_mean", segment_mean, f"""WITH st AS ({_SEG}), v AS (SELECT mask, coalesce(sum(s) / sum(c), 0) AS u FROM (SELECT CAST(unnest(range(0, 32)) AS BIGINT) AS mask) LEFT JOIN st ON (mask & (1 << (player - 1))) <> 0 GROUP BY mask), p AS ({p_sql(5, 'shapley', 1, 1)}),
j AS (SELECT i AS player, bit_count(a.mask) + 1 AS k, b.u - a.u AS d FROM v a, (SELECT unnest(range(1, 6)) AS i), v b WHERE (a.mask & (1 << (i - 1))) = 0 AND b.mask = (a.mask | (1 << (i - 1))))
SELECT CAST(player AS INTEGER) AS player, round(sum(p.p * d * exp(lgamma(j.k) + lgamma(5 - j.k + 1) - lgamma(5))), 4) AS phi FROM j JOIN p ON p.k = j.k GROUP BY player""")


def region_blocs(spark: SparkSession, sf: str) -> DataFrame:
    """The nations' vote in five regional blocs, by enumeration."""
    rows = table(spark, sf, "nation").orderBy("n_nationkey").limit(games.IN_PLAN).collect()
    game = learning.precoalition("vote_region", workloads.vote_nation(spark, sf), [r["n_regionkey"] + 1 for r in rows])
    every = spark.range(32).selectExpr("0 AS run_id", "id AS t", "filter(sequence(1, 5), i -> (id & shiftleft(1L, i - 1)) <> 0) AS members")
    return rounded(exact.exact_by_subsets(game.evaluate(every).select(F.col("t").alias("mask"), "u"), SizeWeights.shapley(5)), "phi")


add("exact_vote_region_blocs", region_blocs, f"""WITH st AS (SELECT n_regionkey + 1 AS player, sum(x) AS w FROM nation JOIN ({VOTE_W}) ON i = n_nationkey + 1 GROUP BY 1), v AS (SELECT mask, CASE WHEN 2 * coalesce(sum(w), 0) >= (SELECT sum(w) FROM st) THEN 1.0::DOUBLE ELSE 0 END AS u FROM (SELECT CAST(unnest(range(0, 32)) AS BIGINT) AS mask) LEFT JOIN st ON (mask & (1 << (player - 1))) <> 0 GROUP BY mask), p AS ({p_sql(5, 'shapley', 1, 1)}),
j AS (SELECT i AS player, bit_count(a.mask) + 1 AS k, b.u - a.u AS d FROM v a, (SELECT unnest(range(1, 6)) AS i), v b WHERE (a.mask & (1 << (i - 1))) = 0 AND b.mask = (a.mask | (1 << (i - 1))))
SELECT CAST(player AS INTEGER) AS player, round(sum(p.p * d * exp(lgamma(j.k) + lgamma(5 - j.k + 1) - lgamma(5))), 8) AS phi FROM j JOIN p ON p.k = j.k GROUP BY player""")
