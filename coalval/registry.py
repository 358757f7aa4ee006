"""Queries of the methods and operators, and SQL that gives the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from coalval import baselines, estimators, exact, games, measures, workloads
from coalval.sampling import draws, thresholds
from coalval.strata import Stratification, allocate, band_count, equal_mass_bands, optimal_bands
from coalval.weights import SizeWeights, family
from coalval.workloads import table

QUERIES: dict = {}
SQL: dict[str, str] = {}
M, NATIONS = 2000, 25


def add(name: str, query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def flagship(spark: SparkSession, sf: str) -> DataFrame:
    """The nations that count most in a vote by customers, after-stratified."""
    game = workloads.vote_nation(spark, sf)
    return estimators.after_strat(spark, game, SizeWeights.shapley(game.n), 500)


def rounded(df: DataFrame, *names: str, digits: int = 8) -> DataFrame:
    """Rounded columns; + 0.0 turns -0.0 into 0.0."""
    return df.select(*[(F.round(c, digits) + F.lit(0.0)).alias(c) if c in names else F.col(c) for c in df.columns])


# ---------------------------------------------------------------- weights

FAMILIES = {"shapley": ("shapley", 1, 1), "equal": ("equal", 1, 1), "beta22": ("beta", 2, 2), "beta41": ("beta", 4, 1), "beta14": ("beta", 1, 4), "beta_q1": ("beta", 0.25, 1), "beta_1q": ("beta", 1, 0.25)}


def p_sql(n: int, kind: str, a: float, b: float) -> str:
    """SELECT k, p of a family, from gamma functions."""
    choose = f"lgamma({n}) - lgamma(k) - lgamma({n} - k + 1)"
    body = {"shapley": f"1.0::DOUBLE / {n}", "equal": f"exp({choose} - {n - 1} * ln(2))", "beta": f"exp({choose} + lgamma({b} + k - 1) + lgamma({n} - k + {a}) - lgamma({n} - 1 + {a} + {b}) - lgamma({a}) - lgamma({b}) + lgamma({a} + {b}))"}[kind]
    return f"SELECT k, {body} AS p FROM (SELECT CAST(unnest(range(1, {n + 1})) AS INTEGER) AS k)"


def law_sql(n: int, kind: str, a: float, b: float) -> str:
    return f"SELECT k, p, a, a / sum(a) OVER () AS w, r / sum(r) OVER () AS q FROM (SELECT k, p, {n} / ({n} - k + 1.0::DOUBLE) * p AS a, p / (k * ({n + 1} - k)) AS r FROM ({p_sql(n, kind, a, b)}))"


for _name, _f in FAMILIES.items():
    add(f"weights_{_name}", lambda s, d, f=_f: rounded(family(NATIONS, *f).to_df(s), "p", "a", "w", "q", digits=9), f"SELECT k, round(p, 9) AS p, round(a, 9) AS a, round(w, 9) AS w, round(q, 9) AS q FROM ({law_sql(NATIONS, *_f)})")


def weight_profile(spark: SparkSession, sf: str) -> DataFrame:
    out = None
    for name, f in FAMILIES.items():
        one = family(100, *f).to_df(spark).select(F.lit(name).alias("family"), "k", "p")
        out = one if out is None else out.unionByName(one)
    return rounded(out, "p", digits=9)


add("weight_profile_n100", weight_profile, " UNION ALL ".join(f"SELECT '{x}' AS family, k, round(p, 9) AS p FROM ({p_sql(100, *f)})" for x, f in FAMILIES.items()))

# ---------------------------------------------------------------- exact values


def exact_sql(masks: str, n: int, f: tuple) -> str:
    """Values by enumeration from a query for (mask, u)."""
    return f"""WITH v AS ({masks}), p AS ({p_sql(n, *f)}),
    j AS (SELECT a.mask, i AS player, bit_count(a.mask) + 1 AS k, b.u - a.u AS d FROM v a, (SELECT unnest(range(1, {n + 1})) AS i), v b WHERE (a.mask & (1 << (i - 1))) = 0 AND b.mask = (a.mask | (1 << (i - 1))))
    SELECT CAST(player AS INTEGER) AS player, round(sum(p.p * d * exp(lgamma(j.k) + lgamma({n} - j.k + 1) - lgamma({n}))), 8) AS phi FROM j JOIN p ON p.k = j.k GROUP BY player"""


def reach_sql(reach: str, n: int) -> str:
    """(mask, u) of a coverage game from a query for (player, item)."""
    return f"""SELECT mask, CAST(count(who) AS DOUBLE) AS u FROM (SELECT CAST(unnest(range(0, {1 << n})) AS BIGINT) AS mask)
    LEFT JOIN (SELECT item, bit_or(CAST(1 AS BIGINT) << (player - 1)) AS who FROM (SELECT DISTINCT player, item FROM ({reach})) GROUP BY item) ON (mask & who) <> 0 GROUP BY mask"""


REGION = "SELECT n_regionkey + 1 AS player, o_orderdate AS item FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey"
EVENT = "SELECT list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type) AS player, (user_id, CAST(ts AS DATE)) AS item FROM events"
SEGMENT = "SELECT list_position(['AUTOMOBILE', 'BUILDING', 'FURNITURE', 'HOUSEHOLD', 'MACHINERY'], c_mktsegment) AS player, l_partkey AS item FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON l_orderkey = o_orderkey WHERE l_quantity >= 48"
LANG = "SELECT list_position(['de', 'en', 'es', 'fr'], lang) AS player, (source, n_chars // 500) AS item FROM documents"
ROLE = "SELECT list_position(['assistant', 'system', 'user'], role) AS player, conv_id AS item FROM conversations"
SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")


def _code(names: tuple[str, ...], column: str):
    return F.array_position(F.array(*[F.lit(x) for x in names]), F.col(column)).cast("int").alias("player")


def segment_reach(spark: SparkSession, sf: str) -> DataFrame:
    items = table(spark, sf, "lineitem").where("l_quantity >= 48").select("l_orderkey", "l_partkey")
    rows = items.join(table(spark, sf, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).join(table(spark, sf, "customer").select("c_custkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"))
    return rows.select(_code(SEGMENTS, "c_mktsegment"), F.col("l_partkey").alias("item")).distinct()


def lang_reach(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents").select(_code(("de", "en", "es", "fr"), "lang"), F.struct("source", F.expr("n_chars div 500").alias("c")).alias("item")).distinct()


def role_reach(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "conversations").select(_code(("assistant", "system", "user"), "role"), F.col("conv_id").alias("item")).distinct()


for _name, _reach, _sql, _n, _fs in (
    ("region", workloads.region_reach, REGION, 5, ("shapley", "equal", "beta22")), ("event_mix", workloads.event_reach, EVENT, 5, ("shapley",)), ("segment", segment_reach, SEGMENT, 5, ("shapley",)),
    ("lang_chars", lang_reach, LANG, 4, ("shapley",)), ("role_turns", role_reach, ROLE, 3, ("shapley",)),
):
    for _x in _fs:
        add(f"exact_{_name}_{_x}", lambda s, d, r=_reach, n=_n, f=FAMILIES[_x]: rounded(exact.exact_by_subsets(games.coverage_table(r(s, d), n), family(n, *f)), "phi"), exact_sql(reach_sql(_sql, _n), _n, FAMILIES[_x]))
add("exact_segment_permutations", lambda s, d: rounded(exact.exact_by_permutations(games.coverage_table(segment_reach(s, d), 5), 5), "phi"), SQL["exact_segment_shapley"])
add("exact_segment_membership", lambda s, d: rounded(exact.exact_by_membership(games.coverage_table(segment_reach(s, d), 5), SizeWeights.shapley(5)), "phi"), SQL["exact_segment_shapley"])
TOY = "SELECT * FROM (VALUES (0::BIGINT, 0.0::DOUBLE), (1, 1), (2, 2), (4, 3), (3, 4), (5, 5), (6, 6), (7, 11)) t(mask, u)"
for _x in ("shapley", "equal", "beta22"):
    add(f"toy3_exact_{_x}", lambda s, d, f=FAMILIES[_x]: rounded(exact.exact_by_subsets(workloads.toy3(s), family(3, *f)), "phi"), exact_sql(TOY, 3, FAMILIES[_x]))
add("toy3_ledger", lambda s, d: exact.marginal_ledger(workloads.toy3(s), 3).groupBy("player", "marginal").agg(F.count(F.lit(1)).alias("orders")), f"""WITH v AS ({TOY}), o AS (SELECT a.i AS x, b.i AS y, c.i AS z FROM range(1, 4) a(i), range(1, 4) b(i), range(1, 4) c(i) WHERE a.i <> b.i AND a.i <> c.i AND b.i <> c.i),
m AS (SELECT x AS player, 0 AS a, 1 << (x - 1) AS b FROM o UNION ALL SELECT y, 1 << (x - 1), (1 << (x - 1)) | (1 << (y - 1)) FROM o UNION ALL SELECT z, (1 << (x - 1)) | (1 << (y - 1)), 7 FROM o)
SELECT CAST(player AS INTEGER) AS player, q.u - p.u AS marginal, count(*) AS orders FROM m JOIN v p ON p.mask = m.a JOIN v q ON q.mask = m.b GROUP BY 1, 2""")


def efficiency(spark: SparkSession, sf: str) -> DataFrame:
    """Sum of the regions' values by order dates, and what all regions reach."""
    worth = games.held(games.coverage_table(workloads.region_reach(spark, sf), 5))  # 32 rows
    ends = {r["mask"]: r["u"] for r in worth.where("mask IN (0, 31)").collect()}
    return rounded(exact.check_axioms(exact.exact_by_subsets(worth, SizeWeights.shapley(5)), ends[31], ends[0]), "sum_phi", "target", "residual", digits=6)


add("axiom_efficiency", efficiency, f"""WITH s AS (SELECT sum(phi) AS phi FROM ({exact_sql(reach_sql(REGION, 5), 5, FAMILIES['shapley'])})), t AS (SELECT max(u) FILTER (mask = 31) - max(u) FILTER (mask = 0) AS u FROM ({reach_sql(REGION, 5)}))
SELECT round(phi, 6) AS sum_phi, round(u, 6) AS target, round(phi - u, 6) + 0.0 AS residual FROM s, t""")

# ---------------------------------------------------------------- closed forms

AIRPORT = "SELECT CAST(row_number() OVER (ORDER BY p_retailprice, p_partkey) AS INTEGER) AS player FROM part ORDER BY p_retailprice, p_partkey LIMIT 200"


def airport_exact(spark: SparkSession, sf: str, f: tuple, off_ties: float = 0.0, n: int = 200) -> DataFrame:
    """``off_ties`` moves powers of two away from the ties of rounding."""
    phi = exact.airport_values(workloads.airport_players(spark, sf, n), family(n, *f))
    return rounded(phi.withColumn("phi", F.col("phi") + F.lit(off_ties)), "phi")


add("airport_shapley", lambda s, d: airport_exact(s, d, FAMILIES["shapley"]), f"SELECT player, round(sum(1.0::DOUBLE / (200 - player + 1)) OVER (ORDER BY player), 8) AS phi FROM ({AIRPORT})")
add("airport_equal", lambda s, d: airport_exact(s, d, FAMILIES["equal"], 3e-10), f"SELECT player, round(sum(pow(2.0::DOUBLE, player - 200)) OVER (ORDER BY player) + 3e-10, 8) AS phi FROM ({AIRPORT})")


# the workload's 1,000 players; the queries above have the first 200, as their SQL
for _x in ("shapley", "equal"):
    add(f"airport1000_{_x}", lambda s, d, f=FAMILIES[_x]: airport_exact(s, d, f, n=workloads.airport_size(s, d)))


def voting_exact(spark: SparkSession, sf: str) -> DataFrame:
    phi = exact.voting_values(workloads.vote51_weights(spark, sf), SizeWeights.shapley(51))
    return rounded(spark.createDataFrame(list(enumerate(phi, 1)), "player int, phi double"), "phi")


add("voting51_exact", voting_exact)
add("additive_revenue", lambda s, d: table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey")).join(table(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("c_mktsegment").agg(F.sum(F.expr("CAST(l_extendedprice AS DECIMAL(18,2)) * (1 - CAST(l_discount AS DECIMAL(4,2)))")).cast("double").alias("phi")),
    "SELECT c_mktsegment, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2)) * (1 - CAST(l_discount AS DECIMAL(4,2)))) AS DOUBLE) AS phi FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON l_orderkey = o_orderkey GROUP BY c_mktsegment")

# ---------------------------------------------------------------- estimators on hashed draws

VOTE_W = "SELECT n_nationkey + 1 AS i, (SELECT count(*) FROM customer WHERE c_nationkey = n_nationkey) AS x FROM nation"


def _listed(law: list[float]) -> str:
    return "CAST([" + ", ".join(repr(x) for x in thresholds(law)) + "] AS DOUBLE[])"


def draws_sql(n: int, m: int, law: list[float] | None, schedule=None) -> str:
    """(t, k, stratum, i): the same hashed draws. The laws' thresholds are literals on the shared grid."""
    if schedule is None:
        k = f"len(list_filter({_listed(law)}, lambda c: c <= x)) + 1"
        stratum = "k"
    else:
        cases, strata, last = "", "", 0
        for r, (count, sizes, inner) in enumerate(schedule, 1):
            cases += f" WHEN t <= {last + count} THEN {list(sizes)}[len(list_filter({_listed(inner)}, lambda c: c <= x)) + 1]"
            strata += f" WHEN t <= {last + count} THEN {r}"
            last += count
        k, stratum = f"CASE{cases} END", f"CASE{strata} END"
    return f"""SELECT t, k, stratum, i FROM (SELECT t, k, {stratum} AS stratum, i, row_number() OVER (PARTITION BY t ORDER BY md5('42:0:' || t || ':' || i), i) AS rn
    FROM (SELECT t, {k} AS k FROM (SELECT t, CAST('0x' || substr(md5('42:0:k:' || t), 1, 13) AS BIGINT) / 4503599627370496.0::DOUBLE AS x FROM (SELECT unnest(range(1, {m + 1})) AS t))), (SELECT unnest(range(0, {n + 1})) AS i)) WHERE rn <= k"""


def estimate_sql(n: int, m: int, p: SizeWeights, utility: str, players: str, mode: str, law=None, schedule=None, weight: dict | None = None) -> str:
    """mode: pooled, renormalize or zero. ``utility``: an aggregate over the members' numbers x."""
    star = {"pooled": "sum(s) / sum(c)", "renormalize": "sum(w * s / c) / sum(w)", "zero": "sum(w * s / c)"}[mode]
    cell = "0" if mode == "pooled" else "stratum"
    table_ = ", ".join(f"({k}, {float(v)!r}::DOUBLE)" for k, v in (weight or {0: 1.0}).items())
    return f"""WITH d AS ({draws_sql(n, m, law, schedule)}), pl AS ({players}), tot AS (SELECT sum(x) AS total FROM pl),
    u AS (SELECT t, CAST({utility} AS DOUBLE) AS u FROM d LEFT JOIN pl USING (i), tot GROUP BY t),
    cells AS (SELECT i, {cell} AS z, count(*) AS c, sum(u.u) AS s FROM d JOIN u USING (t) GROUP BY 1, 2), wt(z, w) AS (VALUES {table_}),
    stars AS (SELECT i, {star} AS star, count(*) AS filled FROM cells JOIN wt USING (z) GROUP BY i)
    SELECT CAST(pl.i AS INTEGER) AS player, round({p.c!r} * ({'coalesce(a.star, 0)' if mode == 'zero' else 'a.star'} - {'coalesce(b.star, 0)' if mode == 'zero' else 'b.star'}), 8) AS phi, coalesce(a.filled, 0) AS cells_filled FROM pl LEFT JOIN stars a ON a.i = pl.i LEFT JOIN stars b ON b.i = 0"""


VOTE_U = "CASE WHEN 2 * coalesce(sum(x), 0) >= any_value(total) THEN 1 ELSE 0 END"
AIR_U, AIR_P = "coalesce(max(x), 0)", f"SELECT player AS i, CAST(player AS DOUBLE) AS x FROM ({AIRPORT})"


def final(df: DataFrame) -> DataFrame:
    return rounded(df.select("player", "phi", "cells_filled"), "phi")


def airport_game(spark: SparkSession, sf: str, n: int = 200) -> games.Game:
    return games.largest("airport", games.numbers(workloads.airport_players(spark, sf, n).withColumn("weight", F.col("cost"))))


def airport1000(spark: SparkSession, sf: str, method: str) -> DataFrame:
    """All players of the workload, with as many draws a player as the game of 200."""
    game = airport_game(spark, sf, workloads.airport_size(spark, sf))
    return final(getattr(estimators, method)(spark, game, SizeWeights.shapley(game.n), max(4000, 20 * game.n), engine="blocks"))


for _x in ("pooled", "static_strat", "after_strat", "before_strat"):
    add(f"{_x.split('_')[0]}_airport1000", lambda s, d, x=_x: airport1000(s, d, x))


for _game, _n, _m, _make, _u, _pl in (("vote_nation", NATIONS, M, workloads.vote_nation, VOTE_U, VOTE_W), ("airport", 200, 4000, airport_game, AIR_U, AIR_P)):
    for _x in FAMILIES if _game == "vote_nation" else ("shapley",):
        _p = family(_n, *FAMILIES[_x])
        _w = dict(enumerate(_p.w, 1))
        _end = f"{_game}" if _x == "shapley" else f"{_x}_{_game}"
        add(f"pooled_{_end}", lambda s, d, g=_make, p=_p, m=_m: final(estimators.pooled(s, g(s, d), p, m)), estimate_sql(_n, _m, _p, _u, _pl, "pooled", _p.q))
        add(f"static_{_end}", lambda s, d, g=_make, p=_p, m=_m: final(estimators.static_strat(s, g(s, d), p, m)), estimate_sql(_n, _m, _p, _u, _pl, "zero", [1 / _n] * _n, weight=_w))
        add(f"after_{_end}", lambda s, d, g=_make, p=_p, m=_m: final(estimators.after_strat(s, g(s, d), p, m)), estimate_sql(_n, _m, _p, _u, _pl, "renormalize", _p.q, weight=_w))
        for _alloc, _empty in (("q", "renormalize"), ("p", "renormalize"), ("q", "zero")) if _x == "shapley" and _game == "vote_nation" else (("q", "renormalize"),):
            _st = equal_mass_bands(_p, band_count(_n, _m))
            _plan = estimators.schedule_of(_p, _st, allocate(_st, _p, _m, _alloc))
            _label = "before" + ("_alloc_p" if _alloc == "p" else "") + ("_zero" if _empty == "zero" else "")
            add(f"{_label}_{_end}", lambda s, d, g=_make, p=_p, m=_m, a=_alloc, e=_empty: final(estimators.before_strat(s, g(s, d), p, m, alloc=a, empty=e)), estimate_sql(_n, _m, _p, _u, _pl, _empty, schedule=_plan, weight=dict(enumerate(_st.omega(_p), 1))))
_p = SizeWeights.shapley(NATIONS)
add("static_q_vote_nation", lambda s, d: final(estimators.static_strat(s, workloads.vote_nation(s, d), _p, M, law="q")), estimate_sql(NATIONS, M, _p, VOTE_U, VOTE_W, "zero", _p.q, weight=dict(enumerate(_p.w, 1))))
add("draws_summary", lambda s, d: draws(s, NATIONS, M, _p.q).select("k", F.explode("members").alias("i")).groupBy("k", "i").agg(F.count(F.lit(1)).alias("c")), f"SELECT CAST(k AS INTEGER) AS k, CAST(i AS INTEGER) AS i, count(*) AS c FROM ({draws_sql(NATIONS, M, _p.q)}) GROUP BY 1, 2")


def cells_of(spark: SparkSession, sf: str) -> DataFrame:
    return estimators.accumulate(estimators.sampled(spark, workloads.vote_nation(spark, sf), _p, M))


add("coverage_after", lambda s, d: measures.coverage(cells_of(s, d), NATIONS, NATIONS).drop("run_id"), f"SELECT count(*) AS filled, CAST({26 * 25} AS BIGINT) AS total, count(*) < {26 * 25} AS affected FROM (SELECT DISTINCT k, i FROM ({draws_sql(NATIONS, M, _p.q)}))")
_CELLS = f"""WITH d AS ({draws_sql(NATIONS, M, _p.q)}), pl AS ({VOTE_W}), tot AS (SELECT sum(x) AS total FROM pl), u AS (SELECT t, CAST({VOTE_U} AS DOUBLE) AS u FROM d LEFT JOIN pl USING (i), tot GROUP BY t),
c AS (SELECT i, k, count(*) AS m, avg(u) AS mean, coalesce(var_samp(u), 0) AS v FROM d JOIN u USING (t) GROUP BY i, k), w AS (SELECT k, w FROM ({law_sql(NATIONS, *FAMILIES['shapley'])})),
s AS (SELECT i, sum(w * w * v / m) AS vs, sum(m) AS m, sum(w * v) / sum(w) AS inside, sum(w * mean * mean) / sum(w) AS e2, sum(w * mean) / sum(w) AS e1 FROM c JOIN w USING (k) GROUP BY i)"""
add("variances_vote_nation", lambda s, d: rounded(measures.variances(cells_of(s, d), dict(enumerate(_p.w, 1))).select("player", "var_strat", "var_pooled", "var_gap", "ratio_bound"), "var_strat", "var_pooled", "var_gap", "ratio_bound", digits=7),
    f"{_CELLS} SELECT CAST(i AS INTEGER) AS player, round(vs, 7) AS var_strat, round((inside + greatest(e2 - e1 * e1, 0)) / m, 7) AS var_pooled, round(greatest(e2 - e1 * e1, 0) / m, 7) AS var_gap, round(e2 / (e2 + greatest(e2 - e1 * e1, 0)), 7) AS ratio_bound FROM s")
add("optimal_bands_dp", lambda s, d: s.createDataFrame([(r, min(b), max(b)) for r, b in enumerate(optimal_bands([k * k for k in range(1, 26)], 5).bands, 1)], "stratum int, low int, high int"))

# ---------------------------------------------------------------- baselines


def phi_only(df: DataFrame) -> DataFrame:
    return rounded(df.select("player", "phi"), "phi")


add("perm_mc_vote", lambda s, d: phi_only(baselines.perm_mc(s, workloads.vote_nation(s, d), M)), f"""WITH pl AS ({VOTE_W}), tot AS (SELECT sum(x) AS total FROM pl), o AS (SELECT t, i, x, row_number() OVER (PARTITION BY t ORDER BY md5('42:0:' || t || ':' || i), i) AS rn FROM pl, (SELECT unnest(range(1, {M // NATIONS + 1})) AS t)),
r AS (SELECT t, i, x, sum(x) OVER (PARTITION BY t ORDER BY rn) AS upto FROM o) SELECT CAST(i AS INTEGER) AS player, round(avg(CAST(CASE WHEN 2 * upto >= total AND 2 * (upto - x) < total THEN 1 ELSE 0 END AS DOUBLE)), 8) AS phi FROM r, tot GROUP BY i""")
add("perm_mc_beta22_vote", lambda s, d: phi_only(baselines.perm_mc(s, workloads.vote_nation(s, d), M, family(NATIONS, "beta", 2, 2))))
add("complement_mc_vote", lambda s, d: phi_only(baselines.complement_mc(s, workloads.vote_nation(s, d), M)), f"""WITH d AS (SELECT t, len(list_filter({_listed([1 / NATIONS] * NATIONS)}, lambda c: c <= x)) + 1 AS k FROM (SELECT t, CAST('0x' || substr(md5('42:0:k:' || t), 1, 13) AS BIGINT) / 4503599627370496.0::DOUBLE AS x FROM (SELECT unnest(range(1, {M // 2 + 1})) AS t))),
pl AS ({VOTE_W}), tot AS (SELECT sum(x) AS total FROM pl), o AS (SELECT t, k, i, x, row_number() OVER (PARTITION BY t ORDER BY md5('42:0:' || t || ':' || i), i) AS rn FROM d, pl),
g AS (SELECT t, CAST(2 * coalesce(sum(x) FILTER (rn <= k), 0) >= any_value(total) AS INTEGER) - CAST(2 * coalesce(sum(x) FILTER (rn > k), 0) >= any_value(total) AS INTEGER) AS gap FROM o, tot GROUP BY t),
z AS (SELECT i, CASE WHEN rn <= k THEN k ELSE {NATIONS} - k END AS size, avg(CAST(CASE WHEN rn <= k THEN gap ELSE -gap END AS DOUBLE)) AS mean FROM o JOIN g USING (t) GROUP BY 1, 2) SELECT CAST(i AS INTEGER) AS player, round(sum(mean) / {NATIONS}, 8) AS phi FROM z GROUP BY i""")
add("direct_mc_vote", lambda s, d: phi_only(baselines.direct_mc(s, workloads.vote_nation(s, d), _p, M)))
add("kernel_ls_vote", lambda s, d: phi_only(baselines.kernel_ls(s, workloads.vote_nation(s, d), M)))
add("paired_kernel_ls_vote", lambda s, d: phi_only(baselines.kernel_ls(s, workloads.vote_nation(s, d), M, paired=True)))

# ---------------------------------------------------------------- measures


def airport_runs(spark: SparkSession, sf: str, method: str, m: int = 2000, runs: int = 20, full: bool = False) -> DataFrame:
    """Estimates of the airport game, ``runs`` at once: its first 25 parts, or (``full``) the workload's players."""
    game = airport_game(spark, sf, min(1000 if full else 25, workloads.airport_size(spark, sf)))
    return getattr(estimators, method)(spark, game, SizeWeights.shapley(game.n), m, runs=runs, engine="blocks")


def airport_truth(spark: SparkSession, sf: str, full: bool = False) -> DataFrame:
    n = min(1000 if full else 25, workloads.airport_size(spark, sf))
    return exact.airport_values(workloads.airport_players(spark, sf, n), SizeWeights.shapley(n))


def rmse_ci_runs(spark: SparkSession, sf: str, full: bool = False) -> DataFrame:
    """The methods' RMSE over 20 runs with its 95 % interval, in the shape of the published table."""
    out = None
    for method in ("pooled", "static_strat", "after_strat", "before_strat"):
        one = measures.rmse_ci(airport_runs(spark, sf, method, full=full), airport_truth(spark, sf, full)).select(F.lit(method).alias("method"), "*")
        out = one if out is None else out.unionByName(one)
    return out


def error_slope(spark: SparkSession, sf: str, full: bool = False) -> DataFrame:
    curve = None
    for m in (250, 1000, 4000):
        one = measures.rmse(airport_runs(spark, sf, "pooled", m, 5, full), airport_truth(spark, sf, full)).select(F.lit(float(m)).alias("m"), "rmse")
        curve = one if curve is None else curve.unionByName(one)
    return measures.error_slope(curve)


for _end, _full in (("", False), ("_airport1000", True)):
    add(f"rmse_ci_runs{_end}", lambda s, d, full=_full: rmse_ci_runs(s, d, full))
    add(f"bias_runs{_end}", lambda s, d, full=_full: measures.bias(airport_runs(s, d, "after_strat", full=full), airport_truth(s, d, full)))
    add(f"error_slope{_end}", lambda s, d, full=_full: error_slope(s, d, full))
add("required_samples", lambda s, d: rounded(s.createDataFrame([(k, float(measures.required_samples(k, 0.1, 0.05, 1.0, 51))) for k in ("normal", "chebyshev", "hoeffding")], "bound string, m double"), "m", digits=4),
    "SELECT 'chebyshev' AS bound, 8000.0::DOUBLE AS m UNION ALL SELECT 'hoeffding', round(2 * 51 / 0.01::DOUBLE * ln(4 * 51 / 0.05), 4) UNION ALL SELECT 'normal', round(pow(2 * 1.959963984540054::DOUBLE / 0.1, 2), 4)")
add("method_catalog", lambda s, d: measures.method_catalog(s))
add("two_half_demo", lambda s, d: measures.two_half_demo(s))
add("expected_empty", lambda s, d: rounded(s.createDataFrame([(m, measures.expected_empty(_p, m)) for m in (25, 250, 2500)], "m long, empty double"), "empty"), f"SELECT m, round(sum(pow(1 - q * k / {NATIONS + 1}, m)), 8) AS empty FROM ({law_sql(NATIONS, *FAMILIES['shapley'])}), (SELECT CAST(unnest([25, 250, 2500]) AS BIGINT) AS m) GROUP BY m")

# ---------------------------------------------------------------- operators around the methods

add("op_grouping_sets", lambda s, d: table(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n")), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
add("op_rollup", lambda s, d: table(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n")), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
add("op_rank_family", lambda s, d: table(s, d, "customer").select("c_custkey", *[f().over(Window.partitionBy("c_nationkey").orderBy("c_mktsegment")).cast("long").alias(a) for f, a in ((F.rank, "r"), (F.dense_rank, "dr"))], F.row_number().over(Window.partitionBy("c_nationkey").orderBy("c_mktsegment", "c_custkey")).cast("long").alias("rn")),
    "SELECT c_custkey, rank() OVER w AS r, dense_rank() OVER w AS dr, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment, c_custkey) AS rn FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_mktsegment)")
add("op_topk_per_group", lambda s, d: table(s, d, "part").withColumn("rn", F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey"))).where("rn <= 3").select("p_brand", "p_partkey"), "SELECT p_brand, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) <= 3")
add("op_join_anti", lambda s, d: table(s, d, "customer").join(table(s, d, "orders").where("o_orderpriority = '1-URGENT'"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT')")
add("op_join_range", lambda s, d: table(s, d, "part").join(F.broadcast(s.createDataFrame([(1, 1, 10), (2, 11, 30), (3, 31, 50)], "band int, low int, high int")), F.expr("p_size BETWEEN low AND high")).groupBy("band").agg(F.count(F.lit(1)).alias("n")), "SELECT CAST(CASE WHEN p_size <= 10 THEN 1 WHEN p_size <= 30 THEN 2 ELSE 3 END AS INTEGER) AS band, count(*) AS n FROM part GROUP BY 1")
add("op_pivot", lambda s, d: table(s, d, "orders").groupBy("o_orderstatus").pivot("o_orderpriority", ["1-URGENT", "2-HIGH"]).agg(F.count(F.lit(1))).select("o_orderstatus", F.coalesce("1-URGENT", F.lit(0)).alias("urgent"), F.coalesce("2-HIGH", F.lit(0)).alias("high")), "SELECT o_orderstatus, count(*) FILTER (o_orderpriority = '1-URGENT') AS urgent, count(*) FILTER (o_orderpriority = '2-HIGH') AS high FROM orders GROUP BY 1")
add("op_json", lambda s, d: table(s, d, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count(F.lit(1)).alias("n")), "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
