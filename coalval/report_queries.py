"""Queries of attribution, axioms, ledgers and coverage, of streams, and of the operators, sources and functions around the
methods, each with SQL that gives the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from coalval import baselines, estimators, exact, experiments, functions, games, measures, streaming, workloads
from coalval.registry import AIRPORT, FAMILIES, NATIONS, REGION, SEGMENT, SQL, VOTE_U, VOTE_W, M, _listed, add, airport_game, cells_of, draws_sql, exact_sql, final, law_sql, phi_only, reach_sql, rounded, segment_reach
from coalval.sampling import draws
from coalval.strata import Stratification, allocate, band_count, equal_mass_bands, optimal_bands
from coalval.weights import SizeWeights, family
from coalval.workloads import table

_P = SizeWeights.shapley(NATIONS)

# ---------------------------------------------------------------- axioms, bands

COUNCIL = (2.0, 1.0, 1.0, 0.0)


def council(spark: SparkSession) -> DataFrame:
    """(mask, u) of a vote with two equal members and one without weight."""
    every = spark.range(16).selectExpr("0 AS run_id", "id AS t", "filter(sequence(1, 4), i -> (id & shiftleft(1L, i - 1)) <> 0) AS members")
    return games.quorum("council", list(COUNCIL)).evaluate(every).select(F.col("t").alias("mask"), "u")


def council_values(spark: SparkSession) -> DataFrame:
    return exact.exact_by_subsets(council(spark), SizeWeights.shapley(4))


def order_vote(spark: SparkSession, sf: str) -> DataFrame:
    """(mask, u) of a vote of the five regions by their customers' orders; the sixth player has the orders of no known region."""
    rows = table(spark, sf, "orders").select("o_custkey").join(table(spark, sf, "customer").select("c_custkey", "c_nationkey"), F.expr("o_custkey = c_custkey"), "left")
    rows = rows.join(F.broadcast(table(spark, sf, "nation").select("n_nationkey", "n_regionkey")), F.expr("c_nationkey = n_nationkey"), "left")
    own = rows.groupBy(F.coalesce(F.col("n_regionkey") + 1, F.lit(6)).alias("player")).agg(F.count(F.lit(1)).alias("weight"))
    seats = spark.range(1, 7).withColumnRenamed("id", "player").join(own, "player", "left")
    every = spark.range(64).selectExpr("0 AS run_id", "id AS t", "filter(sequence(1, 6), i -> (id & shiftleft(1L, i - 1)) <> 0) AS members")
    return games.quorum("order_vote", games.numbers(seats)).evaluate(every).select(F.col("t").alias("mask"), "u")


_VOTE6 = """SELECT mask, CASE WHEN 2 * sum(CASE WHEN (mask & (1 << (i - 1))) <> 0 THEN x ELSE 0 END) >= sum(x) THEN 1.0::DOUBLE ELSE 0 END AS u FROM (SELECT CAST(unnest(range(0, 64)) AS BIGINT) AS mask),
(SELECT CAST(i AS INTEGER) AS i, count(o) AS x FROM range(1, 7) t(i) LEFT JOIN (SELECT coalesce(n_regionkey + 1, 6) AS o FROM orders LEFT JOIN customer ON o_custkey = c_custkey LEFT JOIN nation ON c_nationkey = n_nationkey) ON o = i GROUP BY i) GROUP BY mask"""
_CV = f"phi6 AS ({exact_sql(_VOTE6, 6, FAMILIES['shapley'])})"


def axiom_of(spark: SparkSession, sf: str, check) -> DataFrame:
    worth = order_vote(spark, sf)
    return rounded(check(worth, 6, exact.exact_by_subsets(worth, SizeWeights.shapley(6))), "residual")


add("axiom_symmetry", lambda s, d: axiom_of(s, d, exact.check_symmetry), f"""WITH {_CV}, v AS ({_VOTE6}), g AS (SELECT i, j, max(abs(a.u - b.u)) AS gap FROM range(1, 7) x(i), range(1, 7) y(j), v s, v a, v b
WHERE i < j AND (s.mask & ((1 << (i - 1)) | (1 << (j - 1)))) = 0 AND a.mask = (s.mask | (1 << (i - 1))) AND b.mask = (s.mask | (1 << (j - 1))) GROUP BY i, j)
SELECT CAST(i AS INTEGER) AS i, CAST(j AS INTEGER) AS j, round(p.phi - q.phi, 8) + 0.0 AS residual FROM g JOIN phi6 p ON p.player = i JOIN phi6 q ON q.player = j WHERE gap = 0""")
add("axiom_dummy", lambda s, d: axiom_of(s, d, exact.check_dummy), f"""WITH {_CV}, v AS ({_VOTE6}), g AS (SELECT i, min(b.u - a.u) AS low, max(b.u - a.u) AS high FROM range(1, 7) x(i), v a, v b WHERE (a.mask & (1 << (i - 1))) = 0 AND b.mask = (a.mask | (1 << (i - 1))) GROUP BY i)
SELECT CAST(i AS INTEGER) AS player, low AS alone, round(phi - low, 8) + 0.0 AS residual FROM g JOIN phi6 ON player = i WHERE low = high""")
_DATES = reach_sql(REGION, 5)
_SQUARE = f"SELECT mask, u * u AS u FROM ({_DATES})"
_SUM = f"SELECT mask, u + u * u AS u FROM ({_DATES})"


def additivity(spark: SparkSession, sf: str, f: tuple) -> DataFrame:
    """The regions' order dates and their square as two games."""
    worth = games.held(games.coverage_table(workloads.region_reach(spark, sf), 5))  # 32 rows
    square = worth.select("mask", (F.col("u") * F.col("u")).alias("u"))
    return rounded(exact.check_additivity(worth, square, family(5, *f)), "residual", digits=6)


for _x in ("shapley", "equal", "beta22"):
    _a, _b, _c = (exact_sql(t, 5, FAMILIES[_x]) for t in (_DATES, _SQUARE, _SUM))
    add(f"axiom_additivity_{_x}", lambda s, d, f=FAMILIES[_x]: additivity(s, d, f), f"SELECT c.player, round(c.phi - a.phi - b.phi, 6) + 0.0 AS residual FROM ({_c}) c JOIN ({_a}) a USING (player) JOIN ({_b}) b USING (player)")

BANDS = Stratification(((1, 2), (3, 4), (5,)))
add("exact_segment_bands", lambda s, d: rounded(exact.exact_bands(games.coverage_table(segment_reach(s, d), 5), SizeWeights.shapley(5), BANDS), "star"), f"""WITH v AS ({reach_sql(SEGMENT, 5)}), m AS (SELECT (mask << 1) | z AS m, u FROM v, (SELECT unnest([0, 1]) AS z)),
s AS (SELECT i AS player, bit_count(m) AS k, avg(u) AS star FROM m, (SELECT unnest(range(0, 6)) AS i) WHERE (m & (1 << i)) <> 0 AND bit_count(m) <= 5 GROUP BY 1, 2), w AS (SELECT k, w FROM ({law_sql(5, *FAMILIES['shapley'])}))
SELECT CAST(player AS INTEGER) AS player, CAST((k + 1) // 2 AS INTEGER) AS stratum, round(sum(w * star) / sum(w), 8) AS star FROM s JOIN w USING (k) GROUP BY 1, 2""")

# ---------------------------------------------------------------- bands and allocation, derived anew in SQL


class Counted(str):
    """A number that SQL counts, for formulas that add to it."""

    def __add__(self, x):
        return Counted(f"({self} + {x})")

    def __sub__(self, x):
        return Counted(f"({self} - {x})")


def bands_sql(n: int | Counted, f: tuple, bands: int | str, m: int) -> str:
    """(stratum, low, high, omega, draws): greedy bands of equal mass and their draws by largest remainders of q."""
    return f"""WITH RECURSIVE law AS ({law_sql(n, *f)}), g AS (SELECT k, 1 AS band, p AS mass, p >= 1.0::DOUBLE / {bands} - 1e-12 AS closed FROM law WHERE k = 1
    UNION ALL SELECT law.k, g.band + g.closed::INT, CASE WHEN g.closed THEN 0 ELSE g.mass END + law.p, CASE WHEN g.closed THEN 0 ELSE g.mass END + law.p >= 1.0::DOUBLE / {bands} - 1e-12 FROM g JOIN law ON law.k = g.k + 1),
    b AS (SELECT least(band, {bands}) AS band, min(g.k) AS low, max(g.k) AS high, sum(q) AS q, sum(w) AS omega FROM g JOIN law ON law.k = g.k GROUP BY 1),
    e AS (SELECT *, {m} * q / sum(q) OVER () AS exact FROM b), r AS (SELECT *, floor(exact + 1e-9) AS base, row_number() OVER (ORDER BY floor(exact + 1e-9) - exact, band) AS rn FROM e)
    SELECT CAST(band AS INTEGER) AS stratum, CAST(low AS INTEGER) AS low, CAST(high AS INTEGER) AS high, omega, CAST(base + (rn <= {m} - sum(base) OVER ())::INT AS BIGINT) AS draws FROM r"""


def band_rows(spark: SparkSession, n: int, f: tuple, bands: int, m: int) -> DataFrame:
    p = family(n, *f)
    st = equal_mass_bands(p, bands)
    return spark.createDataFrame([(r, min(b), max(b), o, c) for r, (b, o, c) in enumerate(zip(st.bands, st.omega(p), allocate(st, p, m), strict=True), 1)], "stratum int, low int, high int, omega double, draws long")


def voters(spark: SparkSession, sf: str, column: str, most: int) -> int:
    """Players of a vote by orders: the nations with orders, or the customers with most orders, at most so many."""
    rows = table(spark, sf, "orders").select("o_custkey").join(table(spark, sf, "customer").select("c_custkey", "c_nationkey"), F.expr("o_custkey = c_custkey"))
    return min(most, rows.select(column).distinct().count())


def _voters(column: str, most: int) -> Counted:
    return Counted(f"(SELECT least({most}, count(DISTINCT {column})) FROM orders JOIN customer ON o_custkey = c_custkey)")


def band_schedule(spark: SparkSession, sf: str, column: str, most: int, f: tuple, m: int, bands: int | None = None) -> DataFrame:
    n = voters(spark, sf, column, most)
    return band_rows(spark, n, f, min(n, bands or band_count(n, m)), m)


add("before_band_schedule", lambda s, d: band_schedule(s, d, "c_nationkey", NATIONS, FAMILIES["shapley"], M, 6).drop("omega"), f"SELECT stratum, low, high, draws FROM ({bands_sql(_voters('c_nationkey', NATIONS), FAMILIES['shapley'], 6, M)})")
_N100 = _voters("c_custkey", 100)
for _x in ("shapley", "equal", "beta22"):
    add(f"band_schedule_n100_{_x}", lambda s, d, f=FAMILIES[_x]: rounded(band_schedule(s, d, "c_custkey", 100, f, 20_000), "omega"), f"SELECT stratum, low, high, round(omega, 8) AS omega, draws FROM ({bands_sql(_N100, FAMILIES[_x], f'greatest(1, CAST(floor(20000 / (2 * {_N100} * ln({_N100}))) AS INTEGER))', 20_000)})")


def optimal_sql(n: int, bands: int) -> str:
    """Least squares of k^2 in contiguous bands: one stage of the programme after another."""
    cost = "(SELECT i, j, sum(CAST(x AS DOUBLE) * x) - sum(x) * CAST(sum(x) AS DOUBLE) / count(*) AS c FROM (SELECT a.k AS i, b.k AS j, c.k * c.k AS x FROM k a, k b, k c WHERE a.k <= c.k AND c.k <= b.k) GROUP BY i, j)"
    out = f"WITH k AS (SELECT unnest(range(1, {n + 1})) AS k), cost AS {cost}, b1 AS (SELECT j, c AS v, [j] AS cuts FROM cost WHERE i = 1)"
    for g in range(2, bands + 1):
        out += f", b{g} AS (SELECT cost.j, min(b.v + c) AS v, list_append(arg_min(b.cuts, b.v + c), cost.j) AS cuts FROM b{g - 1} b JOIN cost ON cost.i = b.j + 1 GROUP BY cost.j)"
    return f"{out} SELECT CAST(r AS INTEGER) AS stratum, CAST(CASE WHEN r = 1 THEN 1 ELSE cuts[r - 1] + 1 END AS INTEGER) AS low, CAST(cuts[r] AS INTEGER) AS high FROM b{bands}, range(1, {bands + 1}) t(r) WHERE j = {n}"


SQL["optimal_bands_dp"] = optimal_sql(25, 5)

# ---------------------------------------------------------------- attribution of query answers


def reach_estimate_sql(n: int, m: int, p: SizeWeights, reach: str, mode: str, law=None, schedule=None, weight=None) -> str:
    star = {"pooled": "sum(s) / sum(c)", "renormalize": "sum(w * s / c) / sum(w)"}[mode]
    table_ = ", ".join(f"({k}, {float(v)!r}::DOUBLE)" for k, v in (weight or {0: 1.0}).items())
    return f"""WITH d AS ({draws_sql(n, m, law, schedule)}), re AS (SELECT DISTINCT player, item FROM ({reach})), g AS (SELECT DISTINCT t FROM d),
    u AS (SELECT g.t, CAST(coalesce(c, 0) AS DOUBLE) AS u FROM g LEFT JOIN (SELECT t, count(DISTINCT item) AS c FROM d JOIN re ON re.player = d.i GROUP BY t) x ON x.t = g.t),
    cells AS (SELECT i, {'0' if mode == 'pooled' else 'stratum'} AS z, count(*) AS c, sum(u.u) AS s FROM d JOIN u USING (t) GROUP BY 1, 2), wt(z, w) AS (VALUES {table_}),
    stars AS (SELECT i, {star} AS star, count(*) AS filled FROM cells JOIN wt USING (z) GROUP BY i)
    SELECT CAST(pl.i AS INTEGER) AS player, round({p.c!r} * (a.star - b.star), 6) AS phi, coalesce(a.filled, 0) AS cells_filled FROM (SELECT unnest(range(1, {n + 1})) AS i) pl LEFT JOIN stars a ON a.i = pl.i LEFT JOIN stars b ON b.i = 0"""


def brand_reach(spark: SparkSession, sf: str) -> DataFrame:
    """(player, item): orders that each brand reaches, a row for each lineitem; brands are numbered by name (25 of them, as in part)."""
    part = table(spark, sf, "part").select("p_partkey", "p_brand")
    names = [r["p_brand"] for r in part.select("p_brand").distinct().orderBy("p_brand").limit(25).collect()]
    code = F.array_position(F.array(*[F.lit(x) for x in names]), F.col("p_brand")).cast("int").alias("player")
    return part.where(F.col("p_brand").isin(names)).select("p_partkey", code).join(table(spark, sf, "lineitem").select("l_partkey", F.col("l_orderkey").alias("item")), F.col("p_partkey") == F.col("l_partkey")).select("player", "item")


_BRAND = "SELECT b.player, l_orderkey AS item FROM (SELECT p_brand, row_number() OVER (ORDER BY p_brand) AS player FROM (SELECT DISTINCT p_brand FROM part)) b JOIN part USING (p_brand) JOIN lineitem ON l_partkey = p_partkey WHERE player <= 25"
_MB = 300


def brand_game(spark: SparkSession, sf: str) -> games.Game:
    return games.coverage_by_mask("brand_reach", 25, brand_reach(spark, sf))


def six(df: DataFrame) -> DataFrame:
    return rounded(df.select("player", "phi", "cells_filled"), "phi", digits=6)


_st = equal_mass_bands(_P, 3)
add("pooled_brand_reach", lambda s, d: six(estimators.pooled(s, brand_game(s, d), _P, _MB)), reach_estimate_sql(25, _MB, _P, _BRAND, "pooled", _P.q))
add("after_brand_reach", lambda s, d: six(estimators.after_strat(s, brand_game(s, d), _P, _MB)), reach_estimate_sql(25, _MB, _P, _BRAND, "renormalize", _P.q, weight=dict(enumerate(_P.w, 1))))
add("before_brand_reach", lambda s, d: six(estimators.before_strat(s, brand_game(s, d), _P, _MB, bands=3)), reach_estimate_sql(25, _MB, _P, _BRAND, "renormalize", schedule=estimators.schedule_of(_P, _st, allocate(_st, _P, _MB)), weight=dict(enumerate(_st.omega(_P), 1))))


def supplier_reach(spark: SparkSession, sf: str) -> tuple[int, DataFrame]:
    """Suppliers, in the order of their keys, and the parts that each delivers, a row for each lineitem."""
    own = table(spark, sf, "supplier").select("s_suppkey").withColumn("player", F.row_number().over(Window.orderBy("s_suppkey")))
    rows = table(spark, sf, "lineitem").select("l_suppkey", F.col("l_partkey").alias("item"))
    return own.count(), own.join(rows, F.col("s_suppkey") == F.col("l_suppkey")).select("player", "item")


def attrib_supplier(spark: SparkSession, sf: str) -> DataFrame:
    """After-stratified values of all suppliers, two draws a supplier; without SQL, since their number varies."""
    n, reach = supplier_reach(spark, sf)
    return six(estimators.after_strat(spark, games.coverage_in_words("supplier_reach", n, reach), SizeWeights.shapley(n), 2 * n, engine="sizes"))


add("attrib_supplier_reach", attrib_supplier)


def region_totals(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "orders").select("o_custkey", "o_totalprice").join(table(spark, sf, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    rows = rows.join(F.broadcast(table(spark, sf, "nation").select("n_nationkey", "n_regionkey")), F.col("c_nationkey") == F.col("n_nationkey"))
    return rows.groupBy((F.col("n_regionkey") + 1).cast("int").alias("player")).agg(F.min("o_totalprice").alias("low"), F.max("o_totalprice").alias("high"))


def region_range(spark: SparkSession, sf: str) -> DataFrame:
    """Exact values of the range of order totals that a coalition of regions has; a region without orders adds nothing."""
    by = {r["player"]: r for r in region_totals(spark, sf).collect()}  # at most five rows
    some = sorted(by)
    game = games.spread("region_range", [by[i]["low"] for i in some], [by[i]["high"] for i in some])
    every = spark.range(1 << len(some)).selectExpr("0 AS run_id", "id AS t", f"filter(sequence(1, {len(some)}), i -> (id & shiftleft(1L, i - 1)) <> 0) AS members")
    return rounded(exact.exact_by_subsets(game.evaluate(every).select(F.col("t").alias("mask"), "u"), SizeWeights.shapley(len(some))), "phi", digits=4)


_RT = "SELECT n_regionkey + 1 AS player, min(o_totalprice) AS low, max(o_totalprice) AS high FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1"
add("attrib_region_range", region_range, exact_sql(f"SELECT mask, coalesce(max(high) - min(low), 0) AS u FROM (SELECT CAST(unnest(range(0, 32)) AS BIGINT) AS mask) LEFT JOIN ({_RT}) ON (mask & (CAST(1 AS BIGINT) << (player - 1))) <> 0 GROUP BY mask", 5, FAMILIES["shapley"]).replace(", 8) AS phi", ", 4) AS phi"))

# ---------------------------------------------------------------- baselines and measures with SQL

SQL["perm_mc_beta22_vote"] = SQL["perm_mc_vote"].replace("round(avg(CAST(CASE", f"round(avg({NATIONS} * pp.p * CAST(CASE").replace("FROM r, tot GROUP BY i", f"FROM r JOIN (SELECT k, p FROM ({law_sql(NATIONS, *FAMILIES['beta22'])})) pp ON pp.k = r.rn, tot GROUP BY i").replace("r AS (SELECT t, i, x, sum", "r AS (SELECT t, i, x, rn, sum")
_EACH = M // (2 * NATIONS)
SQL["direct_mc_vote"] = f"""WITH pl AS ({VOTE_W}), tot AS (SELECT sum(x) AS total FROM pl), g AS (SELECT t, i AS player, x AS own, len(list_filter({_listed(list(_P.p))}, lambda c: c <= v)) + 1 AS k FROM (SELECT t, i, x, CAST('0x' || substr(md5('42:0:k:' || t || ':' || i), 1, 13) AS BIGINT) / 4503599627370496.0::DOUBLE AS v FROM pl, (SELECT unnest(range(1, {_EACH + 1})) AS t))),
o AS (SELECT t, player, own, k, pl.x, row_number() OVER (PARTITION BY t, player ORDER BY md5('42:0:' || t || ':' || player || ':' || pl.i), pl.i) AS rn FROM g JOIN pl ON pl.i <> player),
s AS (SELECT t, player, own, coalesce(sum(x) FILTER (rn < k), 0) AS w FROM o GROUP BY ALL)
SELECT CAST(player AS INTEGER) AS player, round(sum(CAST(CASE WHEN 2 * (w + own) >= total AND 2 * w < total THEN 1 ELSE 0 END AS DOUBLE)) / {_EACH}, 8) AS phi FROM s, tot GROUP BY player"""


def kernel_sql(paired: bool) -> str:
    raw = [1 / (k * (NATIONS - k)) for k in range(1, NATIONS)]
    count = M // 2 if paired else M
    member = "SELECT t, 0 AS half, i, x FROM o WHERE rn <= k" + (" UNION ALL SELECT t, 1, i, x FROM o WHERE rn > k" if paired else "")
    return f"""WITH pl AS ({VOTE_W}), tot AS (SELECT sum(x) AS total FROM pl), d AS (SELECT t, len(list_filter({_listed([x / sum(raw) for x in raw])}, lambda c: c <= x)) + 1 AS k FROM (SELECT t, CAST('0x' || substr(md5('42:0:k:' || t), 1, 13) AS BIGINT) / 4503599627370496.0::DOUBLE AS x FROM (SELECT unnest(range(1, {count + 1})) AS t))),
o AS (SELECT t, k, i, x, row_number() OVER (PARTITION BY t ORDER BY md5('42:0:' || t || ':' || i), i) AS rn FROM d, pl), m AS ({member}), u AS (SELECT t, half, CAST(CASE WHEN 2 * sum(x) >= any_value(total) THEN 1 ELSE 0 END AS DOUBLE) AS u FROM m, tot GROUP BY t, half),
j AS (SELECT t, half, i AS j FROM m UNION ALL SELECT t, half, 0 FROM u)
SELECT CAST(m.i AS INTEGER) AS i, CAST(j.j AS INTEGER) AS j, round(count(*) / {float(count * (2 if paired else 1))}, 8) AS a, round(sum(u.u) / {float(count * (2 if paired else 1))}, 8) AS b FROM m JOIN j USING (t, half) JOIN u USING (t, half) GROUP BY 1, 2"""


for _name, _pair in (("kernel_moments_vote", False), ("paired_kernel_moments_vote", True)):
    add(_name, lambda s, d, q=_pair: rounded(baselines.kernel_moments(s, workloads.vote_nation(s, d), M, q).drop("run_id"), "a", "b"), kernel_sql(_pair))
add("two_half_demo", lambda s, d: rounded(measures.two_half_demo(s), "pooled", "halves", "ratio"), """WITH r AS (SELECT id // 100 AS run, id % 100 AS t FROM (SELECT unnest(range(0, 40000)) AS id)), x AS (SELECT run, t, CAST('0x' || substr(md5('42:' || run || ':' || t), 1, 13) AS BIGINT) / 4503599627370496.0::DOUBLE AS u FROM r),
e AS (SELECT run, avg(2 * u) AS a, avg(u + t % 2) AS b FROM x GROUP BY run) SELECT round(var_samp(a), 8) AS pooled, round(var_samp(b), 8) AS halves, round(var_samp(a) / var_samp(b), 8) AS ratio FROM e""")
SQL["method_catalog"] = "SELECT * FROM (VALUES ('pooled', '1', '1', 'n', 'n/eps^2 ln(n/delta)'), ('static_strat', 'n', 'n^2 ln n', 'n^2', NULL), ('after_strat', '<= n', '1', 'n^2', 'n/eps^2 ln(n/delta)'), ('before_strat', 'L', 'L^2 ln L', 'L n', 'n/eps^2 ln(n/delta)')) t(method, strata, draws_to_cover, space, draws_for_error)"


def plan_of(m: int, bands: int | None = None) -> list:
    st = equal_mass_bands(_P, bands or band_count(NATIONS, m))
    return estimators.schedule_of(_P, st, allocate(st, _P, m))


def banded_cells(spark: SparkSession, sf: str) -> DataFrame:
    return estimators.accumulate(workloads.vote_nation(spark, sf).evaluate(draws(spark, NATIONS, M, None, plan_of(M))))


_LB = len(plan_of(M))
add("coverage_static", lambda s, d: measures.coverage(estimators.accumulate(estimators.sampled(s, workloads.vote_nation(s, d), _P, 300, law=[1 / NATIONS] * NATIONS)), NATIONS, NATIONS).drop("run_id"), f"SELECT count(*) AS filled, CAST({26 * 25} AS BIGINT) AS total, count(*) < {26 * 25} AS affected FROM (SELECT DISTINCT k, i FROM ({draws_sql(NATIONS, 300, [1 / NATIONS] * NATIONS)}))")
add("coverage_before", lambda s, d: measures.coverage(banded_cells(s, d), NATIONS, _LB).drop("run_id"), f"SELECT count(*) AS filled, CAST({26 * _LB} AS BIGINT) AS total, count(*) < {26 * _LB} AS affected FROM (SELECT DISTINCT stratum, i FROM ({draws_sql(NATIONS, M, None, plan_of(M))}))")
add("empty_cells_after", lambda s, d: measures.empty_cells(estimators.accumulate(estimators.sampled(s, workloads.vote_nation(s, d), _P, 300)), NATIONS, NATIONS).select("player", F.col("stratum").cast("int").alias("stratum")), f"SELECT CAST(i AS INTEGER) AS player, CAST(k AS INTEGER) AS stratum FROM (SELECT unnest(range(0, 26)) AS i), (SELECT unnest(range(1, 26)) AS k) WHERE (i, k) NOT IN (SELECT DISTINCT (i, k) FROM ({draws_sql(NATIONS, 300, _P.q)}))")
_members = "SELECT t, list(i ORDER BY i) FILTER (i > 0) AS mem FROM ({}) GROUP BY t"
for _name, _law, _plan in (("after", _P.q, None), ("static", [1 / NATIONS] * NATIONS, None), ("before", None, plan_of(M))):
    add(f"ledger_{_name}", lambda s, d, w=_law, x=_plan: measures.ledger(draws(s, NATIONS, M, w, x)).drop("run_id"), f"SELECT CAST(count(*) AS BIGINT) AS draws, CAST(count(*) AS BIGINT) AS evaluations, count(DISTINCT coalesce(mem, [])) AS distinct_coalitions, CAST(count(*) - count(DISTINCT coalesce(mem, [])) AS BIGINT) AS memo_hits FROM ({_members.format(draws_sql(NATIONS, M, _law, _plan))})")
_om = ", ".join(f"({r}, {o!r}::DOUBLE)" for r, o in enumerate(equal_mass_bands(_P, band_count(NATIONS, M)).omega(_P), 1))
add("variances_bands_vote", lambda s, d: rounded(measures.variances(banded_cells(s, d), dict(enumerate(equal_mass_bands(_P, band_count(NATIONS, M)).omega(_P), 1))).select("player", "var_strat", "var_pooled", "var_gap", "ratio_bound"), "var_strat", "var_pooled", "var_gap", "ratio_bound", digits=7),
    f"""WITH d AS ({draws_sql(NATIONS, M, None, plan_of(M))}), pl AS ({VOTE_W}), tot AS (SELECT sum(x) AS total FROM pl), u AS (SELECT t, CAST({VOTE_U} AS DOUBLE) AS u FROM d LEFT JOIN pl USING (i), tot GROUP BY t), w(z, w) AS (VALUES {_om}),
c AS (SELECT i, stratum AS z, count(*) AS m, avg(u) AS mean, coalesce(var_samp(u), 0) AS v FROM d JOIN u USING (t) GROUP BY 1, 2),
s AS (SELECT i, sum(w * w * v / m) AS vs, sum(m) AS m, sum(w * v) / sum(w) AS inside, sum(w * mean * mean) / sum(w) AS e2, sum(w * mean) / sum(w) AS e1 FROM c JOIN w USING (z) GROUP BY i)
SELECT CAST(i AS INTEGER) AS player, round(vs, 7) AS var_strat, round((inside + greatest(e2 - e1 * e1, 0)) / m, 7) AS var_pooled, round(greatest(e2 - e1 * e1, 0) / m, 7) AS var_gap, round(e2 / (e2 + greatest(e2 - e1 * e1, 0)), 7) AS ratio_bound FROM s""")  # fmt: skip


def before_neyman(spark: SparkSession, sf: str) -> DataFrame:
    """Bands as usual, draws by weight times a pilot's spread."""
    game, st = workloads.vote_nation(spark, sf), equal_mass_bands(_P, band_count(NATIONS, M))
    return final(estimators.before_strat(spark, game, _P, M, strata=st, alloc="neyman", spread=experiments.pilot_spread(spark, game, _P, st, 500)))


def before_optimal(spark: SparkSession, sf: str) -> DataFrame:
    """The airport's optimal bands by its known size means: of the largest of k ranks, k (n + 1) / (k + 1)."""
    return final(estimators.before_strat(spark, airport_game(spark, sf, 25), _P, M, strata=optimal_bands([k * 26 / (k + 1) for k in range(1, 26)], 5, _P.w)))


add("before_neyman", before_neyman)
add("before_optimal_bands", before_optimal)
add("airport_beta22", lambda s, d: rounded(exact.airport_values(workloads.airport_players(s, d, 100), family(100, *FAMILIES["beta22"])), "phi"), exact_airport := f"""WITH p AS ({law_sql(100, *FAMILIES['beta22'])}), a AS ({AIRPORT.replace('LIMIT 200', 'LIMIT 100')}), j AS (SELECT unnest(range(1, 101)) AS j),
g AS (SELECT j, sum(CASE WHEN k - 1 <= j - 1 THEN p * exp(lgamma(j) - lgamma(k) - lgamma(j - k + 1) - lgamma(100) + lgamma(k) + lgamma(100 - k + 1)) ELSE 0 END) AS alone FROM j, p GROUP BY j)
SELECT player, round(sum(alone), 8) AS phi FROM a JOIN g ON g.j <= player GROUP BY player""")

# ---------------------------------------------------------------- streams

EVENT_TYPES = ("click", "error", "purchase", "signup", "view")
_TS = "CAST(time_bucket(INTERVAL '1 day', ts) AS TIMESTAMP)"
events = lambda s, d: streaming.file_stream(s, d, "events")


def plain_time(df: DataFrame, *names: str) -> DataFrame:
    """Instants as text, in UTC."""
    wall = "date_format(TIMESTAMP_NTZ'1970-01-01 00:00:00' + ({0} - timestamp_seconds(0)), 'yyyy-MM-dd HH:mm:ss')"
    return df.select(*[F.expr(wall.format(f"`{c}`")).alias(c) if c in names else F.col(c) for c in df.columns])


def stream_windows(spark: SparkSession, sf: str, width: str, slide: str | None = None) -> DataFrame:
    rows = events(spark, sf).withWatermark("ts", "1 hour").groupBy(F.window("ts", width, slide), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return plain_time(streaming.drained(rows.select(F.col("window.start").alias("start"), "event_type", "n")), "start")


add("stream_tumbling", lambda s, d: stream_windows(s, d, "1 day"), f"SELECT strftime({_TS}, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
add("stream_sliding", lambda s, d: stream_windows(s, d, "2 days", "1 day"), f"SELECT strftime(b - to_days(CAST(z AS INTEGER)), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM (SELECT {_TS} AS b, event_type FROM events), (SELECT unnest([0, 1]) AS z) GROUP BY 1, 2")


def stream_session(spark: SparkSession, sf: str) -> DataFrame:
    """Sessions of each user, apart by six hours or more; those that the watermark has closed."""
    rows = events(spark, sf).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    out = streaming.drained(rows.select(F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "user_id", "n"), "append")
    return plain_time(out.where("n >= 2"), "start", "end")


add("stream_session", stream_session)
add("stream_dedup", lambda s, d: streaming.drained(events(s, d).select("user_id", "event_type", "ts").withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type"), "append"), "SELECT DISTINCT user_id, event_type FROM events")
add("stream_static_join", lambda s, d: streaming.drained(events(s, d).join(table(s, d, "customer").select("c_custkey", "c_mktsegment"), F.expr("user_id = c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))), "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")


def stream_event_mix(spark: SparkSession, sf: str) -> DataFrame:
    values = streaming.attribute(streaming.drained(streaming.window_attribution(events(spark, sf), EVENT_TYPES)), len(EVENT_TYPES))
    return rounded(plain_time(values, "start"), "phi", digits=6)


#: With Shapley weights an item counts 1 / s for each of the s types that reach it.
add("stream_event_mix", stream_event_mix, f"""WITH r AS (SELECT DISTINCT {_TS} AS b, user_id, date_trunc('hour', ts) AS h, list_position({list(EVENT_TYPES)}, event_type) AS player FROM events), c AS (SELECT *, count(*) OVER (PARTITION BY b, user_id, h) AS s FROM r)
SELECT strftime(b, '%Y-%m-%d %H:%M:%S') AS start, CAST(player AS INTEGER) AS player, round(sum(1.0::DOUBLE / s), 6) AS phi FROM c GROUP BY 1, 2""")


def stream_cells(spark: SparkSession, sf: str) -> DataFrame:
    """Cells of the vote's draws that come as a stream of files."""
    path = streaming.shared_path(spark, "draws")
    estimators.sampled(spark, workloads.vote_nation(spark, sf), _P, 500).select("stratum", "u", "members").write.parquet(path)
    samples = spark.readStream.schema("stratum int, u double, members array<int>").option("maxFilesPerTrigger", 4).parquet(path)
    return streaming.drained(streaming.stream_cells(samples))


add("stream_cells", stream_cells, f"WITH d AS ({draws_sql(NATIONS, 500, _P.q)}), pl AS ({VOTE_W}), tot AS (SELECT sum(x) AS total FROM pl), u AS (SELECT t, CAST({VOTE_U} AS DOUBLE) AS u FROM d LEFT JOIN pl USING (i), tot GROUP BY t) SELECT CAST(i AS INTEGER) AS player, CAST(stratum AS INTEGER) AS stratum, count(*) AS cnt, sum(u) AS sum_u, sum(u * u) AS sum_u2 FROM d JOIN u USING (t) GROUP BY 1, 2")

# ---------------------------------------------------------------- operators, sources, functions

add("op_union", lambda s, d: table(s, d, "customer").select(F.col("c_nationkey").alias("k")).unionByName(table(s, d, "supplier").select(F.col("s_nationkey").alias("k"))).groupBy("k").agg(F.count(F.lit(1)).alias("n")), "SELECT k, count(*) AS n FROM (SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier) GROUP BY k")
add("op_intersect", lambda s, d: table(s, d, "customer").select(F.col("c_nationkey").alias("k")).intersect(table(s, d, "supplier").select(F.col("s_nationkey").alias("k"))), "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier")
add("op_except", lambda s, d: table(s, d, "customer").select(F.col("c_custkey").alias("k")).subtract(table(s, d, "orders").select(F.col("o_custkey").alias("k"))), "SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders")
add("op_dedup", lambda s, d: table(s, d, "part").dropDuplicates(["p_brand", "p_size"]).select("p_brand", "p_size"), "SELECT DISTINCT p_brand, p_size FROM part")
add("op_join_left", lambda s, d: table(s, d, "customer").join(table(s, d, "orders"), F.expr("c_custkey = o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")), "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")
add("op_join_full", lambda s, d: table(s, d, "customer").groupBy(F.col("c_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("a")).join(table(s, d, "supplier").groupBy(F.col("s_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("b")), "k", "full"), "SELECT k, a, b FROM (SELECT c_nationkey AS k, count(*) AS a FROM customer GROUP BY 1) x FULL JOIN (SELECT s_nationkey AS k, count(*) AS b FROM supplier GROUP BY 1) y USING (k)")
add("op_join_semi", lambda s, d: table(s, d, "part").join(table(s, d, "lineitem").where("l_quantity >= 50"), F.expr("p_partkey = l_partkey"), "left_semi").select("p_partkey"), "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity >= 50)")
add("op_join_self", lambda s, d: table(s, d, "nation").alias("a").join(table(s, d, "nation").alias("b"), F.expr("a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")).select(F.col("a.n_nationkey").alias("x"), F.col("b.n_nationkey").alias("y")), "SELECT a.n_nationkey AS x, b.n_nationkey AS y FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")


def asof(spark: SparkSession, sf: str) -> DataFrame:
    """The user's last purchase at or before each error, by one ordered window over the union of both."""
    rows = table(spark, sf, "events").where("event_type IN ('error', 'purchase')").select("user_id", "event_id", "ts", "event_type", F.expr("CASE WHEN event_type = 'purchase' THEN value END").alias("v"))
    w = Window.partitionBy("user_id").orderBy("ts", F.desc("event_type"), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("last_value", F.last("v", ignorenulls=True).over(w)).where("event_type = 'error'").select("event_id", "last_value")


add("op_join_asof", asof, "SELECT e.event_id, p.value AS last_value FROM (SELECT * FROM events WHERE event_type = 'error') e ASOF LEFT JOIN (SELECT user_id, ts, value FROM events WHERE event_type = 'purchase') p ON e.user_id = p.user_id AND e.ts >= p.ts")
add("op_lag_lead", lambda s, d: table(s, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(w := Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")).alias("before"), F.lead("o_orderkey").over(w).alias("after")), "SELECT o_orderkey, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
add("op_running_frame", lambda s, d: table(s, d, "part").select("p_partkey", F.sum("p_size").over((w := Window.partitionBy("p_brand").orderBy("p_partkey")).rowsBetween(Window.unboundedPreceding, 0)).alias("run"), F.max("p_size").over(w.rowsBetween(-2, 2)).alias("near")), "SELECT p_partkey, CAST(sum(p_size) OVER (w ROWS UNBOUNDED PRECEDING) AS BIGINT) AS run, max(p_size) OVER (w ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_partkey)")
add("op_ntile", lambda s, d: table(s, d, "part").select("p_partkey", F.ntile(4).over(w := Window.partitionBy("p_brand").orderBy("p_partkey")).cast("long").alias("tile"), F.round(F.cume_dist().over(w), 8).alias("cume")), "SELECT p_partkey, CAST(ntile(4) OVER w AS BIGINT) AS tile, round(cume_dist() OVER w, 8) AS cume FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_partkey)")
add("op_topk_global", lambda s, d: table(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
add("op_unpivot", lambda s, d: table(s, d, "region").join(table(s, d, "nation"), F.expr("r_regionkey = n_regionkey")).groupBy("r_regionkey").agg(F.min("n_nationkey").cast("long").alias("low"), F.max("n_nationkey").cast("long").alias("high")).unpivot("r_regionkey", ["low", "high"], "what", "value"), "SELECT r_regionkey, what, value FROM (UNPIVOT (SELECT n_regionkey AS r_regionkey, CAST(min(n_nationkey) AS BIGINT) AS low, CAST(max(n_nationkey) AS BIGINT) AS high FROM nation GROUP BY 1) ON low, high INTO NAME what VALUE value)")
add("op_filter_agg", lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(F.expr("count(*) FILTER (WHERE l_quantity > 25)").alias("large"), F.expr("count(DISTINCT l_suppkey)").alias("suppliers"), F.bool_or(F.col("l_discount") > 0.09).alias("cut")).where("large > 0"), "SELECT l_returnflag, count(*) FILTER (l_quantity > 25) AS large, count(DISTINCT l_suppkey) AS suppliers, bool_or(l_discount > 0.09) AS cut FROM lineitem GROUP BY 1 HAVING large > 0")
add("op_percentiles", lambda s, d: table(s, d, "part").groupBy("p_brand").agg(F.round(F.expr("percentile(p_size, 0.5)"), 6).alias("median"), F.expr("max_by(p_partkey, struct(p_retailprice, p_partkey))").alias("dearest"), F.round(F.var_samp("p_size"), 6).alias("spread")), "SELECT p_brand, round(quantile_cont(p_size, 0.5), 6) AS median, arg_max(p_partkey, (p_retailprice, p_partkey)) AS dearest, round(var_samp(p_size), 6) AS spread FROM part GROUP BY 1")
add("op_strings", lambda s, d: table(s, d, "part").select("p_partkey", F.upper("p_name").alias("up"), F.expr("substr(p_name, 2, 3)").alias("mid"), F.regexp_replace("p_name", "[aeiou]", "").alias("thin"), F.length("p_name").cast("long").alias("size"), F.levenshtein("p_name", "p_brand").cast("long").alias("far"), F.md5("p_name").alias("h")), "SELECT p_partkey, upper(p_name) AS up, substr(p_name, 2, 3) AS mid, regexp_replace(p_name, '[aeiou]', '', 'g') AS thin, CAST(length(p_name) AS BIGINT) AS size, CAST(levenshtein(p_name, p_brand) AS BIGINT) AS far, md5(p_name) AS h FROM part")
add("op_dates", lambda s, d: table(s, d, "orders").select("o_orderkey", F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month"), F.date_format(F.add_months("o_orderdate", 1), "yyyy-MM-dd").alias("next"), F.datediff("o_orderdate", F.lit("1990-01-01")).cast("long").alias("days"), F.year("o_orderdate").cast("long").alias("y")), "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, strftime(CAST(o_orderdate AS DATE) + INTERVAL 1 MONTH, '%Y-%m-%d') AS next, CAST(date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS days, CAST(year(o_orderdate) AS BIGINT) AS y FROM orders")
add("op_math", lambda s, d: rounded(table(s, d, "part").select("p_partkey", F.log("p_size").alias("l"), F.sqrt("p_size").alias("r"), F.pow("p_size", F.lit(1.5)).alias("w"), F.pmod("p_partkey", F.lit(7)).cast("long").alias("m"), F.bit_count("p_partkey").cast("long").alias("bits"), F.greatest("p_size", F.lit(20)).cast("long").alias("g")), "l", "r", "w", digits=6), "SELECT p_partkey, round(ln(p_size), 6) AS l, round(sqrt(p_size), 6) AS r, round(pow(p_size, 1.5), 6) AS w, CAST(p_partkey % 7 AS BIGINT) AS m, CAST(bit_count(p_partkey) AS BIGINT) AS bits, CAST(greatest(p_size, 20) AS BIGINT) AS g FROM part")
add("op_arrays", lambda s, d: table(s, d, "orders").groupBy("o_custkey").agg(F.array_sort(F.collect_list("o_orderkey")).alias("a")).select("o_custkey", F.size("a").cast("long").alias("n"), F.expr("aggregate(filter(a, x -> x % 2 = 0), 0L, (s, x) -> s + x)").alias("even"), F.element_at("a", -1).alias("last"), F.expr("exists(a, x -> x % 5 = 0)").alias("five")), "SELECT o_custkey, count(*) AS n, CAST(coalesce(sum(o_orderkey) FILTER (o_orderkey % 2 = 0), 0) AS BIGINT) AS even, max(o_orderkey) AS last, bool_or(o_orderkey % 5 = 0) AS five FROM orders GROUP BY 1")
add("op_maps", lambda s, d: table(s, d, "orders").groupBy("o_custkey", "o_orderstatus").agg(F.count(F.lit(1)).alias("c")).groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "c"))).alias("m")).select("o_custkey", F.coalesce(F.col("m")["F"], F.lit(0)).alias("f"), F.size("m").cast("long").alias("kinds")), "SELECT o_custkey, count(*) FILTER (o_orderstatus = 'F') AS f, count(DISTINCT o_orderstatus) AS kinds FROM orders GROUP BY 1")


def round_trip(spark: SparkSession, sf: str) -> DataFrame:
    """Regions through CSV, JSON, ORC and text files, side by side."""
    rows, out = table(spark, sf, "region").select("r_regionkey", "r_name"), None
    for kind in ("csv", "json", "orc", "text"):
        path = streaming.shared_path(spark, kind)
        if kind == "text":
            rows.select(F.concat_ws("|", "r_regionkey", "r_name").alias("value")).write.text(path)
            back = spark.read.text(path).select(F.split("value", "\\|")[0].cast(rows.schema["r_regionkey"].dataType).alias("r_regionkey"), F.split("value", "\\|")[1].alias("r_name"))
        else:
            rows.write.format(kind).save(path)
            back = spark.read.format(kind).schema(rows.schema).load(path)
        back = back.select(F.lit(kind).alias("kind"), "r_regionkey", "r_name")
        out = back if out is None else out.unionByName(back)
    return out


add("src_csv_json_roundtrip", round_trip, "SELECT kind, r_regionkey, r_name FROM region, (SELECT unnest(['csv', 'json', 'orc', 'text']) AS kind)")


def partitioned_sink(spark: SparkSession, sf: str) -> DataFrame:
    """Cells written by stratum and read back with a filter that prunes to one folder."""
    path = streaming.shared_path(spark, "cells")
    cells_of(spark, sf).drop("run_id", "sum_u2").write.partitionBy("stratum").parquet(path)
    return spark.read.parquet(path).where("stratum = 3").select("player", "cnt", "sum_u")


add("src_partitioned_sink", partitioned_sink, f"WITH d AS ({draws_sql(NATIONS, M, _P.q)}), pl AS ({VOTE_W}), tot AS (SELECT sum(x) AS total FROM pl), u AS (SELECT t, CAST({VOTE_U} AS DOUBLE) AS u FROM d LEFT JOIN pl USING (i), tot GROUP BY t) SELECT CAST(i AS INTEGER) AS player, count(*) AS cnt, sum(u) AS sum_u FROM d JOIN u USING (t) WHERE k = 3 GROUP BY 1")
add("udtf_weights", lambda s, d: rounded(functions.register(s).sql("SELECT k, p, w, q FROM size_weights(25, 'beta', 2D, 2D)"), "p", "w", "q", digits=9), f"SELECT k, round(p, 9) AS p, round(w, 9) AS w, round(q, 9) AS q FROM ({law_sql(25, *FAMILIES['beta22'])})")
add("udtf_subsets", lambda s, d: functions.register(s).sql("SELECT size, count(*) AS n FROM coalition_subsets(6) GROUP BY size"), "SELECT CAST(bit_count(m) AS INTEGER) AS size, count(*) AS n FROM (SELECT CAST(unnest(range(0, 64)) AS BIGINT) AS m) GROUP BY 1")
add("udf_utility", lambda s, d: games.python_utility("odd", 5, lambda ids: float(sum(ids) % 3)).evaluate(s.range(32).selectExpr("id AS t", "filter(sequence(1, 5), i -> (id & shiftleft(1L, i - 1)) <> 0) AS members")).select("t", "u"), "SELECT t, CAST(coalesce(sum(i) FILTER ((t & (1 << (i - 1))) <> 0), 0) % 3 AS DOUBLE) AS u FROM (SELECT CAST(unnest(range(0, 32)) AS BIGINT) AS t), range(1, 6) x(i) GROUP BY t")
add("src_custom_coalitions", lambda s, d: functions.register(s).read.format("coalitions").options(n="6", m="40", seed="3").load().selectExpr("count(*) AS n", "count(DISTINCT t) AS draws", "bool_and(size(members) = k) AS sized", "min(k) >= 1 AND max(k) <= 6 AS inside"), "SELECT CAST(40 AS BIGINT) AS n, CAST(40 AS BIGINT) AS draws, true AS sized, true AS inside")
