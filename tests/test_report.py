"""Axioms, coverage games, ledgers, bands by pilots, streams, table functions and the data source."""

import itertools

import numpy as np
import pytest
from pyspark.errors import AnalysisException
from pyspark.sql import functions as F

from coalval import blocks, estimators, exact, experiments, functions, games, measures, registry, report_queries, strata, streaming, workloads
from coalval.weights import SizeWeights, family


def test_axioms_tell_violations(spark):
    table = report_queries.council(spark)
    values = report_queries.council_values(spark)
    assert [(r["i"], r["j"], round(r["residual"], 9)) for r in exact.check_symmetry(table, 4, values).collect()] == [(2, 3, 0.0)]
    assert [(r["player"], r["alone"], round(r["residual"], 9)) for r in exact.check_dummy(table, 4, values).collect()] == [(4, 0.0, 0.0)]
    wrong = values.withColumn("phi", F.col("phi") + F.col("player"))
    assert exact.check_symmetry(table, 4, wrong).first()["residual"] == pytest.approx(-1) and exact.check_dummy(table, 4, wrong).first()["residual"] == pytest.approx(4)


def test_coverage_by_mask_and_by_join(spark):
    reach = spark.createDataFrame([(1, "a"), (1, "b"), (2, "b"), (3, "c"), (3, "a"), (3, "a")], "player int, item string")
    every = spark.range(16).selectExpr("0 AS run_id", "id AS t", "filter(sequence(1, 4), i -> (id & shiftleft(1L, i - 1)) <> 0) AS members")
    got = [{r["t"]: r["u"] for r in g.evaluate(every).collect()} for g in (games.coverage_by_mask("x", 4, reach), games.coverage_by_mask("x", 4, reach, most=1), games.coverage("x", 4, reach))]
    items = {1: "ab", 2: "b", 3: "ca", 4: ""}
    assert got[0] == got[1] == got[2] == {t: float(len({x for i in range(1, 5) if t >> (i - 1) & 1 for x in items[i]})) for t in range(16)}


def test_attribution_of_windows_is_exact(spark):
    rows = [("2024-01-01 01:10:00", 1, "a"), ("2024-01-01 01:50:00", 1, "b"), ("2024-01-01 03:00:00", 1, "c"), ("2024-01-01 03:00:00", 2, "a"), ("2024-01-01 03:30:00", 2, "b"), ("2024-01-01 03:31:00", 2, "c"), ("2024-01-02 00:00:00", 9, "c")]
    events = spark.createDataFrame(rows, "ts string, user_id long, event_type string").withColumn("ts", F.to_timestamp("ts"))
    state = streaming.window_attribution(events, ("a", "b", "c"))
    for f in (("shapley", 1, 1), ("equal", 1, 1), ("beta", 2, 2)):
        p = family(3, *f)
        got = {(str(r["start"])[:10], r["player"]): r["phi"] for r in streaming.attribute(state, 3, p).collect()}
        reach = [(x, (u, t[11:13])) for t, u, x in rows if t[:10] == "2024-01-01"]
        v = lambda s: len({i for x, i in reach if x in s})
        for k, x in enumerate("abc", 1):
            rest = [y for y in "abc" if y != x]
            want = sum(p.p[len(s)] / (2 if len(s) == 1 else 1) * (v({*s, x}) - v(set(s))) for n in range(3) for s in itertools.combinations(rest, n))
            assert got["2024-01-01", k] == pytest.approx(want)


def test_ledger_empty_cells_and_neyman(spark):
    game, p = games.largest("airport", [float(i) for i in range(1, 9)]), SizeWeights.shapley(8)
    samples = estimators.sampled(spark, game, p, 300)
    row = measures.ledger(samples).first()
    distinct = {tuple(i for i in r["members"] if i) for r in samples.collect()}
    assert (row["draws"], row["distinct_coalitions"], row["memo_hits"]) == (300, len(distinct), 300 - len(distinct))
    cells = estimators.accumulate(samples)
    assert measures.empty_cells(cells, 8, 8).count() + cells.count() == 72
    st = strata.equal_mass_bands(p, 3)
    spread = experiments.pilot_spread(spark, game, p, st, 200)
    assert len(spread) == 3 and sum(strata.allocate(st, p, 500, "neyman", spread)) == 500
    assert estimators.before_strat(spark, game, p, 500, strata=st, alloc="neyman", spread=spread).count() == 8


def test_tables_source_and_python_utility(spark):
    functions.register(spark)
    assert spark.sql("SELECT sum(p) AS p FROM size_weights(10, 'shapley', 1D, 1D)").first()["p"] == pytest.approx(1)
    assert spark.sql("SELECT count(*) AS n FROM coalition_subsets(5) WHERE size = 2").first()["n"] == 10
    load = lambda **o: sorted((r["t"], tuple(r["members"])) for r in spark.read.format("coalitions").options(n="5", m="30", **o).load().collect())
    assert load(partitions="1") == load(partitions="7") != load(seed="1") and all(len(set(m)) == len(m) for _, m in load())
    one = games.python_utility("len", 3, len).evaluate(spark.createDataFrame([([0, 1, 3],), ([],)], "members array<int>"))
    assert [r["u"] for r in one.collect()] == [2.0, 0.0]


def test_coverage_by_mask_reads_reach_once(spark, monkeypatch):
    """Also with more groups and coalitions than are broadcast: no draw is joined with the items themselves."""
    monkeypatch.setattr(games, "coverage", None)
    read = spark.sparkContext.accumulator(0)

    def seen(item):
        read.add(1)
        return item

    rows = [(1 + i % 6, i // 3) for i in range(90)] + [(None, 7), (9, 7)]
    reach = spark.createDataFrame(rows, "player int, item int").withColumn("item", F.udf(seen, "int")("item"))
    p = SizeWeights.shapley(6)
    got = estimators.pooled(spark, games.coverage_by_mask("x", 6, reach, most=1), p, 40).orderBy("player").collect()
    assert 0 < read.value <= len(rows)
    want = estimators.pooled(spark, games.python_utility("y", 6, lambda ids: float(len({i for j, i in rows if j in ids}))), p, 40).orderBy("player").collect()
    assert [r["phi"] for r in got] == pytest.approx([r["phi"] for r in want])


def test_many_players_in_words_and_by_size(spark):
    rows = [(1 + (i * i) % 70, i % 41) for i in range(300)] + [(3, 7), (3, 7), (None, 5), (71, 99)]
    reach = spark.createDataFrame(rows, "player int, item int")
    game, mask = games.coverage_in_words("x", 70, reach), np.random.default_rng(5).random((130, 70)) < 0.1
    assert game.score(mask).tolist() == [len({i for j, i in rows if j in set(np.nonzero(row)[0] + 1)}) for row in mask]
    assert games.coverage_in_words("none", 3, reach.where("item < 0")).score(mask[:, :3]).tolist() == [0.0] * 130
    p = SizeWeights.shapley(70)
    out = estimators.after_strat(spark, game, p, 400, runs=2, engine="sizes")
    assert out.count() == 140 and out.rdd.map(lambda r: r["cells_filled"]).max() <= 70
    # the same draws, added up one by one
    for run in range(2):
        sizes, cells, at = np.sort(blocks.sizes_by(blocks.generator(42, run, 0).random(400), p.q)), {}, 0
        while at < 400:
            end = at + 1
            while end < 400 and (end - at < 64 or sizes[end] == sizes[end - 1]):
                end += 1
            for a in range(at, end, 64):
                for k, row in zip(sizes[a : min(a + 64, end)], blocks.subsets(blocks.generator(42, run, a + 1), 71, sizes[a : min(a + 64, end)]), strict=True):
                    assert row.sum() == k
                    for i in np.nonzero(row)[0]:
                        cells.setdefault((i, k), []).append(len({x for j, x in rows if j and j <= 70 and row[j]}))
            at = end
        star = {i: sum(p.w[k - 1] * np.mean(u) for (j, k), u in cells.items() if j == i) / sum(p.w[k - 1] for j, k in cells if j == i) for i in range(71)}
        got = {r["player"]: r["phi"] for r in out.where(f"run_id = {run}").collect()}
        assert got == pytest.approx({i: p.c * (star[i] - star[0]) for i in range(1, 71)})


@pytest.fixture(scope="module")
def small(spark, tmp_path_factory):
    """Twelve customers in regions 0 to 2 and one of no nation, an order or two each; seven parts."""
    path = str(tmp_path_factory.mktemp("small"))
    spark.read.parquet("/root/testdata/sf0.001/nation.parquet").write.parquet(f"{path}/nation.parquet")
    nations = [r["n_nationkey"] for r in spark.read.parquet(f"{path}/nation.parquet").where("n_regionkey < 3").orderBy("n_nationkey").limit(4).collect()]
    spark.createDataFrame([(i, nations[i % 4]) for i in range(1, 13)] + [(13, 99)], "c_custkey long, c_nationkey int").write.parquet(f"{path}/customer.parquet")
    spark.sql("SELECT id + 1 AS o_orderkey, id % 13 + 1 AS o_custkey, timestamp'1995-01-01' + make_interval(0, 0, 0, CAST(id % 9 AS int)) AS o_orderdate FROM range(20)").write.parquet(f"{path}/orders.parquet")
    spark.range(1, 8).selectExpr("id AS p_partkey", "CAST(10 - id AS double) AS p_retailprice").write.parquet(f"{path}/part.parquet")
    return path


def test_axioms_bands_and_bias_follow_the_tables(spark, small, tmp_path):
    run = lambda x: registry.QUERIES[x](spark, small).collect()
    (row,) = run("axiom_efficiency")
    reach = workloads.region_reach(spark, small).select("item").distinct().count()
    assert tuple(row) == (reach, reach, 0)
    for x in ("shapley", "equal", "beta22"):
        assert sorted(tuple(r) for r in run(f"axiom_additivity_{x}")) == [(i, 0.0) for i in range(1, 6)]
        assert max(r["high"] for r in run(f"band_schedule_n100_{x}")) == 13
    seats = {r["k"]: r["count"] for r in spark.read.parquet(f"{small}/orders.parquet").join(spark.read.parquet(f"{small}/customer.parquet"), F.expr("o_custkey = c_custkey")).join(spark.read.parquet(f"{small}/nation.parquet"), F.expr("c_nationkey = n_nationkey"), "left").groupBy(F.expr("coalesce(n_regionkey + 1, 6) AS k")).count().collect()}
    u = lambda s: 2 * sum(seats.get(i, 0) for i in s) >= 20
    rest = lambda *out: [s for k in range(7) for s in itertools.combinations([i for i in range(1, 7) if i not in out], k)]
    assert {(r["i"], r["j"]): r["residual"] for r in run("axiom_symmetry")} == {(i, j): 0.0 for i, j in itertools.combinations(range(1, 7), 2) if all(u((*s, i)) == u((*s, j)) for s in rest(i, j))}
    assert {r["player"]: r["residual"] for r in run("axiom_dummy")} == {i: 0.0 for i in range(1, 7) if len({u((*s, i)) - u(s) for s in rest(i)}) == 1}
    bands = sorted((r["low"], r["high"], r["draws"]) for r in run("before_band_schedule"))
    assert bands[-1][1] == 5 and sum(b[2] for b in bands) == report_queries.M
    assert len(run("bias_runs")) == 7
    with pytest.raises(AnalysisException):
        registry.QUERIES["before_optimal_bands"](spark, str(tmp_path))
