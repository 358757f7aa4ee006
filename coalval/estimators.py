"""Monte Carlo estimators: draws -> utility -> cells by (player, stratum) -> values.

Cells are sums, so they merge over tasks, runs of a job, rounds and streams. Values have (run_id, player, star, phi,
cells_filled): phi is null where the player or the dummy has no cell.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coalval import blocks
from coalval.games import Game
from coalval.sampling import draws
from coalval.strata import Stratification, allocate, band_count, equal_mass_bands
from coalval.weights import SizeWeights


def accumulate(samples: DataFrame, *extra: str) -> DataFrame:
    """Cells (run_id, player, stratum, cnt, sum_u, sum_u2): partial sums before the one shuffle."""
    rows = samples.select("run_id", "stratum", "u", *extra, F.explode("members").alias("player"))
    return rows.groupBy("run_id", "player", "stratum", *extra).agg(F.count(F.lit(1)).alias("cnt"), F.sum("u").alias("sum_u"), F.sum(F.col("u") * F.col("u")).alias("sum_u2"))


def merge(*cells: DataFrame) -> DataFrame:
    both = cells[0]
    for c in cells[1:]:
        both = both.unionByName(c)
    return both.groupBy("run_id", "player", "stratum").agg(*[F.sum(x).alias(x) for x in ("cnt", "sum_u", "sum_u2")])


def with_dummy(stars: DataFrame, scale: float, n: int) -> DataFrame:
    """phi = scale * (star - the dummy's star of the same run), for the players 1..n."""
    zero = F.broadcast(stars.where("player = 0").select("run_id", F.col("star").alias("zero")))  # a row a run
    runs = stars.select("run_id").distinct()
    grid = runs.select("run_id", F.explode(F.sequence(F.lit(1), F.lit(n))).alias("player"))
    out = grid.join(stars, ["run_id", "player"], "left").join(zero, "run_id", "left")
    return out.select("run_id", "player", "star", (F.lit(scale) * (F.col("star") - F.col("zero"))).alias("phi"), F.coalesce("cells_filled", F.lit(0).cast("long")).alias("cells_filled"))


def combine_pooled(cells: DataFrame, p: SizeWeights) -> DataFrame:
    stars = cells.groupBy("run_id", "player").agg((F.sum("sum_u") / F.sum("cnt")).alias("star"), F.count(F.lit(1)).alias("cells_filled"))
    return with_dummy(stars, p.c, p.n)


def combine_strata(cells: DataFrame, p: SizeWeights, weight: dict[int, float], empty: str = "renormalize") -> DataFrame:
    """Weighted means of the filled cells: ``renormalize`` by their weights, or ``zero`` for the others."""
    table = cells.sparkSession.createDataFrame([(k, float(v)) for k, v in weight.items()], "stratum int, weight double")
    rows = cells.join(F.broadcast(table), "stratum")
    total = F.sum(F.col("weight") * F.col("sum_u") / F.col("cnt"))
    star = total if empty == "zero" else total / F.sum("weight")
    stars = rows.groupBy("run_id", "player").agg(star.alias("star"), F.count(F.lit(1)).alias("cells_filled"))
    if empty == "zero":  # no cell: all strata count as 0
        runs = cells.select("run_id").distinct().select("run_id", F.explode(F.sequence(F.lit(0), F.lit(p.n))).alias("player"))
        stars = runs.join(stars, ["run_id", "player"], "left").select("run_id", "player", F.coalesce("star", F.lit(0.0)).alias("star"), F.coalesce("cells_filled", F.lit(0).cast("long")).alias("cells_filled"))
    return with_dummy(stars, p.c, p.n)


def sampled(spark: SparkSession, game: Game, p: SizeWeights, m: int, seed: int = 42, runs: int = 1, law: list[float] | None = None) -> DataFrame:
    return game.evaluate(draws(spark, game.n, m, law or p.q, seed=seed, runs=runs))


def cells_of(spark: SparkSession, game: Game, m: int, law: list[float] | None, plan: list[tuple[int, list[int], list[float]]] | None = None, seed: int = 42, runs: int = 1, engine: str = "hash", flat: bool = False) -> DataFrame:
    """Cells of m draws a run. ``engine='hash'`` draws by keyed hashes, which SQL can repeat, and explodes members;
    ``'blocks'`` draws and adds up matrices in the tasks, for games that score them: quicker for many players."""
    if engine == "blocks":
        if game.score is None:
            raise ValueError(f"{game.name} does not score blocks")
        return blocks.cells(spark, game, m, law, plan, seed, runs, flat)
    if engine != "hash":
        raise ValueError(engine)
    samples = game.evaluate(draws(spark, game.n, m, law, plan, seed, runs))
    return accumulate(samples.withColumn("stratum", F.lit(0)) if flat else samples)


def pooled(spark: SparkSession, game: Game, p: SizeWeights, m: int, seed: int = 42, runs: int = 1, engine: str = "hash") -> DataFrame:
    """No strata: the mean over all draws that contain the player."""
    return combine_pooled(cells_of(spark, game, m, p.q, None, seed, runs, engine, flat=True), p)


def static_strat(spark: SparkSession, game: Game, p: SizeWeights, m: int, seed: int = 42, runs: int = 1, law: str = "uniform", empty: str = "zero", engine: str = "hash") -> DataFrame:
    """A stratum for every size, as many draws for each; cells without draws count as 0."""
    sizes = [1 / p.n] * p.n if law == "uniform" else p.q
    cells = cells_of(spark, game, m, sizes, None, seed, runs, engine)
    return combine_strata(cells, p, dict(enumerate(p.w, 1)), empty)


def after_strat(spark: SparkSession, game: Game, p: SizeWeights, m: int, seed: int = 42, runs: int = 1, engine: str = "hash") -> DataFrame:
    """Draw first, then keep each player's filled size cells and renormalise their weights. ``engine='sizes'`` draws in blocks
    and shuffles no cells: for so many players that their cells by size are too many."""
    if engine == "sizes":
        stars = blocks.stars_by_size(spark, game, m, p.q, p.w, seed, runs)
        return with_dummy(stars.persist(), p.c, p.n)  # read by the players, the dummy and the runs: a row a player
    return combine_strata(cells_of(spark, game, m, p.q, None, seed, runs, engine), p, dict(enumerate(p.w, 1)))


def schedule_of(p: SizeWeights, strata: Stratification, counts: list[int]) -> list[tuple[int, list[int], list[float]]]:
    out = []
    for sizes, count in zip(strata.bands, counts, strict=True):
        mass = sum(p.q[k - 1] for k in sizes)
        out.append((count, list(sizes), [p.q[k - 1] / mass if mass else 1 / len(sizes) for k in sizes]))
    return out


def before_strat(spark: SparkSession, game: Game, p: SizeWeights, m: int, seed: int = 42, runs: int = 1, bands: int | None = None, alloc: str = "q", empty: str = "renormalize", strata: Stratification | None = None, spread: list[float] | None = None, engine: str = "hash") -> DataFrame:
    """Choose few bands of sizes from the budget, then draw within each."""
    strata = strata or equal_mass_bands(p, bands or band_count(p.n, m))
    plan = schedule_of(p, strata, allocate(strata, p, m, alloc, spread))
    return combine_strata(cells_of(spark, game, m, None, plan, seed, runs, engine), p, dict(enumerate(strata.omega(p), 1)), empty)


def evaluate_shared(samples: DataFrame, p: SizeWeights) -> dict[str, DataFrame]:
    """The pooled and the after-stratified estimate from the same evaluated draws."""
    cells = accumulate(samples)
    return {"pooled": combine_pooled(cells, p), "after_strat": combine_strata(cells, p, dict(enumerate(p.w, 1)))}


def recommend(n: int, m: int, max_cell_bytes: int = 1 << 30) -> str:
    """Accuracy first: strata after sampling; if their cells may not fit, bands chosen before."""
    return "after_strat" if 24 * n * min(n, m) <= max_cell_bytes else "before_strat"
