"""Games: players and the utility of a column of coalitions."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: A utility whose players' numbers go into the plan has at most so many players; beyond, they are joined.
IN_PLAN = 2000


@dataclass(frozen=True)
class Game:
    """``evaluate`` adds a double column ``u`` to rows with an array<int> column ``members`` (ids 1..n; 0 is the dummy
    and counts for nothing). ``score``, where a game has it, is the same utility of the rows of a boolean matrix (a column
    for each of the players 1..n); it lets draws be made and summed in blocks."""

    name: str
    n: int
    evaluate: Callable[[DataFrame], DataFrame]
    score: Callable[[np.ndarray], np.ndarray] | None = None


def numbers(players: DataFrame, weight: str = "weight") -> list[float]:
    """Each player's number in order of id: as many values as players, bounded by IN_PLAN."""
    rows = players.select("player", weight).orderBy("player").limit(IN_PLAN + 1).collect()
    if len(rows) > IN_PLAN:
        raise ValueError(f"more than {IN_PLAN} players: group them first")
    return [float(r[1] or 0) for r in rows]


def _mapped(values: list[float]) -> str:
    inside = ", ".join(f"{v!r}D" for v in [0.0, *values])
    return f"transform(members, i -> element_at(array({inside}), i + 1))"


def additive(name: str, values: list[float]) -> Game:
    return Game(name, len(values), lambda df: df.withColumn("u", F.expr(f"aggregate({_mapped(values)}, 0D, (s, x) -> s + x)")), lambda mask: mask @ np.array(values))


def quorum(name: str, values: list[float], quota: float | None = None) -> Game:
    """1 if twice the members' weight reaches the total (or the weight reaches the quota)."""
    test = f">= {sum(values)!r}D" if quota is None else f">= {2 * quota!r}D"
    need = sum(values) if quota is None else 2 * quota
    return Game(name, len(values), lambda df: df.withColumn("u", F.expr(f"if(2 * aggregate({_mapped(values)}, 0D, (s, x) -> s + x) {test}, 1D, 0D)")), lambda mask: (2 * (mask @ np.array(values)) >= need).astype(np.float64))


def largest(name: str, values: list[float]) -> Game:
    own = np.array(values)
    low = min(0.0, own.min(initial=0.0)) - 1.0

    def score(mask: np.ndarray) -> np.ndarray:  # the dummy's 0 is left out: it only counts where costs are negative
        best = np.where(mask, own, low).max(1, initial=low)
        return np.where(mask.any(1), best, 0.0)

    return Game(name, len(values), lambda df: df.withColumn("u", F.expr(f"coalesce(array_max({_mapped(values)}), 0D)")), score)


def spread(name: str, low: list[float], high: list[float]) -> Game:
    """Largest minus smallest of the members' ranges; 0 for none."""
    def run(df: DataFrame) -> DataFrame:
        own = df.withColumn("real", F.expr("filter(members, i -> i > 0)"))
        a, b = (_mapped(v).replace("members", "real") for v in (low, high))
        return own.withColumn("u", F.expr(f"if(size(real) = 0, 0D, array_max({b}) - array_min({a}))")).drop("real")

    return Game(name, len(low), run)


def table_lookup(name: str, n: int, table: DataFrame) -> Game:
    """``table`` (mask long, u): bit i-1 stands for player i. One broadcast join; at most 2^20 rows."""
    if n > 20:
        raise ValueError("a utility table has at most 20 players")

    def run(df: DataFrame) -> DataFrame:
        own = df.withColumn("mask", F.expr("aggregate(filter(members, i -> i > 0), 0L, (s, i) -> s | shiftleft(1L, i - 1))"))
        return own.join(F.broadcast(table.select(F.col("mask"), F.col("u").cast("double").alias("u"))), "mask").drop("mask")

    return Game(name, n, run)


def coverage(name: str, n: int, reach: DataFrame, key: tuple[str, ...] = ("run_id", "t")) -> Game:
    """Number of distinct items that members reach; ``reach`` (player int, item). One shuffle by draw."""

    def run(df: DataFrame) -> DataFrame:
        pairs = df.select(*key, F.explode("members").alias("player")).join(reach, "player")
        seen = pairs.select(*key, "item").distinct().groupBy(*key).agg(F.count(F.lit(1)).cast("double").alias("u"))
        return df.join(seen, list(key), "left").withColumn("u", F.coalesce("u", F.lit(0.0)))

    return Game(name, n, run)


def coverage_by_mask(name: str, n: int, reach: DataFrame, most: int = 1 << 18) -> Game:
    """As ``coverage``, for at most 62 players: items are counted by the set of players that reach them, in one pass over
    ``reach`` (whose rows may repeat), and these groups stay spread over the tasks and meet the distinct coalitions. Those
    are broadcast if there are at most ``most``. The coalitions' worths, a row each, are kept: estimators read them often."""
    if n > 62:
        return coverage(name, n, reach)
    masks = reach.where(f"player BETWEEN 1 AND {n}").select("item", F.expr("shiftleft(1L, player - 1)").alias("bit")).groupBy("item").agg(F.bit_or("bit").alias("who"))
    groups = masks.groupBy("who").agg(F.count(F.lit(1)).alias("items"))

    def run(df: DataFrame) -> DataFrame:
        own = df.withColumn("mask", F.expr("aggregate(filter(members, i -> i > 0), 0L, (s, i) -> s | shiftleft(1L, i - 1))"))
        asked = own.select("mask").distinct()
        few = asked.limit(most + 1).count() <= most
        worth = groups.join(F.broadcast(asked) if few else asked, F.expr("(mask & who) <> 0")).groupBy("mask").agg(F.sum("items").cast("double").alias("u"))
        worth = held(worth) if few else worth.coalesce(df.sparkSession.sparkContext.defaultParallelism).persist()
        return own.join(worth, "mask", "left").withColumn("u", F.coalesce("u", F.lit(0.0))).drop("mask")

    return Game(name, n, run)


def coverage_in_words(name: str, n: int, reach: DataFrame) -> Game:
    """As ``coverage``, for many players and draws: 64 draws are the bits of one word a player, an item's word is the union of
    the words of those that reach it (rows of ``reach`` may repeat). The lists of players by item, two bytes a row of
    ``reach`` up to 65,535 players (four beyond) and eight an item, pass the driver once and are held by each worker."""
    lists = reach.where(f"player BETWEEN 1 AND {n}").groupBy("item").agg(F.collect_list(F.col("player").cast("int")).alias("who")).select("who")
    parts = [c for c in lists.toArrow().column("who").chunks if len(c)]
    kind = np.uint16 if n <= 1 << 16 else np.int32
    who = np.concatenate([np.zeros(0, kind), *[(c.flatten().to_numpy() - 1).astype(kind) for c in parts]])
    ends = np.cumsum(np.concatenate([np.zeros(1, np.int64), *[c.value_lengths().to_numpy() for c in parts]]))
    cuts = np.unique(np.append(np.searchsorted(ends, np.arange(0, ends[-1], 1 << 20)), len(ends) - 1))  # items of about a million rows

    def score(mask: np.ndarray) -> np.ndarray:
        out = np.zeros(len(mask))
        for at in range(0, len(mask), 64):
            bits = np.zeros((8, n), np.uint8)
            own = np.packbits(mask[at : at + 64], axis=0, bitorder="little")
            bits[: len(own)] = own
            words = np.ascontiguousarray(bits.T).view("<u8")[:, 0]
            seen = np.zeros(64, np.int64)
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                met = np.bitwise_or.reduceat(words[who[ends[a] : ends[b]]], ends[a:b] - ends[a])
                seen += np.unpackbits(met.view(np.uint8), bitorder="little").reshape(-1, 64).sum(axis=0, dtype=np.int64)
            out[at : at + 64] = seen[: len(mask) - at]
        return out

    return Game(name, n, coverage(name, n, reach).evaluate, score)


def python_utility(name: str, n: int, function: Callable[[list[int]], float]) -> Game:
    """Any Python function of the member ids, in Arrow batches."""
    @F.pandas_udf("double")
    def value(members: pd.Series) -> pd.Series:
        return members.map(lambda m: float(function([int(i) for i in m if i > 0])))

    return Game(name, n, lambda df: df.withColumn("u", value("members")))


def held(rows: DataFrame) -> DataFrame:
    """The same few rows, computed once on the way through the driver, for plans that read them several times."""
    return rows.sparkSession.createDataFrame(rows.collect(), rows.schema)


def coverage_table(reach: DataFrame, n: int) -> DataFrame:
    """(mask, u) of all coalitions of a coverage game: items are grouped by who reaches them first, so the facts are
    read once and at most 2^n groups meet the 2^n coalitions."""
    masks = reach.select("item", F.expr("shiftleft(1L, player - 1)").alias("bit")).distinct().groupBy("item").agg(F.bit_or("bit").alias("who"))
    groups = masks.groupBy("who").agg(F.count(F.lit(1)).alias("items"))
    every = reach.sparkSession.range(1 << n).withColumnRenamed("id", "mask")
    return every.join(F.broadcast(groups), F.expr("(mask & who) <> 0"), "left").groupBy("mask").agg(F.coalesce(F.sum("items"), F.lit(0)).cast("double").alias("u"))
