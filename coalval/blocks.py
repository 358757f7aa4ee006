"""Draws in blocks: a task draws coalitions as rows of a matrix, scores them at once and keeps one partial sum for each
player and stratum, so a draw is never exploded into a row for each member.

A block's draws depend on (seed, run, number of the block) alone, not on the task that makes them: a lost task is drawn
again with the same rows. A task holds one block and its cells (flushed at MOST_CELLS); cells are sums and merge.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coalval.games import Game
from coalval.sampling import thresholds
from coalval.shipping import map_pandas

#: Entries of a block's matrix, and cells that a task holds before it gives them out: they bound a worker's memory.
ENTRIES, MOST_CELLS = 1 << 18, 1 << 21
CELLS = "run_id int, player int, stratum int, cnt long, sum_u double, sum_u2 double"


def generator(seed: int, run: int, block: int) -> np.random.Generator:
    return np.random.Generator(np.random.Philox(key=[seed, run], counter=[0, 0, block, 0]))


def sizes_by(u: np.ndarray, law: list[float]) -> np.ndarray:
    """Sizes 1.. by the cumulative law."""
    return np.searchsorted(np.array(thresholds(law)), u, side="right") + 1


def subsets(rng: np.random.Generator, ids: int, k: np.ndarray) -> np.ndarray:
    """A uniform subset of ``k`` of the ids 0..ids-1 for each k, as rows of booleans."""
    key = rng.random((len(k), ids))
    mark = np.take_along_axis(np.sort(key, axis=1), np.maximum(k, 1)[:, None] - 1, axis=1)
    return (key <= mark) & (k > 0)[:, None]


class Cells:
    """Sums by (stratum, id) of one run."""

    def __init__(self, ids: int) -> None:
        self.ids, self.held = ids, {}

    def add(self, mask: np.ndarray, stratum: np.ndarray, u: np.ndarray) -> None:
        order = np.argsort(stratum, kind="stable")
        names, starts = np.unique(stratum[order], return_index=True)
        sums = np.stack([np.ones_like(u), u, u * u])[:, order]
        rows = mask[order].astype(np.float64)
        for name, a, b in zip(names.tolist(), starts, [*starts[1:], len(order)], strict=True):
            own = self.held.get(name)
            if own is None:
                own = self.held[name] = np.zeros((3, self.ids))
            own += sums[:, a:b] @ rows[a:b]

    @property
    def size(self) -> int:
        return len(self.held) * self.ids

    def frames(self, run: int, first: int = 0) -> Iterator[pd.DataFrame]:
        """The filled cells; ids are numbered from ``first``."""
        for name, own in self.held.items():
            (at,) = np.nonzero(own[0])
            cnt, s, s2 = own[:, at]
            yield pd.DataFrame({"run_id": np.full(len(at), run, np.int32), "player": (at + first).astype(np.int32), "stratum": np.full(len(at), name, np.int32), "cnt": cnt.astype(np.int64), "sum_u": s, "sum_u2": s2})
        self.held = {}


def numbered(spark: SparkSession, blocks: int, runs: int) -> DataFrame:
    """(run_id, block): consecutive blocks of a run share a task."""
    tasks = min(blocks * runs, max(4 * spark.sparkContext.defaultParallelism, blocks * runs // 4096))
    return spark.range(0, blocks * runs, 1, tasks).select(F.expr(f"CAST(id div {blocks} AS int)").alias("run_id"), F.expr(f"id % {blocks}").alias("block"))


def collected(spark: SparkSession, ids: int, first: int, per: int, total: int, runs: int, step: Callable[[int, int, int, Cells], None]) -> DataFrame:
    """Merged cells of ``total`` draws a run, ``per`` to a block; ``step(run, block, count, cells)`` adds a block's draws."""

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        cells, last = Cells(ids), None
        for frame in frames:
            for run, block in zip(frame["run_id"].tolist(), frame["block"].tolist(), strict=True):
                if cells.held and (run != last or cells.size > MOST_CELLS):
                    yield from cells.frames(last, first)
                last = run
                step(run, block, min(per, total - block * per), cells)
        if cells.held:
            yield from cells.frames(last, first)

    parts = map_pandas(numbered(spark, -(-total // per), runs), work, CELLS)
    return parts.groupBy("run_id", "player", "stratum").agg(*[F.sum(c).alias(c) for c in ("cnt", "sum_u", "sum_u2")])


def cells(spark: SparkSession, game: Game, m: int, law: list[float] | None, schedule: list[tuple[int, list[int], list[float]]] | None = None, seed: int = 42, runs: int = 1, flat: bool = False) -> DataFrame:
    """Cells of m draws a run over the ids 0..n, by a law of sizes or a schedule of bands; ``flat``: one stratum, 0."""
    if m < 1:
        raise ValueError("m must be positive")
    n, score = game.n, game.score
    per = max(1, ENTRIES // (n + 1))
    ends = np.cumsum([c for c, _, _ in schedule]) if schedule else None

    def step(run: int, block: int, count: int, out: Cells) -> None:
        rng = generator(seed, run, block)
        u = rng.random(count)
        if schedule is None:
            k = sizes_by(u, law)
            stratum = k
        else:
            band = np.searchsorted(ends, np.arange(block * per, block * per + count), side="right")
            k = np.zeros(count, np.int64)
            for b in np.unique(band):
                here = band == b
                k[here] = np.array(schedule[b][1])[sizes_by(u[here], schedule[b][2]) - 1]
            stratum = band + 1
        mask = subsets(rng, n + 1, k)
        out.add(mask, np.zeros(count, np.int64) if flat else stratum, score(mask[:, 1:]))

    return collected(spark, n + 1, 0, per, m, runs, step)


def stars_by_size(spark: SparkSession, game: Game, m: int, law: list[float], weight: list[float], seed: int = 42, runs: int = 1, per: int = 64) -> DataFrame:
    """(run_id, player, star, cells_filled) over the ids 0..n with the sizes as strata, empty cells left out. A run's draws are
    dealt in order of size, so that a task has every draw of a size and turns its whole cells into two sums a player at
    once: a task gives n + 1 rows a run, and no cell is shuffled. The sizes of all draws are drawn on the driver."""
    if m < 1:
        raise ValueError("m must be positive")
    n, score = game.n, game.score
    sizes = [np.sort(sizes_by(generator(seed, run, 0).random(m), law)) for run in range(runs)]
    units = []  # (run, first, last): whole sizes, at least ``per`` draws where there are so many
    for run, k in enumerate(sizes):
        ends, first = [*(np.nonzero(np.diff(k))[0] + 1).tolist(), m], 0
        for end in ends:
            if end - first >= per or end == m:
                units.append((run, first, end))
                first = end

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        sums, last = np.zeros((3, n + 1)), None
        for frame in frames:
            for run, first, end in (units[i] for i in frame["id"].tolist()):
                if last is not None and run != last:
                    yield rows(last, sums)
                    sums = np.zeros((3, n + 1))
                last, cells = run, Cells(n + 1)
                for at in range(first, end, per):
                    k = sizes[run][at : min(at + per, end)]
                    mask = subsets(generator(seed, run, at + 1), n + 1, k)
                    cells.add(mask, k, score(mask[:, 1:]))
                for k, (cnt, s, _) in cells.held.items():
                    here = cnt > 0
                    sums[0, here] += weight[k - 1] * s[here] / cnt[here]
                    sums[1, here] += weight[k - 1]
                    sums[2, here] += 1
        if last is not None:
            yield rows(last, sums)

    def rows(run: int, sums: np.ndarray) -> pd.DataFrame:
        (at,) = np.nonzero(sums[2])
        return pd.DataFrame({"run_id": np.full(len(at), run, np.int32), "player": at.astype(np.int32), "s": sums[0, at], "w": sums[1, at], "cells": sums[2, at].astype(np.int64)})

    tasks = min(len(units), 4 * spark.sparkContext.defaultParallelism)
    parts = map_pandas(spark.range(0, len(units), 1, tasks), work, "run_id int, player int, s double, w double, cells long")
    return parts.groupBy("run_id", "player").agg((F.sum("s") / F.sum("w")).alias("star"), F.sum("cells").alias("cells_filled"))


def marginals(spark: SparkSession, game: Game, orders: int, scale: list[float], seed: int = 42, runs: int = 1) -> DataFrame:
    """Cells (stratum 0) of each player's marginal, times the scale of its position, over random orders of the players."""
    n, score, weight = game.n, game.score, np.array(scale)
    per = max(1, ENTRIES // (n * (n + 1)))

    def step(run: int, block: int, count: int, out: Cells) -> None:
        order = np.argsort(generator(seed, run, block).random((count, n)), axis=1)
        place = np.argsort(order, axis=1)  # position of each player
        gain = np.zeros((count, n))
        for row in range(count):
            gain[row] = (np.diff(score(place[row][None, :] < np.arange(n + 1)[:, None])) * weight)[place[row]]
        own = np.stack([np.full(n, float(count)), gain.sum(0), (gain * gain).sum(0)])
        out.held[0] = own + out.held.get(0, 0.0)

    return collected(spark, n, 1, per, orders, runs, step)


def complements(spark: SparkSession, game: Game, pairs: int, seed: int = 42, runs: int = 1) -> DataFrame:
    """Cells by size of the difference between a coalition and its complement, credited to both sides with its sign."""
    n, score = game.n, game.score
    per = max(1, ENTRIES // n)

    def step(run: int, block: int, count: int, out: Cells) -> None:
        rng = generator(seed, run, block)
        k = sizes_by(rng.random(count), [1 / n] * n)
        mask = subsets(rng, n, k)
        gap = score(mask) - score(~mask)
        out.add(mask, k, gap)
        out.add(~mask, n - k, -gap)

    return collected(spark, n, 1, per, pairs, runs, step)


def moments(spark: SparkSession, game: Game, m: int, law: list[float], paired: bool = False, seed: int = 42, runs: int = 1, strip: int = 64) -> DataFrame:
    """(run_id, i, a, b, cnt): sums over draws of z_i z (an array), of z_i u, and of draws; a task gives n rows for each
    run that it meets, and strips of them are added up in tasks of their own."""
    n, score = game.n, game.score
    draws = max(1, m // 2 if paired else m)
    per = max(1, ENTRIES // n)
    schema = "run_id int, i int, a array<double>, b double, cnt long"

    def rows(run: int, a: np.ndarray, b: np.ndarray, cnt: int) -> pd.DataFrame:
        return pd.DataFrame({"run_id": np.full(n, run, np.int32), "i": np.arange(1, n + 1, dtype=np.int32), "a": list(a), "b": b, "cnt": np.full(n, cnt, np.int64)})

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        last, a, b, cnt = None, np.zeros((n, n)), np.zeros(n), 0
        for frame in frames:
            for run, block in zip(frame["run_id"].tolist(), frame["block"].tolist(), strict=True):
                if last is not None and run != last:
                    yield rows(last, a, b, cnt)
                    a, b, cnt = np.zeros((n, n)), np.zeros(n), 0
                last = run
                rng = generator(seed, run, block)
                k = sizes_by(rng.random(min(per, draws - block * per)), law)
                mask = subsets(rng, n, k)
                for z in (mask, ~mask) if paired else (mask,):
                    f = z.astype(np.float64)
                    a += f.T @ f
                    b += score(z) @ f
                    cnt += len(f)
        if last is not None:
            yield rows(last, a, b, cnt)

    def added(group: pd.DataFrame) -> pd.DataFrame:
        out = group.groupby("i", as_index=False).agg(run_id=("run_id", "first"), b=("b", "sum"), cnt=("cnt", "sum"))
        whole = {i: np.sum(np.stack(part.to_list()), axis=0) for i, part in group.groupby("i")["a"]}
        return out.assign(a=[whole[i] for i in out["i"]])[["run_id", "i", "a", "b", "cnt"]]

    parts = map_pandas(numbered(spark, -(-draws // per), runs), work, schema)
    return parts.groupBy("run_id", F.expr(f"i div {strip}")).applyInPandas(added, schema)
