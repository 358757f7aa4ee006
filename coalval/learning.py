"""Games whose players are training rows: a coalition is worth the accuracy of the model it trains.

Players and validation rows are as many as the experiments state (at most IN_PLAN), so their features go with the plan;
coalitions are scored in Arrow batches, a block of coalitions at a time.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType
from pyspark.sql.window import Window

from coalval.games import IN_PLAN, Game
from coalval.shipping import map_pandas

#: Coalitions scored at once: bounds the arrays of a Python worker.
BLOCK = 64


@dataclass(frozen=True)
class Task:
    """Players' rows and validation rows: features (rows x d) and classes 0..C-1."""

    x: np.ndarray
    y: np.ndarray
    vx: np.ndarray
    vy: np.ndarray

    @property
    def n(self) -> int:
        return len(self.x)

    @property
    def classes(self) -> int:
        return int(max(self.y.max(initial=0), self.vy.max(initial=0))) + 1


def split(rows: DataFrame, players: int, validation: int, least: int | None = None) -> Task:
    """The first rows by ``ord`` are players, the next validate; ``rows`` has ord, y and features f (array<double>).

    Where rows are too few for both, validation goes down to ``least`` (all of it unless given) before players do."""
    if players + validation > IN_PLAN:
        raise ValueError(f"more than {IN_PLAN} rows: group the players first")
    got = rows.select("ord", "y", "f").orderBy("ord").limit(players + validation).collect()
    players = min(players, max(1, len(got) - (validation if least is None else least)))
    f = np.array([r["f"] for r in got], np.float64).reshape(len(got), -1)
    y = np.array([r["y"] for r in got], np.int64)
    return Task(f[:players], y[:players], f[players:], y[players:])


# ---------------------------------------------------------------- accuracy of a block of coalitions (masks: B x n)


def centroid_accuracy(task: Task) -> Callable[[np.ndarray], np.ndarray]:
    """Nearest class mean; ties go to the lower class; classes without members are never named; no members: 0."""
    one = np.eye(task.classes)[task.y]

    def score(mask: np.ndarray) -> np.ndarray:
        count = mask @ one  # B x C
        total = np.einsum("bn,nc,nd->bcd", mask, one, task.x, optimize=True)
        mean = total / np.maximum(count, 1)[:, :, None]
        far = ((task.vx[None, :, None, :] - mean[:, None]) ** 2).sum(-1)  # B x V x C
        far = np.where(count[:, None, :] > 0, far, np.inf)
        return np.where(mask.any(1), (far.argmin(-1) == task.vy).mean(1), 0.0)

    return score


def neighbour_accuracy(task: Task, k: int = 5) -> Callable[[np.ndarray], np.ndarray]:
    """Majority of the k nearest members; ties in distance go to the lower player, in votes to the lower class."""
    far = ((task.vx[:, None] - task.x[None]) ** 2).sum(-1)
    order = np.argsort(far, axis=1, kind="stable")  # V x n
    near = np.eye(task.classes)[task.y[order]]  # V x n x C

    def score(mask: np.ndarray) -> np.ndarray:
        out = np.zeros(len(mask))
        for b, m in enumerate(mask):
            if m.any():
                own = m[order]
                votes = np.einsum("vn,vnc->vc", own * (np.cumsum(own, axis=1) <= k), near)
                out[b] = (votes.argmax(1) == task.vy).mean()
        return out

    return score


def svm_accuracy(task: Task, strength: float = 0.01, steps: int = 60) -> Callable[[np.ndarray], np.ndarray]:
    """Linear support vector machines, one class against the rest, by full subgradient steps on the regularised hinge
    loss from zero (so a coalition's accuracy is a function of the coalition alone). Features are scaled by all players'
    mean and spread. Classes without members are never named; no members: 0."""
    mean, spread = task.x.mean(0), task.x.std(0)
    spread = np.where(spread > 0, spread, 1.0)
    x = np.hstack([(task.x - mean) / spread, np.ones((task.n, 1))])
    vx = np.hstack([(task.vx - mean) / spread, np.ones((len(task.vx), 1))])
    one = np.eye(task.classes)[task.y]
    sign = 2 * one - 1

    d, classes = x.shape[1], task.classes
    wide = np.repeat(sign, BLOCK, axis=1)  # n x (class, coalition): products of all coalitions are one matrix product

    def score(mask: np.ndarray) -> np.ndarray:
        rows = len(mask)
        if rows > BLOCK:
            return np.concatenate([score(mask[at : at + BLOCK]) for at in range(0, rows, BLOCK)])
        if rows < BLOCK:  # always the same shape, so that sums are formed alike whatever the block
            mask = np.vstack([mask, np.zeros((BLOCK - rows, mask.shape[1]))])
        member = np.tile(mask.T, (1, classes)) * wide  # the signed class of members, 0 for the others
        size = np.tile(np.maximum(mask.sum(1), 1), classes)
        w = np.zeros((d, classes * BLOCK))
        for step in range(1, steps + 1):
            push = x.T @ np.where(wide * (x @ w) < 1, member, 0.0) / size  # members within the margin
            w += (push - strength * w) / (strength * (step + 1 / strength))
        z = (vx @ w).reshape(len(vx), classes, BLOCK)
        z = np.where((mask @ one > 0).T[None], z, -np.inf)
        return np.where(mask.any(1), (z.argmax(1) == task.vy[:, None]).mean(0), 0.0)[:rows]

    return score


def learned(name: str, task: Task, score: Callable[[np.ndarray], np.ndarray]) -> Game:
    """The game of a task under one of the accuracies above."""
    n = task.n

    def scored(mask: np.ndarray) -> np.ndarray:
        return np.concatenate([score(mask[at : at + BLOCK].astype(np.float64)) for at in range(0, len(mask), BLOCK)])

    def valued(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            u = np.zeros(len(frame))
            for at in range(0, len(frame), BLOCK):
                part = frame["members"].iloc[at : at + BLOCK]
                mask = np.zeros((len(part), n + 1))
                for row, ids in enumerate(part):
                    mask[row, ids] = 1.0
                u[at : at + BLOCK] = score(mask[:, 1:])
            yield frame.assign(u=u)

    return Game(name, n, lambda df: map_pandas(df, valued, StructType([*df.schema.fields, StructField("u", DoubleType())])), scored)


def precoalition(name: str, base: Game, group: list[int]) -> Game:
    """Players of ``base`` act in groups: ``group[i-1]`` (1..g) is the group of player i; a group brings all of its players."""
    if sorted(set(group)) != list(range(1, max(group) + 1)) or len(group) != base.n:
        raise ValueError("groups must be 1..g, one for each player")
    table = "array(" + ", ".join("array(" + ", ".join(str(i) for i, g in enumerate(group, 1) if g == k) + ")" for k in range(1, max(group) + 1)) + ")"

    def run(df: DataFrame) -> DataFrame:
        grown = df.withColumn("__groups", F.col("members")).withColumn("members", F.expr(f"array_sort(flatten(transform(filter(members, i -> i > 0), i -> element_at({table}, i))))"))
        return base.evaluate(grown).drop("members").withColumnRenamed("__groups", "members")

    return Game(name, max(group), run)


def decomposable(name: str, n: int, states: DataFrame, finish: str, key: tuple[str, ...] = ("run_id", "t")) -> Game:
    """A non-additive aggregate of members' facts: ``states`` (player, s0, s1, ...) are summable states, one row a
    player; ``finish`` is an SQL expression of the summed states, 0 where it is null. One shuffle by draw."""
    parts = [c for c in states.columns if c != "player"]

    def run(df: DataFrame) -> DataFrame:
        pairs = df.select(*key, F.explode("members").alias("player")).join(states, "player")
        done = pairs.groupBy(*key).agg(*[F.sum(c).alias(c) for c in parts]).select(*key, F.expr(finish).cast("double").alias("u"))
        return df.join(done, list(key), "left").withColumn("u", F.coalesce("u", F.lit(0.0)))

    return Game(name, n, run)


# ---------------------------------------------------------------- the experiments' tasks on the given tables


def per_mille(text: str, taken: str) -> str:
    """Share of some characters in a text, as a whole number of thousandths."""
    return f"CAST(floor(1000 * (length({text}) - length(translate({text}, '{taken}', ''))) / greatest(length({text}), 1)) AS DOUBLE)"


#: Whole-number features, so that sums and distances are exact in any order.
LANG_FEATURES = [per_mille("text", c) for c in ("e", "nr", "uo", " ")]
QUALITY_FEATURES = [per_mille("text", c) for c in ("0123456789", " ", ".,;:!?", "aeiou", "<>{}[]|", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "#@$%&*")] + ["CAST(floor(10 * ln(1 + length(text))) AS DOUBLE)", "CAST(size(array_distinct(split(text, ' '))) * 1000 div size(split(text, ' ')) AS DOUBLE)"]


def lang_rows(spark: SparkSession, sf: str) -> DataFrame:
    """Fifty documents of each of three languages, in hash order: the small three-class task's 150 rows."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").where("lang IN ('de', 'en', 'fr') AND text IS NOT NULL")
    near = docs.select("doc_id", "lang", F.expr("md5(CAST(doc_id AS STRING))").alias("ord"))
    first = near.withColumn("rn", F.row_number().over(Window.partitionBy("lang").orderBy("ord"))).where("rn <= 50")
    code = "array_position(array('de', 'en', 'fr'), lang) - 1"
    return docs.select("doc_id", "text").join(F.broadcast(first), "doc_id").select("ord", F.expr(code).cast("int").alias("y"), F.expr(f"array({', '.join(LANG_FEATURES)})").alias("f"))


def lang_task(spark: SparkSession, sf: str) -> Task:
    return split(lang_rows(spark, sf), 100, 50)


def quality_task(spark: SparkSession, sf: str, players: int = 600, validation: int = 99) -> Task:
    """Labelled documents in hash order with nine features: the two-class task's 699 rows (fewer in small tables)."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").where("text IS NOT NULL")
    labels = spark.read.parquet(f"{sf}/labels.parquet").where("quality IS NOT NULL").select("doc_id", "quality")
    chosen = labels.withColumn("ord", F.expr("md5(CAST(doc_id AS STRING))")).orderBy("ord").limit(players + validation)
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")
    return split(rows.select("ord", F.col("quality").alias("y"), F.expr(f"array({', '.join(QUALITY_FEATURES)})").alias("f")), players, validation)


def embedding_task(spark: SparkSession, sf: str) -> Task:
    """Vectors of three classes without signal: the flat game."""
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").where("label IN (0, 1, 2) AND embedding IS NOT NULL")
    return split(rows.select(F.expr("md5(CAST(vec_id AS STRING))").alias("ord"), F.col("label").alias("y"), F.expr("transform(embedding, e -> CAST(e AS DOUBLE))").alias("f")), 100, 50, 40)
