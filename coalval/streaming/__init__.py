"""Progressive estimates and attribution over event streams."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coalval.weights import SizeWeights


def stream_cells(samples: DataFrame) -> DataFrame:
    """Cells (player, stratum, cnt, sum_u, sum_u2) of a stream of evaluated draws, for output mode update or complete."""
    rows = samples.select("stratum", "u", F.explode("members").alias("player"))
    return rows.groupBy("player", "stratum").agg(F.count(F.lit(1)).alias("cnt"), F.sum("u").alias("sum_u"), F.sum(F.col("u") * F.col("u")).alias("sum_u2"))


def stream_reach(events: DataFrame, late: str = "1 hour", width: str = "1 day") -> DataFrame:
    """(window, event_type, users): approximate users that each type reaches in each window; late rows go by watermark."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", width), "event_type").agg(F.approx_count_distinct("user_id").alias("users"))


def shared_path(spark: SparkSession, kind: str) -> str:
    """A new path below spark.checkpoint.dir, which all executors see; a local one only where that is unset (tests)."""
    top = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir() or "file://" + tempfile.mkdtemp(prefix="coalval-")
    return f"{top}/{kind}-{uuid.uuid4().hex}"


def file_stream(spark: SparkSession, sf: str, name: str) -> DataFrame:
    """A table's files as a stream. Times without zone become the same times in UTC, as watermarks need instants."""
    schema = spark.read.parquet(f"{sf}/{name}.parquet").schema
    rows = spark.readStream.schema(schema).parquet(f"{sf}/{name}.parquet*")
    instant = "timestamp_seconds(0) + (`{0}` - TIMESTAMP_NTZ'1970-01-01 00:00:00') AS `{0}`"
    return rows.selectExpr(*[instant.format(f.name) if f.dataType.typeName() == "timestamp_ntz" else f"`{f.name}`" for f in schema])


def drained(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """What is there by now goes through the stream in micro-batches, then it stops. ``complete``: the last batch's whole
    result (as large as its groups); ``append``: all batches' rows."""
    spark = stream.sparkSession
    path, state = shared_path(spark, "stream"), shared_path(spark, "state")
    write = "overwrite" if mode == "complete" else "append"
    query = stream.writeStream.outputMode(mode).option("checkpointLocation", state).foreachBatch(lambda df, _: df.write.mode(write).parquet(path)).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def window_attribution(events: DataFrame, names: tuple[str, ...], width: str = "1 day", late: str = "1 hour") -> DataFrame:
    """(start, player, phi): Shapley values of event types in each window, for a stream or a batch of events. A coalition's
    utility is the number of distinct (user, hour) that its types reach.

    The stream's state holds, for each window, user and hour, the set of types as a bit mask; ``attribute`` turns a result of
    it into values.
    """
    code = F.array_position(F.array(*[F.lit(x) for x in names]), F.col("event_type"))
    rows = events.withWatermark("ts", late) if events.isStreaming else events
    rows = rows.where(F.col("event_type").isin(*names)).select("ts", "user_id", F.date_trunc("hour", "ts").alias("hour"), F.expr("1L").alias("one"), code.cast("int").alias("player"))
    return rows.groupBy(F.window("ts", width).alias("w"), "user_id", "hour").agg(F.bit_or(F.expr("shiftleft(one, player - 1)")).alias("who"))


def attribute(state: DataFrame, n: int, p: SizeWeights | None = None) -> DataFrame:
    """(start, player, phi) from ``window_attribution``'s masks: items with the same mask count at once."""
    p = p or SizeWeights.shapley(n)
    groups = state.groupBy(F.col("w.start").alias("start"), "who").agg(F.count(F.lit(1)).alias("items"))
    # an item that s players reach is worth, to each of them, the mass of coalitions that hold none of the others
    share = F.broadcast(state.sparkSession.createDataFrame([(s, _alone(p, s)) for s in range(1, n + 1)], "s int, g double"))
    each = groups.withColumn("s", F.expr("CAST(bit_count(who) AS int)")).join(share, "s")
    each = each.select("start", "items", "g", F.explode(F.expr(f"filter(sequence(1, {n}), i -> (who & shiftleft(1L, i - 1)) <> 0)")).alias("player"))
    return each.groupBy("start", "player").agg(F.sum(F.expr("items * g")).alias("phi"))


def _alone(p: SizeWeights, s: int) -> float:
    """Value to one of s players of an item that any of them reaches: the weight of coalitions without the s - 1 others."""
    import math

    n = p.n
    return math.fsum(p.p[k] * math.comb(n - s, k) / math.comb(n - 1, k) for k in range(n - s + 1))
