"""The experiments' games on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from coalval import games


def table(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


#: The worked game of three players: mask -> utility (fixed values).
TOY3 = [(0, 0.0), (1, 1.0), (2, 2.0), (4, 3.0), (3, 4.0), (5, 5.0), (6, 6.0), (7, 11.0)]


def toy3(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(TOY3, "mask long, u double")


def vote_nation(spark: SparkSession, sf: str) -> games.Game:
    count = table(spark, sf, "customer").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("weight"))
    rows = table(spark, sf, "nation").join(count, F.col("n_nationkey") == F.col("c_nationkey"), "left").select((F.col("n_nationkey") + 1).alias("player"), F.coalesce("weight", F.lit(0)).alias("weight"))
    return games.quorum("vote_nation", games.numbers(rows))


def vote51_weights(spark: SparkSession, sf: str) -> list[int]:
    top = table(spark, sf, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "o_custkey").limit(51)
    return [r["n"] for r in top.collect()]


def airport_size(spark: SparkSession, sf: str) -> int:
    """Players of the airport workload: 1,000, or all parts of a smaller table."""
    return min(1000, table(spark, sf, "part").count())


def airport_players(spark: SparkSession, sf: str, n: int) -> DataFrame:
    rows = table(spark, sf, "part").select("p_retailprice", "p_partkey").orderBy("p_retailprice", "p_partkey").limit(n)
    return rows.withColumn("player", F.row_number().over(Window.orderBy("p_retailprice", "p_partkey"))).withColumn("cost", F.col("player").cast("double"))


def region_reach(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "orders").select("o_custkey", "o_orderdate").join(table(spark, sf, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    rows = rows.join(F.broadcast(table(spark, sf, "nation").select("n_nationkey", "n_regionkey")), F.col("c_nationkey") == F.col("n_nationkey"))
    return rows.select((F.col("n_regionkey") + 1).cast("int").alias("player"), F.col("o_orderdate").alias("item")).distinct()


def event_reach(spark: SparkSession, sf: str) -> DataFrame:
    rows = table(spark, sf, "events")
    names = F.array(*[F.lit(x) for x in ("click", "error", "purchase", "signup", "view")])
    return rows.select(F.array_position(names, F.col("event_type")).cast("int").alias("player"), F.struct("user_id", F.to_date("ts").alias("day")).alias("item")).distinct()
