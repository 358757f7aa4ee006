"""Exact deduplication by progressive refinement: length, then hash of a prefix, then hash of the whole text."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from coalval.llm.common import documents


def frequent(rows: DataFrame, key: str) -> DataFrame:
    """Rows whose key occurs at least twice. Counts are summed before their shuffle; a hot key's rows may be split."""
    again = rows.groupBy(key).agg(F.count(F.lit(1)).alias("seen")).where("seen > 1").select(key)
    return rows.join(again, key, "left_semi")


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", prefix: int = 256) -> DataFrame:
    """(id, keep_id, group_size, text_sha256) of the documents that have an equal.

    The first two levels move a few numbers for each row; whole texts are only hashed for groups that survive both.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    marks = docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).alias("id"), F.octet_length(text).alias("size"), F.xxhash64(F.substring(text, 1, prefix)).alias("head"))
    by_length = frequent(marks, "size")
    by_prefix = frequent(by_length.select("id", F.xxhash64("size", "head").alias("mark")), "mark").select("id")
    whole = docs.select(F.col(id_col).alias("id"), text.alias("body")).join(by_prefix, "id", "left_semi").select("id", F.sha2("body", 256).alias("text_sha256"))
    groups = whole.groupBy("text_sha256").agg(F.max("id").alias("keep_id"), F.count(F.lit(1)).alias("group_size")).where("group_size > 1")
    return whole.join(groups, "text_sha256").select("id", "keep_id", "group_size", "text_sha256")


def judged(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", prefix: int = 256) -> DataFrame:
    """``docs`` with text_sha256, keep_id, group_size and kept: joined by id and text, so a repeated id multiplies no row."""
    groups = exact_groups(docs, id_col, text_col, prefix).distinct().withColumnRenamed("id", id_col)
    rows = docs.withColumn("text_sha256", F.sha2(F.coalesce(F.col(text_col), F.lit("")), 256))
    out = rows.join(groups, [id_col, "text_sha256"], "left")
    rest = [F.col(c) for c in docs.columns if c not in (id_col, text_col) and "map" not in docs.schema[c].dataType.simpleString()]
    again = F.row_number().over(Window.partitionBy(id_col, "text_sha256").orderBy(F.xxhash64(F.lit(0), *rest)))
    keep: Column = F.coalesce("keep_id", id_col)
    out = out.withColumn("kept", F.col(id_col).isNull() | ((keep == F.col(id_col)) & (again == 1)))
    return out.withColumn("keep_id", keep).withColumn("group_size", F.coalesce("group_size", F.lit(1).cast("long")))


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", prefix: int = 256) -> DataFrame:
    """One row per document: id, keep_id, group_size and kept. Of equal texts the largest id stays.

    Null counts as empty text, so nulls and empty texts are equals. A row without id stands alone and stays (keep_id null).
    Rows that repeat one id are rows of their own: of equal ones with the largest id, one is kept; another text under
    the same id is judged by itself. An empty table gives an empty result. Other columns of ``docs`` are not read.
    """
    return judged(docs.select(id_col, text_col), id_col, text_col, prefix).select(id_col, "keep_id", "group_size", "kept")


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents that stay, with all their columns, as ``exact_dedup`` says."""
    rest = [c for c in docs.columns if c not in (id_col, text_col)]  # in a struct: names may clash
    kept = judged(docs.select(id_col, text_col, F.struct(*rest, F.lit(0).alias("__")).alias("rest")), id_col, text_col).where("kept")
    return kept.select(*[F.col(c) if c in (id_col, text_col) else F.col("rest").getField(c).alias(c) for c in docs.columns])


def op1_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(documents(spark, sf_dir).select("doc_id", "text")).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")
