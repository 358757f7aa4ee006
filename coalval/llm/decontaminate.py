"""Benchmark decontamination: a set of normalised n-grams of the test items, scanned over token windows.

The set of hashes goes with the task (a broadcast) only if the items have at most ``max_grams`` of them; beyond that the
windows are matched by a shuffled join. A hit by hash is verified by its words.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coalval.llm.common import documents

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Characters that separate words after A-Z are lower-cased (fixed values of the contract).
SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
PIECES = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+|[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"


def words(text_col: str):
    return F.array_remove(F.split(F.translate(F.coalesce(F.col(text_col), F.lit("")), UPPER, LOWER), SEPARATORS), "")


def benchmark_grams(bench: DataFrame, n: int, item_col: str, text_col: str) -> DataFrame:
    """(item, len, gram, h): each item's windows of n words; an item of fewer words, but not none, is one window."""
    items = bench.select(F.col(item_col).cast("string").alias("item"), words(text_col).alias("w")).where("size(w) > 0")
    at = items.selectExpr("item", "w", f"least({n}, size(w)) AS len").selectExpr("item", "len", "explode(transform(sequence(1, size(w) - len + 1), i -> slice(w, i, len))) AS g")
    return at.selectExpr("item", "len", "array_join(g, ' ') AS gram", "xxhash64(g) AS h").distinct()


def contamination(docs: DataFrame, bench: DataFrame, n: int = 13, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", max_grams: int = 50_000) -> DataFrame:
    """One row per document: id, n_words, hits (distinct places of hit words), n_hit, items (sorted), contaminated.

    Contaminated: n_hit > 0 and 20 * n_hit >= n_words. Null and empty texts have no words and are clean; so is
    everything if the benchmark is empty. Rows that share an id (or have none) count as one document; equal items
    are all named. Other columns are not read.
    """
    grams = benchmark_grams(bench, n, item_col, item_text)
    known = grams.select("len", "h").distinct().limit(max_grams + 1).collect()  # bounded
    tokens = docs.select(F.col(id_col).alias("id"), words(text_col).alias("w"))
    lengths = sorted({r["len"] for r in known})
    small = len(known) <= max_grams
    if not small:
        lengths = sorted(r["len"] for r in grams.select("len").distinct().collect())  # at most n
    found = []
    for size in lengths:
        test = ""
        if small:
            test = f", z -> z.h IN ({', '.join(f'{r["h"]}L' if r['h'] > -(1 << 63) else '(-9223372036854775807L - 1L)' for r in known if r['len'] == size)})"
        every = f"transform(if(size(v) < {size}, array(), sequence(1, size(v) - {size} + 1)), i -> named_struct('at', i, 'len', {size}, 'h', xxhash64(slice(v, i, {size}))))"
        found.append(f"filter({every}{test})" if small else every)
    hits = "concat(" + ", ".join(found) + ")" if found else "CAST(array() AS array<struct<at:int,len:int,h:bigint>>)"
    hits = hits.replace("array(),", "CAST(array() AS array<int>),")
    # transform over a one-element array binds the words, so that they are split once
    spelled = f"transform({hits}, z -> named_struct('at', z.at, 'len', z.len, 'gram', array_join(slice(v, z.at, z.len), ' ')))"
    per = tokens.selectExpr("id", f"element_at(transform(array(w), v -> named_struct('n_words', CAST(size(v) AS bigint), 'hits', {spelled})), 1) AS r")
    rows = per.selectExpr("id", "r.n_words AS n_words", "explode_outer(r.hits) AS hit").selectExpr("id", "n_words", "hit.at AS at", "hit.len AS len", "hit.gram AS gram")
    named = grams.groupBy("gram").agg(F.collect_set("item").alias("named"))
    rows = rows.join(F.broadcast(named) if small else named, "gram", "left")
    out = rows.groupBy("id").agg(F.max("n_words").alias("n_words"), F.collect_set(F.when(F.col("named").isNotNull(), F.struct("at", "len"))).alias("spans"), F.array_sort(F.array_distinct(F.flatten(F.collect_set("named")))).alias("items"))
    out = out.selectExpr("id", "n_words", "items", "array_sort(array_distinct(flatten(transform(spans, s -> sequence(s.at, s.at + s.len - 1))))) AS hits")
    out = out.selectExpr(f"id AS `{id_col}`", "n_words", "hits", "CAST(size(hits) AS bigint) AS n_hit", "items")
    return out.withColumn("contaminated", F.expr("n_hit > 0 AND 20 * n_hit >= n_words"))


def decontaminate(docs: DataFrame, bench: DataFrame, mode: str = "documents", id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """``documents``: contaminated documents go. ``spans``: every hit word goes, with what separates it from the next.

    All columns of ``docs`` stay.
    """
    if mode not in ("documents", "spans"):
        raise ValueError("mode must be 'documents' or 'spans'")
    found = contamination(docs, bench, id_col=id_col, text_col=text_col, **how)
    if mode == "documents":
        return docs.join(found.where("contaminated").select(id_col), id_col, "left_anti").select(*docs.columns)
    hit = found.where("n_hit > 0").select(id_col, F.col("hits").alias("__hits"))
    pieces = F.regexp_extract_all(F.col(text_col), F.lit(PIECES), F.lit(0))
    cut = docs.join(hit, id_col, "left").withColumn("__p", F.when(F.col("__hits").isNotNull(), pieces))
    # words and separators alternate: piece i belongs to word (i + 2 - lead) div 2, where lead is 1 if a separator comes first
    kept = F.expr(r"array_join(filter(__p, (x, i) -> NOT array_contains(__hits, CAST((i + 2 - if(__p[0] RLIKE '^[0-9A-Za-z\\x80-\\x{10FFFF}]', 0, 1)) div 2 AS int))), '')")
    return cut.withColumn(text_col, F.when(F.col("__hits").isNull(), F.col(text_col)).otherwise(kept)).select(*docs.columns)


def op3_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = contamination(documents(spark, sf_dir), documents(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated")
