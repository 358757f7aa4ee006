"""Chat formatting: every participant's view of a dialogue, with that speaker as the assistant."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from coalval.llm.common import Settled, documents

#: Turns of a row (a longer dialogue is several rows), and earlier turns shown again before a row that isn't the first.
PART, CONTEXT = 256, 16


def runs(rows: DataFrame) -> DataFrame:
    """Rows of conversations with over PART turns, with ``part``: runs of PART neighbours by (turn, role, text).

    Equal rows are counted first and ranks come from ranges of the order, so no task has a whole hot conversation to sort.
    The ranges are settled: drawn again, they could differ between counts and rows.
    """
    copies = rows.groupBy("conv_id", "turn", "role", "text").agg(F.count(F.lit(1)).alias("copies"))
    ranges = Settled(rows.sparkSession)(copies.repartitionByRange("conv_id", "turn", "role", "text").withColumn("range", F.spark_partition_id()))
    before = ranges.groupBy("conv_id", "range").agg(F.sum("copies").alias("here"))
    before = before.select("conv_id", "range", (F.sum("here").over(Window.partitionBy("conv_id").orderBy("range")) - F.col("here")).alias("before"))
    upto = F.sum("copies").over(Window.partitionBy("conv_id", "range").orderBy("turn", "role", "text").rowsBetween(Window.unboundedPreceding, 0))
    first = ranges.withColumn("first", upto - F.col("copies")).join(before, ["conv_id", "range"])
    each = first.withColumn("place", F.explode(F.expr("sequence(before + first, before + first + copies - 1)")))
    return each.select("conv_id", "turn", "role", "text", F.expr(f"place div {PART}").alias("part"))


def rotate(turns: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """One row for each conversation, participant and PART turns of it: (conv_id, perspective, part, n_turns, text, mask).

    The participant's turns are the assistant's, others are users with their names, system turns stay; ``mask`` has
    [start, stop) of the characters that teach: the contents of the assistant's turns. Turns are in the order turn, role,
    text (ties are equal rows). A dialogue of up to PART turns is one row; a longer one is cut into runs of PART neighbours,
    and a row that is not the first begins with the CONTEXT turns before it, which don't teach again and aren't in n_turns.
    Texts and names can't forge a turn: ``<|`` in them becomes ``< |``.

    Null role: ``unknown``; null text: empty; null turn: first. Rows without conversation are left out. System alone is no
    participant, so a conversation of system turns only has no row. An empty table gives an empty result. Other columns are
    not read.
    """
    safe = lambda c, other: F.replace(F.coalesce(F.col(c), F.lit(other)), F.lit("<|"), F.lit("< |"))
    rows = turns.select(F.col(conv_col).alias("conv_id"), F.coalesce(F.col(turn_col), F.lit(-1)).cast("long").alias("turn"), safe(role_col, "unknown").alias("role"), safe(text_col, "").alias("text")).where("conv_id IS NOT NULL")
    size = rows.groupBy("conv_id").agg(F.count(F.lit(1)).alias("n"))
    turns_of = F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("t")
    none = F.expr("filter(t, x -> false)").alias("earlier")
    whole = rows.join(size.where(f"n <= {PART}"), "conv_id").groupBy("conv_id").agg(turns_of).select("conv_id", F.lit(0).cast("long").alias("part"), "t", none)
    long = runs(rows.join(size.where(f"n > {PART}"), "conv_id").drop("n")).groupBy("conv_id", "part").agg(turns_of)
    # the part before has PART turns, so its last CONTEXT are all that come before
    tails = long.select("conv_id", (F.col("part") + 1).alias("part"), F.slice("t", F.greatest(F.size("t") - CONTEXT, F.lit(0)) + 1, CONTEXT).alias("tail"))
    pieces = long.join(tails, ["conv_id", "part"], "left").select("conv_id", "part", "t", F.coalesce("tail", none).alias("earlier"))
    who = rows.where("role <> 'system'").select("conv_id", F.col("role").alias("perspective")).distinct()
    seen = whole.unionByName(pieces).join(who, "conv_id").withColumn("n_turns", F.size("t").cast("long"))
    message = """transform({0}, x -> named_struct('own', {1} AND x.role = perspective,
        'head', CASE WHEN x.role = perspective THEN '<|assistant|>\n' WHEN x.role = 'system' THEN '<|system|>\n' ELSE concat('<|user name=', x.role, '|>\n') END, 'body', x.text))"""
    shown = seen.withColumn("t", F.expr(f"concat({message.format('earlier', 'false')}, {message.format('t', 'true')})"))
    tail = "'\n<|end|>\n'"
    # one pass over the turns carries the place and the spans so far
    spans = f"""aggregate(t, named_struct('at', 0, 'out', CAST(array() AS array<struct<start:int,stop:int>>)), (s, x) -> named_struct('at', s.at + length(x.head) + length(x.body) + length({tail}),
        'out', if(x.own, array_append(s.out, named_struct('start', s.at + length(x.head), 'stop', s.at + length(x.head) + length(x.body))), s.out)), s -> s.out)"""
    return shown.select("conv_id", "perspective", "part", "n_turns", F.expr(f"array_join(transform(t, x -> concat(x.head, x.body, {tail})), '')").alias("text"), F.expr(spans).alias("mask"))


def op6_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    view = rotate(documents(spark, sf_dir, "conversations"))
    return view.withColumn("mask", F.expr("array_join(transform(mask, m -> concat(m.start, '-', m.stop)), ',')"))


OP6_SQL = f"""
WITH t AS (SELECT conv_id, coalesce(turn, -1) AS turn, replace(coalesce(role, 'unknown'), '<|', '< |') AS role, replace(coalesce(text, ''), '<|', '< |') AS text FROM conversations WHERE conv_id IS NOT NULL),
s AS (SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) - 1 AS place, count(*) OVER (PARTITION BY conv_id) AS n FROM t),
v AS (SELECT *, place // {PART} AS part, true AS own FROM s UNION ALL SELECT *, place // {PART} + 1, false FROM s WHERE place % {PART} >= {PART - CONTEXT} AND (place // {PART} + 1) * {PART} < n),
w AS (SELECT DISTINCT conv_id, role AS perspective FROM t WHERE role <> 'system'),
h AS (SELECT *, CASE WHEN role = perspective THEN '<|assistant|>' || chr(10) WHEN role = 'system' THEN '<|system|>' || chr(10) ELSE '<|user name=' || role || '|>' || chr(10) END AS head FROM v JOIN w USING (conv_id)),
p AS (SELECT *, head || text || chr(10) || '<|end|>' || chr(10) AS msg FROM h),
q AS (SELECT *, sum(length(msg)) OVER (PARTITION BY conv_id, perspective, part ORDER BY place) - length(msg) AS pos FROM p)
SELECT conv_id, perspective, CAST(part AS BIGINT) AS part, count(*) FILTER (own) AS n_turns, string_agg(msg, '' ORDER BY place) AS text,
 coalesce(string_agg(CAST(pos + length(head) AS VARCHAR) || '-' || CAST(pos + length(head) + length(text) AS VARCHAR), ',' ORDER BY place) FILTER (own AND role = perspective), '') AS mask
FROM q GROUP BY conv_id, perspective, part
"""
