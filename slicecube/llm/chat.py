"""Chat formatting with cumulative-snapshot collapse.

A log often holds a conversation many times: once after each turn. Every prefix of a conversation gets a rolling hash
of its turns; a conversation whose whole hash is a proper prefix of another goes, as does a later exact repeat, and the
maximal ones are rendered.

Defined results: turns are ordered by turn, role and text, nulls first, and a turn row repeated whole counts once for
each time it stands there; a null role is rendered as "unknown" and a null text as an empty one, but neither equals the
written-out word or an empty text in the hashes; each row with a null conv_id is a conversation of its own; of equal
conversations the smallest conv_id stays (null first); texts of any length are hashed and rendered whole; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, table

#: How one turn is written out; fixed values of the common chat mark-up.
TURN = ("<|im_start|>", "\n", "<|im_end|>\n")


def collapse(turns: DataFrame) -> DataFrame:
    """Maximal conversations of (conv_id, turn, role, text): conv_id, turns array, n_turns, n_snapshots dropped for it."""
    rows = turns.select(F.struct(F.col("turn").cast("long").alias("turn"), "role", "text").alias("t"), F.col("conv_id").cast("long").alias("conv_id"))
    chats = rows.where("conv_id is not null").groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("turns"))
    chats = chats.union(rows.where("conv_id is null").select("conv_id", F.array("t")))
    # md5 of the hash so far and of the next turn; the marks keep null and empty apart
    step = "md5(concat(h, if(t.role is null, 'n', concat('r', md5(t.role))), if(t.text is null, 'n', concat('t', md5(t.text)))))"
    hashed = chats.withColumn(
        "prefixes",
        F.expr(f"aggregate(turns, named_struct('h', '', 'all', cast(array() as array<string>)), (a, t) -> transform(array(a.h), h -> named_struct('h', {step}, 'all', concat(a.all, array({step}))))[0]).all"),
    )
    kept = cut(hashed.select("conv_id", "turns", "prefixes", F.element_at("prefixes", -1).alias("whole"), F.size("turns").alias("n_turns")), "chats")
    proper = kept.select(F.explode(F.slice("prefixes", 1, F.col("n_turns") - 1)).alias("whole")).distinct()
    # equal conversations first: one group of copies is one row of partial aggregates for each task
    first = kept.groupBy("whole").agg(F.min(F.struct("conv_id")).alias("first"), F.count(F.lit(1)).alias("n_copies"))
    maximal = first.join(proper, "whole", "left_anti").select(F.col("first.conv_id").alias("keep"), F.col("whole").alias("kept_hash"), "n_copies")
    return kept.join(maximal, F.col("conv_id").eqNullSafe(F.col("keep")) & (F.col("whole") == F.col("kept_hash"))).dropDuplicates(["whole"]).select("conv_id", "turns", "n_turns", "n_copies")


def render(chats: DataFrame) -> DataFrame:
    """One text for each conversation."""
    start, mid, end = (f"'{x}'".replace("\n", "\\n") for x in TURN)
    text = F.expr(f"array_join(transform(turns, t -> concat({start}, coalesce(t.role, 'unknown'), {mid}, coalesce(t.text, ''), {end})), '')")
    return chats.select("conv_id", F.col("n_turns").cast("long").alias("n_turns"), "n_copies", text.alias("rendered"))


def op9_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return render(collapse(table(spark, sf_dir, "conversations")))


ORACLE_SQL = """
WITH named AS (SELECT *, coalesce('c' || conv_id, 'n' || row_number() OVER ()) AS name FROM conversations),
turns AS (
  SELECT name, conv_id, role, text, row_number() OVER (PARTITION BY name ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST) AS i
  FROM named),
said AS (SELECT name, conv_id, i, md5(concat(CASE WHEN role IS NULL THEN 'n' ELSE 'r' || md5(role) END, CASE WHEN text IS NULL THEN 'n' ELSE 't' || md5(text) END)) AS h,
  '<|im_start|>' || coalesce(role, 'unknown') || chr(10) || coalesce(text, '') || '<|im_end|>' || chr(10) AS shown FROM turns),
prefixes AS (SELECT name, i, string_agg(h, '' ORDER BY i) OVER (PARTITION BY name ORDER BY i) AS p FROM said),
whole AS (SELECT name, any_value(conv_id) AS conv_id, count(*) AS n_turns, string_agg(h, '' ORDER BY i) AS p, string_agg(shown, '' ORDER BY i) AS rendered FROM said GROUP BY name),
inner_prefixes AS (SELECT DISTINCT x.p FROM prefixes x JOIN whole w ON x.name = w.name AND x.i < w.n_turns),
ranked AS (SELECT *, row_number() OVER (PARTITION BY p ORDER BY conv_id NULLS FIRST) AS k, count(*) OVER (PARTITION BY p) AS n_copies FROM whole)
SELECT conv_id, n_turns, n_copies, rendered FROM ranked WHERE k = 1 AND p NOT IN (SELECT p FROM inner_prefixes)
"""
