"""Line deduplication by winnowing over line hashes.

A run of at least `run` lines that stands anywhere earlier in the corpus (smaller doc_id, or further up in the same
document) is deleted. Each document's line hashes are winnowed: the smallest of every `run` neighbouring hashes is kept,
so two equal runs share a kept hash at the same place. Kept hashes found once in the corpus end there. Around the others
the match is extended to both sides: every window of `run` lines over the kept line gets its 128-bit content hash, and
all but the first window of a content are deleted. No pairs of documents are formed, so a line that a third of the rows share costs one partial aggregate for each task.

With `long`, a single line of at least so many words is a run too. Such lines meet by their own content hash, in the same
tables as the windows. op6 takes runs of lines only, as its SQL says; the pipeline's stage takes LONG.

Defined results: a null text stays null and has no lines; an empty text is one empty line; lines end at a line feed and
are compared as they are, so two empty lines in a row are a run like any other; a text of any length is split whole; a document with fewer than `run` lines stays whole (but for long lines); rows that repeat both id and text are one
document and get the same result; null ids come first; other columns stay, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, table, text_key

RUN = 2
#: Words of a line that counts by itself.
LONG = 50


def repeated_lines(docs: DataFrame, run: int = RUN, long: int | None = None) -> DataFrame:
    """Positions (from 0) of lines to delete: doc_id, key_a, key_b, drop array<int>."""
    # b: pairs of hashes of each line; i: a line's place in its document
    hashed = docs.where("text is not null").select(
        "doc_id", *text_key("text"), F.expr("transform(split(text, '\\n', -1), l -> named_struct('a', xxhash64(l), 'b', xxhash64('line', l)))").alias("lines")
    ).where(F.size("lines") >= run)
    minima = f"""array_distinct(transform(sequence(0, size(lines) - {run}), i ->
        array_min(transform(sequence(i, i + {run - 1}), j -> named_struct('a', lines[j].a, 'j', j)))))"""
    picked = hashed.select("doc_id", "key_a", "key_b", F.size("lines").alias("n"), "lines", F.expr(minima).alias("picks"))
    # the kept hash and the lines around it that its windows cover
    around = f"transform(picks, p -> named_struct('a', p.a, 'lo', greatest(0, p.j - {run - 1}), 'near', slice(lines, greatest(0, p.j - {run - 1}) + 1, least(n, p.j + {run}) - greatest(0, p.j - {run - 1}))))"
    kept = cut(picked.select("doc_id", "key_a", "key_b", F.explode(F.expr(around)).alias("p")).select("doc_id", "key_a", "key_b", "p.*").distinct(), "lines")
    common = kept.groupBy("a").agg(F.count(F.lit(1)).alias("times")).where("times > 1").select("a")
    common = cut(common, "common-lines")  # apart from the join, which can then split a line that many documents share
    windows = (
        kept.join(common, "a", "left_semi")
        .select("doc_id", "key_a", "key_b", "lo", "near", F.explode(F.expr(f"sequence(0, size(near) - {run})")).alias("k"))
        .selectExpr("doc_id", "key_a", "key_b", "lo + k as start", f"xxhash64(slice(near, k + 1, {run}).a) as wa", f"xxhash64(slice(near, k + 1, {run}).b) as wb")
        .distinct()
    ).withColumn("span", F.lit(run))
    if long:
        # words are parted by blanks; a shorter line than its words and blanks can't have so many
        each = docs.where("text is not null").select("doc_id", *text_key("text"), F.posexplode(F.split("text", "\n", -1)).alias("start", "l"))
        each = each.where((F.length("l") >= 2 * long - 1) & (F.regexp_count("l", F.lit(r"\S+")) >= long))
        one = each.selectExpr("doc_id", "key_a", "key_b", "start", "xxhash64('long', l) as wa", "xxhash64('long line', l) as wb", "1 as span").distinct()
        windows = windows.unionByName(one)
    windows = cut(windows, "line-windows")
    at = F.struct("doc_id", "key_a", "key_b", "start")
    first = windows.groupBy("wa", "wb").agg(F.min(at).alias("first"), F.count(F.lit(1)).alias("times")).where("times > 1").select("wa", "wb", "first")
    first = cut(first, "first-windows")
    later = windows.join(first, ["wa", "wb"]).where(~F.col("first").eqNullSafe(at))
    return later.groupBy("doc_id", "key_a", "key_b").agg(F.collect_set(F.struct("start", "span")).alias("starts")).selectExpr(
        "doc_id", "key_a", "key_b", f"array_distinct(flatten(transform(starts, s -> sequence(s.start, s.start + s.span - 1)))) as drop"
    )


def dedup_lines(docs: DataFrame, run: int = RUN, text: str = "text", doc_id: str = "doc_id", long: int | None = None) -> DataFrame:
    """row (docs' columns as a struct, so that no name can clash), text less its later repeated runs (and long lines), n_lines, n_removed."""
    packed = docs.select(F.struct(*docs.columns).alias("row"))
    ids, texts = F.col(f"row.{doc_id}"), F.col(f"row.{text}")
    drop = repeated_lines(packed.select(ids.alias("doc_id"), texts.alias("text")), run, long)
    a, b = text_key(texts)
    match = F.col("doc_id").eqNullSafe(ids) & (F.col("key_a") == a) & (F.col("key_b") == b)
    joined = packed.join(drop.hint("shuffle_hash"), match, "left")
    # only documents that lose lines are split and put together again
    kept = F.filter(F.split(texts, "\n", -1), lambda x, i: ~F.array_contains(F.col("drop"), i))
    left = F.when(F.col("drop").isNull(), texts).otherwise(F.array_join(kept, "\n"))
    n_lines = F.coalesce(F.length(texts) - F.length(F.replace(texts, F.lit("\n"))) + 1, F.lit(0)).cast("long")
    removed = F.when(F.col("drop").isNull(), 0).otherwise(F.size("drop")).cast("long")
    return joined.select("row", left.alias("text"), n_lines.alias("n_lines"), removed.alias("n_removed"))


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return dedup_lines(docs).select("row.doc_id", "text", "n_lines", "n_removed")


ORACLE_SQL = f"""
WITH docs AS (SELECT DISTINCT doc_id, text, string_split(text, chr(10)) AS ls FROM documents),
lines AS (SELECT doc_id, md5(text) AS k, unnest(ls) AS l, generate_subscripts(ls, 1) AS i, len(ls) AS n FROM docs WHERE text IS NOT NULL),
windows AS (SELECT doc_id, k, i, list(md5(l)) OVER w AS c FROM lines WINDOW w AS (PARTITION BY doc_id, k ORDER BY i ROWS BETWEEN CURRENT ROW AND {RUN - 1} FOLLOWING)),
later AS (SELECT doc_id, k, i FROM (SELECT *, row_number() OVER (PARTITION BY c ORDER BY doc_id NULLS FIRST, k, i) AS r FROM windows WHERE len(c) = {RUN}) WHERE r > 1),
dropped AS (SELECT DISTINCT doc_id, k, i + s AS i FROM later, range({RUN}) t(s)),
marked AS (SELECT x.doc_id, x.k, x.i, x.l, d.i IS NOT NULL AS gone FROM lines x LEFT JOIN dropped d ON x.doc_id IS NOT DISTINCT FROM d.doc_id AND x.k = d.k AND x.i = d.i),
made AS (SELECT doc_id, k, coalesce(string_agg(l, chr(10) ORDER BY i) FILTER (WHERE NOT gone), '') AS text, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_removed FROM marked GROUP BY ALL)
SELECT d.doc_id, m.text, coalesce(m.n_lines, 0) AS n_lines, coalesce(m.n_removed, 0) AS n_removed
FROM documents d LEFT JOIN made m ON d.doc_id IS NOT DISTINCT FROM m.doc_id AND md5(d.text) = m.k
"""
