"""Benchmark decontamination by winnowing.

A window of an item is WINDOW consecutive words. Of every WINDOW - GRAM + 1 neighbouring hashes of GRAM words the
smallest is a fingerprint, in documents and in items, so a window that both hold has a fingerprint at the same place in
both. Documents are read once: a bitmap of the items' fingerprints lets through the few that may be shared, each with
the words around it; these are joined with the items' fingerprints, extended to both sides, and compared word for word
with the windows of the items.

Items of fewer words are windows by themselves and are found by the hash of just as many words. Defined results: null
and empty texts have no words; items without words are never found; items with a null id count as "null"; rows that
repeat a doc_id get each its own result, from its own text; an empty benchmark contaminates nothing; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import LOWER, UPPER, cut, small, table, text_key

WINDOW, GRAM = 10, 5
#: Words of the contract with A-Z still in upper case.
WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
#: A packed fingerprint holds a hash in its upper bits and a place modulo 2**PLACE in its lower ones.
PLACE = 24
MAX_BITS = 1 << 24


def words_sql(text: str) -> str:
    """Words of a text with A-Z in lower case."""
    return f"transform(regexp_extract_all(coalesce({text}, ''), r'{WORD}', 0), x -> if(lower(x) = x, x, translate(x, '{UPPER}', '{LOWER}')))"


def fingerprints_sql(words: str) -> str:
    """Packed fingerprints of an array of at least WINDOW words; let-bound, so that nothing is hashed twice."""
    spread, mask = WINDOW - GRAM + 1, (1 << PLACE) - 1
    grams = f"transform(sequence(1, size({words}) - {GRAM - 1}), i -> (xxhash64(slice({words}, i, {GRAM})) & {-mask - 1}L) | (i & {mask}))"
    minima = f"transform(sequence(1, size(g) - {spread - 1}), i -> array_min(slice(g, i, {spread})))"
    return f"if(size({words}) < {WINDOW}, cast(array() as array<bigint>), transform(array({grams}), g -> array_distinct({minima}))[0])"


def short_sql(words: str, n: int) -> str:
    """Packed hashes of every n words, for items of n words."""
    mask = (1 << PLACE) - 1
    return f"if(size({words}) < {n}, cast(array() as array<bigint>), transform(sequence(1, size({words}) - {n - 1}), i -> (xxhash64({n}, slice({words}, i, {n})) & {-mask - 1}L) | (i & {mask})))"


def item_windows(benchmark: DataFrame) -> DataFrame:
    """(window array<string>, n, item_id string), each pair once."""
    words = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("null")).alias("item_id"), F.expr(words_sql("text")).alias("w")).where("size(w) > 0")
    cuts = f"if(size(w) < {WINDOW}, array(w), transform(sequence(1, size(w) - {WINDOW - 1}), i -> slice(w, i, {WINDOW})))"
    return words.select("item_id", F.explode(F.expr(cuts)).alias("window")).distinct().withColumn("n", F.size("window"))


def item_fingerprints(windows: DataFrame) -> DataFrame:
    """(hash, n): hashes without a place, and the words of the windows they are for."""
    full = windows.where(f"n = {WINDOW}").select(F.explode(F.expr(fingerprints_sql("window"))).alias("p"), "n")
    short = windows.where(f"n < {WINDOW}").select(F.expr(f"xxhash64(n, window) & {-(1 << PLACE)}L").alias("p"), "n")
    return full.union(short).select(F.shiftright("p", PLACE).alias("hash"), "n").distinct()


def bitmap(prints: DataFrame, bits: int) -> DataFrame:
    """One row: a bitmap of the hashes as an array of bits / 64 longs; its size doesn't depend on the documents."""
    marked = prints.select(F.expr(f"cast(shiftright(hash & {bits - 1}, 6) as int)").alias("at"), F.expr("shiftleft(1L, cast(hash & 63 as int))").alias("bit"))
    cells = marked.groupBy("at").agg(F.bit_or("bit").alias("cell"))
    every = prints.sparkSession.range(bits // 64).select(F.col("id").cast("int").alias("at"))
    return every.join(cells, "at", "left").agg(F.sort_array(F.collect_list(F.struct("at", F.coalesce("cell", F.lit(0)).alias("cell")))).alias("c")).select(F.col("c.cell").alias("bitmap"))


def contamination(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """For each row of docs (doc_id, text): doc_id, key_a, key_b, n_words, n_hit, n_items, items_sha256, contaminated."""
    windows = cut(item_windows(benchmark), "item-windows")
    prints = cut(item_fingerprints(windows), "item-prints")
    n_prints = prints.count()
    lengths = sorted(r.n for r in windows.select("n").distinct().where(f"n < {WINDOW}").collect())  # at most WINDOW - 1 values
    bits = min(MAX_BITS, 1 << max(12, (64 * max(1, n_prints)).bit_length()))
    cells = bitmap(prints, bits)

    after = WINDOW - 1
    # places of more than 2**PLACE words back stand for several words; all of them are looked at
    places = f"sequence(if(p & {(1 << PLACE) - 1} = 0, {1 << PLACE}, p & {(1 << PLACE) - 1}), size(w), {1 << PLACE})"
    found = [(WINDOW, GRAM, fingerprints_sql("w"))] + [(n, n, short_sql("w", n)) for n in lengths]
    each = [
        f"""transform(filter({got}, p -> (m[cast(shiftright(shiftright(p, {PLACE}) & {bits - 1}, 6) as int)] & shiftleft(1L, cast(shiftright(p, {PLACE}) & 63 as int))) != 0),
        p -> named_struct('hash', shiftright(p, {PLACE}), 'n', {n}, 'near', transform({places}, i -> named_struct('lo', greatest(1, i - {n - gram}), 'words',
          slice(w, greatest(1, i - {n - gram}), i + {n} - greatest(1, i - {n - gram}))))))"""
        for n, gram, got in found
    ]
    pick = f"transform(array({words_sql('text')}), w -> named_struct('n_words', size(w), 'near', concat({', '.join(each)})))[0]"
    read = (
        docs.select("doc_id", "text", cells.scalar().alias("bitmap"))  # a scalar subquery: one value of at most MAX_BITS bits
        .selectExpr("doc_id", "bitmap", "text", *[f"xxhash64({x}coalesce(text, '')) as key_{k}" for k, x in (("a", ""), ("b", "'b', "))])
        .select("doc_id", "key_a", "key_b", F.expr(pick.replace("m[", "bitmap[")).alias("got"))
        .select("doc_id", "key_a", "key_b", F.col("got.n_words").cast("long").alias("n_words"), "got.near")
    )
    read = cut(read, "document-prints")
    near = read.select("key_a", "key_b", F.explode("near").alias("x")).select("key_a", "key_b", "x.hash", "x.n", F.explode("x.near").alias("y"))
    near = near.join(small(prints), ["hash", "n"], "left_semi").select("key_a", "key_b", "n", "y.lo", "y.words")
    cuts = near.select("key_a", "key_b", "n", "lo", F.posexplode(F.expr("if(size(words) < n, cast(array() as array<array<string>>), transform(sequence(1, size(words) - n + 1), i -> slice(words, i, n)))")).alias("k", "window"))
    known = windows.select("window").distinct()
    hits = cuts.join(small(known), "window").selectExpr("key_a", "key_b", "lo + k as start", "n", "window").distinct()
    hits = cut(hits, "hits")
    covered = hits.groupBy("key_a", "key_b").agg(F.collect_set(F.struct("start", "n")).alias("runs")).selectExpr(
        "key_a", "key_b", "cast(size(array_distinct(flatten(transform(runs, r -> sequence(r.start, r.start + r.n - 1))))) as long) as n_hit"
    )
    items = (
        hits.select("key_a", "key_b", "window").distinct().join(small(windows.select("window", "item_id")), "window")
        .select("key_a", "key_b", "item_id").distinct().groupBy("key_a", "key_b")
        .agg(F.sort_array(F.collect_set("item_id")).alias("items"))
    )
    # a written table: the join below can then split a key that many equal texts share
    result = cut(covered.join(items, ["key_a", "key_b"]), "contaminated")
    return read.select("doc_id", "key_a", "key_b", "n_words").join(result, ["key_a", "key_b"], "left").select(
        "doc_id", "key_a", "key_b", "n_words",
        F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"),
        F.coalesce(F.size("items"), F.lit(0)).cast("long").alias("n_items"),
        F.sha2(F.coalesce(F.array_join("items", ","), F.lit("")), 256).alias("items_sha256"),
        F.col("n_hit").isNotNull().alias("contaminated"),
    )


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, benchmark = table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")
    return contamination(docs, benchmark).drop("key_a", "key_b")


_WORDS = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
ORACLE_SQL = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, {_WORDS} AS w FROM documents),
b AS (SELECT DISTINCT coalesce(item_id::VARCHAR, 'null') AS item_id, {_WORDS} AS w FROM benchmark),
iw AS (SELECT DISTINCT item_id, n, array_to_string(w[i:i + n - 1], ' ') AS t
  FROM (SELECT item_id, w, least({WINDOW}, len(w)) AS n, unnest(range(1, greatest(1, len(w) - {WINDOW - 1}) + 1)) AS i FROM b WHERE len(w) > 0)),
dw AS (SELECT r, i, n, array_to_string(w[i:i + n - 1], ' ') AS t
  FROM (SELECT r, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM d, (SELECT DISTINCT n FROM iw) WHERE len(w) >= n)),
hit AS (SELECT DISTINCT r, i, n, t FROM dw SEMI JOIN iw USING (n, t)),
cover AS (SELECT r, count(DISTINCT p) AS n_hit FROM (SELECT r, unnest(range(i, i + n)) AS p FROM hit) GROUP BY r),
items AS (SELECT r, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT r, item_id FROM hit JOIN iw USING (n, t)) GROUP BY r)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN cover USING (r) LEFT JOIN items USING (r)
"""
