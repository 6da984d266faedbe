"""Corpus preparation in five stages, each over everything that its predecessor kept.

A stage takes (spark, docs, sf_dir); all but the last return the columns of documents. Between the stages docs are
written as Parquet in the shared folder and read again, so a lost executor costs no earlier stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from slicecube.llm import common, decontaminate, line_dedup, near_copies, packing, quality


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the factorisation machine doesn't reject."""
    model = quality.train(docs, common.table(spark, sf_dir, "labels"))
    return quality.score_quality(docs, model).where("predicted = 1").select("row.*")


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts less the runs of lines, and long single lines, that stand earlier in the corpus; n_chars follows."""
    done = line_dedup.dedup_lines(docs, long=line_dedup.LONG)
    new = {"text": F.col("text"), "n_chars": F.length("text").cast("long")}
    return done.select(*[new.get(c, F.col("row")[c]).alias(c) for c in docs.columns])


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked texts the row with the smallest id (null ids last, then the text's key)."""
    roots = near_copies.near_copies(docs)
    a, b = common.text_key("text")
    rows = docs.select(F.struct(*docs.columns).alias("row"), a, b, F.struct(F.col("doc_id").isNull(), "doc_id", a, b).alias("first"))
    linked, alone = near_copies.among(rows, roots, "key_a")
    linked = linked.join(roots.hint("shuffle_hash"), linked["key_a"] == roots["node"], "left").select(F.coalesce("root", "key_a").alias("root"), "row", "first")
    grouped = linked.union(alone.select(F.col("key_a").alias("root"), "row", "first"))
    return grouped.groupBy("root").agg(F.min_by("row", "first").alias("row")).select("row.*")


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a word of a benchmark window."""
    found = decontaminate.contamination(docs, common.table(spark, sf_dir, "benchmark"))
    bad = found.where("contaminated").select(F.col("key_a").alias("_a"), F.col("key_b").alias("_b")).distinct()
    a, b = common.text_key(docs["text"])
    return docs.join(bad.hint("shuffle_hash"), (a == bad["_a"]) & (b == bad["_b"]), "left_anti")


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs)


STAGES = [
    ("quality", keep_quality),
    ("line dedup", drop_lines),
    ("near duplicates", drop_near_copies),
    ("decontamination", drop_contaminated),
    ("packing", pack),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = common.cut(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)


#: A trained model decides in the first stage; tests/llm compares the stages with brute force instead.
ORACLE_SQL = None
