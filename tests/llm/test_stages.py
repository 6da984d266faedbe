"""What the pipeline's stages keep and drop, against brute force."""

import random
from collections import defaultdict

import pandas as pd
from pyspark.sql import functions as F

import corpus_pipeline
from slicecube.llm import near_copies

COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


def one_bucket(made):
    """Sketches whose bands are all the same, beside the real ones."""
    return lambda docs: made(docs).withColumn("bands", F.concat("bands", F.array(F.lit(7).cast("long"))))


def frame(spark, rows):
    return spark.createDataFrame([(i, t, "en", "a", len(t or "")) for i, t in rows], COLUMNS)


def jaccard(a, b):
    a, b = (set(near_copies.shingles(t).tolist()) for t in (a, b))
    return len(a & b) / max(1, len(a | b))


def test_near_copies_at_the_limit(spark):
    """Texts of some changed words round several originals, and one group larger than a bucket that is looked at whole."""
    rng = random.Random(3)
    rows = []
    for g in range(61):
        base = [f"w{rng.randint(0, 10**6)}" for _ in range(200)]
        for k in range(150 if g == 60 else 5):
            words = list(base)
            for at in rng.sample(range(200), k and rng.randint(1, 1 if g == 60 else 6)):
                words[at] = f"x{rng.randint(0, 10**6)}"
            rows.append((len(rows), " ".join(words)))
    got = {r.doc_id for r in corpus_pipeline.drop_near_copies(spark, frame(spark, rows), "").collect()}
    pairs = defaultdict(list)
    for g in range(61):
        own = rows[5 * g :] if g == 60 else rows[5 * g : 5 * g + 5]
        root = {i: i for i, _ in own}
        for i, t in own:
            for j, u in own:
                if i < j and root[i] != root[j] and jaccard(t, u) >= 0.8:
                    old, new = max(root[i], root[j]), min(root[i], root[j])
                    root = {x: new if r == old else r for x, r in root.items()}
        pairs[g] = sorted(set(root.values()))
    want = {i for g in pairs.values() for i in g}
    # fingerprints may link a few texts below the limit; what the sets link must all be gone
    assert got <= want and len(want - got) <= 3
    assert len(rows) - len(want) > 300


def test_no_link_of_a_large_bucket_is_lost(spark, monkeypatch):
    """Pairs of near copies among texts that share a bucket by a band but are far apart, where no chunk's rounds find a link."""
    def nothing(batches):
        for _ in batches:
            yield pd.DataFrame({"a": pd.Series(dtype="int64"), "b": pd.Series(dtype="int64")})

    monkeypatch.setattr(near_copies, "_propose", nothing)
    rng = random.Random(6)
    rows = []
    for _ in range(40):
        base = [f"w{rng.randint(0, 10**6)}" for _ in range(120)]
        rows += [(len(rows), " ".join(base)), (len(rows) + 1, " ".join([*base[:-1], "x"]))]
    docs = frame(spark, rows)
    monkeypatch.setattr(near_copies, "sketches", one_bucket(near_copies.sketches))
    monkeypatch.setattr(near_copies, "fingerprint_links", lambda fps: fps.select("fp", F.col("fp").alias("b")).where("false").toDF("a", "b"))
    got = {r.node: r.root for r in near_copies.near_copies(docs).collect()}
    assert len(set(got) | set(got.values())) == 80 and len(set(got.values())) == 40


def test_filter_parts_keep_every_row(spark):
    nodes = spark.range(0, 500, 5).select(F.xxhash64("id").alias("node"))
    rows = spark.range(500).select("id", F.xxhash64("id").alias("key"))
    known, others = (sorted(r.id for r in part.collect()) for part in near_copies.among(rows, nodes, "key"))
    assert sorted(known + others) == list(range(500)) and set(range(0, 500, 5)) <= set(known) and len(known) < 110


def test_kept_rows_are_the_components(spark):
    """Null and repeated ids on unrelated texts: a row of each component stays, whatever its id."""
    rng = random.Random(4)
    text = lambda: " ".join(f"w{rng.randint(0, 10**6)}" for _ in range(60))
    texts = [text() for _ in range(12)]
    rows = [(3, texts[0]), (5, texts[0] + " more"), (5, texts[1]), (5, texts[2]), (5, texts[2])]
    rows += [(None, t) for t in texts[3:9]] + [(None, texts[9]), (9, texts[9]), (None, None), (7, ""), (7, texts[10]), (7, texts[11])]
    got = corpus_pipeline.drop_near_copies(spark, frame(spark, rows), "").collect()
    assert len(got) == 13
    assert sorted((r.doc_id, r.text) for r in got if r.doc_id is not None) == sorted([(3, texts[0]), (5, texts[1]), (5, texts[2]), (9, texts[9]), (7, ""), (7, texts[10]), (7, texts[11])])
    assert {r.text for r in got if r.doc_id is None} == set(texts[3:9])


def test_long_single_lines(spark):
    """A passage of 50 words on one line goes between different neighbours and as a whole document; shorter lines stay."""
    long, short = " ".join(f"w{k}" for k in range(50)), " ".join(f"w{k}" for k in range(49))
    rows = [(1, f"a\n{long}\nb"), (2, f"c\n{long}\nd\n{long}"), (3, long), (4, f"e\n{short}"), (5, short), (6, None), (7, f"a\n{long}\nb"), (None, "x")]
    got = {r.doc_id: r.text for r in corpus_pipeline.drop_lines(spark, frame(spark, rows), "").collect()}
    assert got == {1: rows[0][1], 2: "c\nd", 3: "", 4: rows[3][1], 5: short, 6: None, 7: "", None: "x"}
