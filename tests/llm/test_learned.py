"""Learned operators: held-out accuracy, recall against brute force, gradients; and the pipeline stage by stage."""

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from slicecube.llm import neighbours, quality, simhash, toxicity

MID = "/root/testdata/sf0.1"


def judged(scored, spark, label, folder=MID):
    labels = spark.read.parquet(f"{folder}/labels.parquet").select("doc_id", F.col(label).alias("y"))
    got = scored.join(labels, "doc_id").where("held_out").toPandas()
    return (got.predicted == got.y).mean(), (got.predicted[got.y == 1] == 1).mean(), (got.predicted[got.y == 0] == 0).mean()


def test_toxicity_on_held_out_rows(spark):
    accuracy, caught, clean = judged(toxicity.op2_toxicity(spark, MID), spark, "toxic")
    assert accuracy > 0.93 and caught > 0.85 and clean > 0.93


def test_quality_on_held_out_rows(spark):
    accuracy, kept, rejected = judged(quality.op8_quality(spark, MID), spark, "quality")
    assert accuracy > 0.97 and kept > 0.98 and rejected > 0.85


def test_nnpu_separates_what_can_be_separated():
    rng = np.random.default_rng(0)
    toxic = rng.random(2000) < 0.2
    x = np.stack([toxic & (rng.random(2000) < 0.9), rng.random(2000) < 0.5, rng.random(2000) < 0.5], axis=1).astype(np.float32)
    y = (toxic & (rng.random(2000) < 0.5)).astype(int)
    w, b = toxicity.fit_nnpu(x, y, 0.2)
    assert w[0] > 1.5 and abs(w[1]) < 0.5 and abs(w[2]) < 0.5 and b < 0


def odd_documents(spark):
    rows = [(1, "good plain text of some words. " * 4), (None, None), (2, ""), (2, "good plain text"), (3, "BAD!! BAD!! " * 50), (3, "BAD!! BAD!! " * 50)]
    return spark.createDataFrame([(i, t, 0.5, 1) for i, t in rows], "doc_id long, text string, score double, held_out int")


@pytest.mark.parametrize("labels", [[], [(1, 1, 0), (3, 0, 1), (None, 1, 1), (2, None, None)], [(1, 1, 0)]])
def test_classifiers_on_odd_rows(spark, labels):
    docs, known = odd_documents(spark), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    for got in (toxicity.score_toxicity(docs, toxicity.train(docs, known)), quality.score_quality(docs, quality.train(docs, known))):
        rows = got.collect()
        assert len(rows) == 6 and all(0 <= r.score <= 1 for r in rows)
    none = docs.limit(0)
    assert quality.score_quality(none, quality.train(none, known)).count() == toxicity.score_toxicity(none, toxicity.train(none, known)).count() == 0


def test_factorisation_machine_equals_its_pairs():
    rng = np.random.default_rng(1)
    fm = quality.FactorisationMachine(20, 3)
    fm.w, fm.w0 = rng.normal(size=20).astype(np.float32), 0.5
    at, x = np.array([1, 4, 7, 13]), rng.random(4).astype(np.float32)
    pairs = sum(float(fm.v[a] @ fm.v[b] * x[i] * x[j]) for i, a in enumerate(at) for j, b in enumerate(at) if i < j)
    assert fm.raw(at, x) == pytest.approx(0.5 + float(fm.w[at] @ x) + pairs, abs=1e-5)


def test_neighbours_against_brute_force(spark):
    rng = np.random.default_rng(2)
    x = rng.normal(size=(1500, 16)).astype(np.float32)
    x[700:900] = x[3]  # a hot vector
    rows = [(int(i), v.tolist(), 1) for i, v in enumerate(x)]
    odd = [(5000, None, 1), (5050, [0.0] * 16, 1), (5100, [float("nan")] * 16, 1), (5150, [None] + [1.0] * 15, 1), (None, [1.0] * 16, 1), (50, x[50].tolist(), 1), (50, x[51].tolist(), 1), (5200, x[3][:3].tolist(), 1)]
    df = spark.createDataFrame(rows + odd, "vec_id long, embedding array<float>, node int")
    got = neighbours.search(df).toPandas()
    assert sorted(got.query_id.unique()) == [*range(0, 1500, 50), 5200]
    # three rows of one id: two alike, each with the other as its nearest, and one with the vector of another row
    mine = got[got.query_id == 50]
    assert sorted(zip(mine["rank"], mine.vec_id))[:3] == [(1, 50), (1, 50), (1, 51)] and len(mine) == 15
    unit = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    found = 0
    for q in range(0, 1500, 50):
        if q == 50:
            continue
        s = unit @ unit[q]
        s[q] = -9
        want = np.lexsort((np.arange(1500), -np.round(s, 12)))[:5]
        mine = got[got.query_id == q].sort_values("rank")
        assert mine["rank"].tolist() == [1, 2, 3, 4, 5]
        known = mine.vec_id.isin(range(1500)) & (mine.vec_id != 50)
        assert np.allclose(mine.score[known], s[mine.vec_id[known]], atol=1e-12)
        found += len(set(want) & set(mine.vec_id))
    assert found / 145 >= 0.9
    assert got[got.query_id == 750].sort_values("rank").vec_id.tolist() == [3, 700, 701, 702, 703]


@pytest.mark.parametrize("n", [0, 1, 3])
def test_neighbours_of_few(spark, n):
    df = spark.createDataFrame([(50 * k, [1.0, float(k)]) for k in range(n)], "vec_id long, embedding array<float>")
    assert neighbours.search(df).count() == n * (n - 1)


def test_pipeline_stage_by_stage(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    columns = docs.columns
    kept = corpus_pipeline.keep_quality(spark, docs, tiny).persist()
    assert kept.columns == columns and 0.7 * docs.count() < kept.count() <= docs.count()
    lines = corpus_pipeline.drop_lines(spark, kept, tiny).persist()
    assert lines.columns == columns and lines.count() == kept.count()
    assert lines.where(F.length("text") != F.col("n_chars")).count() == 0
    single = corpus_pipeline.drop_near_copies(spark, lines, tiny).persist()
    groups = simhash.near_duplicates(lines).select("component_id").distinct().count()
    assert single.columns == columns and single.count() == groups
    clean = corpus_pipeline.drop_contaminated(spark, single, tiny).persist()
    assert clean.columns == columns and clean.count() <= single.count()
    packed = corpus_pipeline.pack(spark, clean, tiny)
    assert packed.select("doc_id").distinct().count() == clean.count()
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "line dedup", "near duplicates", "decontamination", "packing"]


def test_pipeline_on_odd_rows(spark, tmp_path, tiny):
    rows = [(1, "plain text of some words. " * 4, "en", "a", 5), (None, None, None, None, None), (2, "", "en", "a", 0), (2, "plain text", "en", "a", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for frame in (docs, docs.limit(0)):
        for _, stage in corpus_pipeline.STAGES[:-1]:
            frame = stage(spark, frame, tiny)
            assert frame.columns == docs.columns
        packed = corpus_pipeline.pack(spark, frame, tiny)
        assert packed.select("doc_id").distinct().count() == frame.select("doc_id").distinct().count()
        assert packed.where("start = 0").count() == frame.count()
