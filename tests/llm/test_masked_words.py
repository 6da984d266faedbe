"""Every token has a probability of its own, every document is learnt from, and nothing depends on the rows' spread."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from slicecube.llm import masked_lm

DOCS = "doc_id long, text string, deal int, part string"
MID = "/root/testdata/sf0.1"


def frame(spark, rows):
    return spark.createDataFrame([(i, t, 1, "x") for i, t in rows], DOCS)


def parts(spark, rows, **sizes):
    docs = frame(spark, rows)
    counts = masked_lm.count_words(docs)
    known = masked_lm.lexicon(counts, **sizes)
    return docs, counts, known, masked_lm.encode(docs, known, masked_lm.ROUNDS)


def naive(p, ids, share):
    """A document's score, token by token and id by id."""
    total = share
    padded = [0, 0, *ids, 0, 0]
    for k, target in enumerate(ids):
        x = np.concatenate([p["embed"][padded[k + d]] for d in (0, 1, 3, 4)]).astype(np.float64)
        h = [np.tanh(sum(x[i] * p["mix"][i, j] for i in range(len(x))) + p["mix0"][j]) for j in range(masked_lm.HIDDEN)]
        g, w = divmod(target, masked_lm.WIDE)
        for z in (
            ([sum(h[i] * p["cls"][i, c] for i in range(len(h))) + p["cls0"][c] for c in range(masked_lm.CLASSES)], g),
            ([sum(h[i] * p["out"][g, i, c] for i in range(len(h))) + p["out0"][g, c] for c in range(masked_lm.WIDE)], w),
        ):
            total += z[0][z[1]] - np.log(sum(np.exp(v) for v in z[0]))
    return total


@pytest.mark.parametrize("entries", [2, 100_000])
def test_scores_token_by_token(spark, entries):
    """Frequent and rare words; counts from the table of the commonest and by the join."""
    rows = [(k, f"{'often ' * 5}b c w{k} {'d' if k % 2 else ''}") for k in range(12)] + [(None, "w7 w7 often"), (20, None), (21, ""), (3, "c b")]
    docs, counts, known, encoded = parts(spark, rows, most=3, others=entries)
    assert known.words == ["often", "b", "c"]
    p = masked_lm.train(encoded, known)
    got = masked_lm.score(encoded, p, counts).collect()
    n = {r.word: r.n for r in counts.collect()}
    loose = {w: c for w, c in n.items() if w not in known.words}

    def want(text):
        ids, share = [], 0.0
        for w in (text or "").lower().split():
            if w in known.words:
                ids.append(1 + known.words.index(w))
            else:
                mates = [c for x, c in loose.items() if masked_lm.bucket(x) == masked_lm.bucket(w)]
                ids.append(masked_lm.VOCABULARY - 1 - masked_lm.bucket(w))
                share += np.log((loose.get(w, 0) + 1) / (sum(mates) + len(mates) + 1))
        return naive(p, ids, share)

    mine = sorted((r.doc_id is None, r.doc_id or 0, r.n_tokens, r.pseudo_log_likelihood) for r in got)
    theirs = sorted((i is None, i or 0, len((t or "").split()), want(t)) for i, t in rows)
    assert [x[:3] for x in mine] == [x[:3] for x in theirs]
    assert [x[3] for x in mine] == pytest.approx([x[3] for x in theirs], rel=1e-4, abs=1e-4)


def test_probabilities_add_up(spark):
    """Over all ids the network's probabilities of one place are a distribution, after learning and for huge parameters."""
    *_, known, encoded = parts(spark, [(k, f"some words of text {k} " * 9) for k in range(20)])
    p = masked_lm.train(encoded, known)
    for scale in (1, 300):
        q = {k: a * np.float32(scale if k in ("cls", "out") else 1) for k, a in p.items()}
        flat = np.array([0, 0, 3, 2, 0, 4, 1, 0, 0], dtype=np.int32)
        total = 0.0
        for target in range(masked_lm.VOCABULARY):
            flat[4] = target
            total += float(np.exp(masked_lm.log_probabilities(q, flat, np.array([4]))[0]))
        assert total == pytest.approx(1, rel=1e-3)


def test_every_document_is_learnt_from(spark):
    """Each of the texts alone moves the parameters, whatever its hash."""
    for k in range(3):
        *_, known, encoded = parts(spark, [(k, f"some words of text {k} " * 8)])
        assert not np.array_equal(masked_lm.train(encoded, known)["cls"], masked_lm.initial(known)["cls"])


def test_scores_do_not_depend_on_the_spread(spark):
    docs = spark.read.parquet(f"{MID}/documents.parquet").limit(600).persist()
    found = []
    for n in (2, 7):
        counts = masked_lm.count_words(docs)
        known = masked_lm.lexicon(counts)
        encoded = masked_lm.encode(docs.repartition(n, F.rand(n)), known, 2 * masked_lm.ROUNDS)
        p = masked_lm.train(encoded, known)
        found.append((p, {r.doc_id: r.pseudo_log_likelihood for r in masked_lm.score(encoded, p, counts).collect()}))
    assert all(np.array_equal(found[0][0][k], found[1][0][k]) for k in masked_lm.SHAPES)
    assert found[0][1] == pytest.approx(found[1][1], rel=1e-4)


def test_odd_rows(spark):
    rows = [(1, None), (2, ""), (None, "a　b A"), (4, "x " * 50_000), (4, "x " * 50_000), (5, "\n\t ")]
    got = masked_lm.score_documents(frame(spark, rows)).collect()
    assert sorted((r.doc_id is None, r.doc_id or 0, r.n_tokens) for r in got) == [(False, 1, 0), (False, 2, 0), (False, 4, 50_000), (False, 4, 50_000), (False, 5, 0), (True, 0, 3)]
    assert all((r.pseudo_log_likelihood == 0) == (r.n_tokens == 0) for r in got)
    assert len({r.pseudo_log_likelihood for r in got if r.doc_id == 4}) == 1
    assert masked_lm.score_documents(frame(spark, [])).count() == 0


def test_slopes(spark):
    rng = np.random.default_rng(0)
    flat, at = rng.integers(0, masked_lm.VOCABULARY, 60).astype(np.int32), np.arange(2, 58)
    p = {k: rng.normal(0, 0.2, s) for k, s in masked_lm.SHAPES.items()}
    loss, g = masked_lm.gradients(p, flat, at)
    assert loss == pytest.approx(-masked_lm.log_probabilities(p, flat, at).mean(), rel=1e-4)
    for k in masked_lm.SHAPES:
        i = np.unravel_index(np.abs(g[k]).argmax(), g[k].shape)
        up, down = ({n: a.copy() for n, a in p.items()} for _ in range(2))
        up[k][i] += 1e-5
        down[k][i] -= 1e-5
        assert g[k][i] == pytest.approx((masked_lm.gradients(up, flat, at)[0] - masked_lm.gradients(down, flat, at)[0]) / 2e-5, rel=1e-3)
    # a token's own id is never an input: changing it leaves every other input of its prediction as it was
    other = flat.copy()
    other[30] = (other[30] + 1) % masked_lm.VOCABULARY
    assert np.array_equal(masked_lm._context(flat, np.array([30])), masked_lm._context(other, np.array([30])))


def test_beats_word_shares(spark):
    """On documents that the network didn't learn from, above the shares of the words it knows."""
    docs = spark.read.parquet(f"{MID}/documents.parquet").limit(2400)
    learnt, rest = docs.where("doc_id % 8 != 0"), docs.where("doc_id % 8 = 0")
    known = masked_lm.lexicon(masked_lm.count_words(learnt))
    p = masked_lm.train(masked_lm.encode(learnt, known, masked_lm.ROUNDS), known)
    flat, at, _ = masked_lm.stream([r.ids for r in masked_lm.encode(rest, known, 8).select("ids").collect()])
    assert masked_lm.log_probabilities(p, flat, at).mean() > masked_lm.log_probabilities(masked_lm.initial(known), flat, at).mean() + 0.02
