"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic texts are the positives; every other text of the learning rows counts as unlabelled, whatever its label.
With the class prior p, a linear scorer in numpy minimises  p E+[l(s)] + max(0, Eu[l(-s)] - p E+[l(-s)]):  the risk of
the unlabelled texts less what the toxic ones among them add, kept from going below zero. Inputs are the words of a text
and their beginnings; which of them are looked at is counted over the learning sample. The sample is bounded
(`positives`, `unlabelled`, taken by hash of the id); every whole text is scored.

Defined results: null and empty texts get the score of no input; null ids count as the empty text in the fold rule and
join no label; repeated rows are scored alike; without toxic examples every score is the prior; other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc32_mod, cut, table

FOLDS, HELD_OUT, THRESHOLD = 3, 1, 0.7
POSITIVES, UNLABELLED, FEATURES = 4000, 16_000, 1024
#: A feature has to be so many times commoner among the toxic texts, and in so large a share of them.
ODDS, SHARE = 5.0, 0.01
_WORD = re.compile(r"\w+")
STARTS = (4, 5)


def features(word: str) -> list[str]:
    """The word itself and its beginnings."""
    return [f"={word}", *(word[:k] for k in STARTS if len(word) > k + 1)]


def words(text: str | None) -> set[str]:
    return set(_WORD.findall((text or "").lower()))


def prior_of(labels: DataFrame) -> float:
    """Share of toxic rows among labelled rows of the learning folds."""
    got = labels.where((crc32_mod("doc_id", FOLDS) != HELD_OUT) & F.col("toxic").isNotNull()).agg(F.avg(F.col("toxic").cast("double"))).first()[0]
    return min(0.9, max(1e-3, got or 0.0))


def learning_rows(docs: DataFrame, labels: DataFrame, positives: int, unlabelled: int) -> DataFrame:
    """text, y (1 confirmed toxic, 0 unlabelled) of a bounded sample; only ids and labels are shuffled for it."""
    toxic = labels.where("toxic = 1").select(F.col("doc_id").cast("long").alias("doc_id")).distinct().withColumn("y", F.lit(1))
    ids = docs.where(crc32_mod("doc_id", FOLDS) != HELD_OUT).select(F.col("doc_id").cast("long").alias("doc_id")).where("doc_id is not null").distinct()
    ids = ids.join(toxic, "doc_id", "left").withColumn("y", F.coalesce("y", F.lit(0))).withColumn("deal", F.xxhash64("doc_id"))
    sample = ids.where("y = 1").orderBy("deal", "doc_id").limit(positives).union(ids.where("y = 0").orderBy("deal", "doc_id").limit(unlabelled))
    sample = F.broadcast(sample.select(F.col("doc_id").alias("_id"), "y"))  # at most positives + unlabelled ids
    return docs.select(F.col("doc_id").cast("long").alias("_id"), "text").join(sample, "_id").select("_id", "y", "text")


def _inputs(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for pdf in batches:
        got = [list({f for w in words(t) for f in features(w)}) for t in pdf["text"]]
        yield pd.DataFrame({"_id": pdf["_id"], "y": pdf["y"], "inputs": got})


def fit_nnpu(x: np.ndarray, y: np.ndarray, prior: float, steps: int = 1500, rate: float = 0.05, decay: float = 1e-4, seed: int = 0) -> tuple[np.ndarray, float]:
    """Weights and bias of the scorer; x: 0/1 rows, y: 1 confirmed, 0 unlabelled. Logistic loss, full batches, Adam."""
    pos, unl = x[y == 1], x[y == 0]
    w, b = np.zeros(x.shape[1]), float(np.log(prior / (1 - prior)))
    m, v = np.zeros(len(w) + 1), np.zeros(len(w) + 1)
    sigmoid = lambda s: 1 / (1 + np.exp(-np.clip(s, -30, 30)))
    for t in range(1, steps + 1):
        sp, su = pos @ w + b, unl @ w + b
        negative = np.mean(np.logaddexp(0, su)) - prior * np.mean(np.logaddexp(0, sp))
        up, dp, du = sigmoid(sp) - 1, sigmoid(sp), sigmoid(su)  # slopes of l(s) and of l(-s)
        rest_w = unl.T @ du / len(unl) - prior * (pos.T @ dp) / len(pos)
        rest_b = du.mean() - prior * dp.mean()
        if negative >= 0:
            gw, gb = prior * (pos.T @ up) / len(pos) + rest_w, prior * up.mean() + rest_b
        else:  # below zero the estimate has overfitted: step back on this part alone
            gw, gb = -rest_w, -rest_b
        g = np.append(gw + decay * w, gb)
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        step = rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        w, b = w - step[:-1], b - float(step[-1])
    return w, b


def train(docs: DataFrame, labels: DataFrame, positives: int = POSITIVES, unlabelled: int = UNLABELLED, n_features: int = FEATURES) -> dict:
    """{"prior", "bias", "weights": {feature: weight}}."""
    prior = prior_of(labels)
    rows = learning_rows(docs, labels, positives, unlabelled).dropDuplicates(["y", "text"])
    rows = cut(rows.mapInPandas(_inputs, "_id long, y int, inputs array<string>"), "toxicity-sample")
    totals = {r.y: r.n for r in rows.groupBy("y").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not totals.get(1) or not totals.get(0):
        return {"prior": prior, "bias": float(np.log(prior / (1 - prior))), "weights": {}}
    counts = rows.select("y", F.explode("inputs").alias("f")).groupBy("f").agg(F.sum("y").alias("p"), F.sum(1 - F.col("y")).alias("u"))
    # the log ratio of the two shares, smoothed; the commoner among the positives first where it ties
    ratio = F.log((F.col("p") + 0.5) / (totals[1] + 1)) - F.log((F.col("u") + 0.5) / (totals[0] + 1))
    chosen = counts.where(F.col("p") >= max(5, SHARE * totals[1])).withColumn("gain", ratio * F.col("p")).where(ratio > float(np.log(ODDS))).orderBy(F.desc("gain"), "f").limit(n_features)
    names = [r.f for r in chosen.collect()]  # at most n_features
    place = {f: k for k, f in enumerate(names)}
    wanted = F.broadcast(docs.sparkSession.createDataFrame([(f,) for f in names] or [("",)], "f string"))
    kept = rows.select("_id", "y", F.explode_outer("inputs").alias("f")).join(wanted.withColumn("ok", F.lit(1)), "f", "left")
    got = kept.groupBy("_id", "y").agg(F.collect_list(F.when(F.col("ok") == 1, F.col("f"))).alias("inputs")).orderBy("_id").collect()  # the bounded sample
    x = np.zeros((len(got), len(names)), dtype=np.float32)
    for k, r in enumerate(got):
        x[k, [place[f] for f in r.inputs]] = 1
    y = np.array([r.y for r in got])
    w, b = fit_nnpu(x, y, prior)
    # inputs that came out weak are noise of a few long texts: the others are fitted alone
    strong = np.flatnonzero(w > 0.25)
    w = np.zeros(len(names))
    w[strong], b = fit_nnpu(x[:, strong], y, prior)
    # operating point: halfway between the unlabelled texts that the prior says are clean and nearly all toxic ones
    raw = x @ w
    clean, bad = np.quantile(raw[y == 0], max(0.0, 1 - 1.5 * prior)), np.quantile(raw[y == 1], 0.02)
    b = float(np.log(THRESHOLD / (1 - THRESHOLD)) - max(0.5, (clean + bad) / 2))
    return {"prior": prior, "bias": b, "weights": {f: v for f, v in zip(names, w.tolist(), strict=True) if v}}


@lru_cache(maxsize=1)
def _known(_tag: tuple) -> dict:
    return {}


def scorer(model: dict):
    """Score of a text; words met before are looked up once for each worker."""
    weights, bias = model["weights"], model["bias"]
    seen: dict = _known((bias, len(weights), tuple(list(weights.items())[:8])))

    def score(text: str | None) -> float:
        found: set[str] = set()
        for w in words(text):
            hit = seen.get(w)
            if hit is None:
                hit = tuple(f for f in features(w) if f in weights)
                if len(seen) < 1_000_000:
                    seen[w] = hit
            if hit:
                found.update(hit)
        s = bias + sum(weights[f] for f in sorted(found))
        return float(1 / (1 + np.exp(-max(-30.0, min(30.0, s)))))

    return score


def score_toxicity(docs: DataFrame, model: dict) -> DataFrame:
    """doc_id, held_out, score, predicted for each row of docs (doc_id, text)."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # at most n_features weights

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        score = scorer(shared.value)
        for pdf in batches:
            yield pd.DataFrame({"doc_id": pdf["doc_id"].astype("Int64"), "held_out": pdf["held_out"], "score": [score(t) for t in pdf["text"]]})

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (crc32_mod("doc_id", FOLDS) == HELD_OUT).alias("held_out"), "text")
    return rows.mapInPandas(run, "doc_id long, held_out boolean, score double").withColumn("predicted", (F.col("score") >= THRESHOLD).cast("int"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score_toxicity(docs, train(docs, table(spark, sf_dir, "labels")))
