"""Quality by a factorisation machine.

Inputs: hashed words (shares of a text), bins of structure statistics, and the text's length class as its metadata.
score = sigmoid(bias + sum w_i x_i + sum over pairs <v_i, v_j> x_i x_j); the pairs' sum over all factors is half of the
squared sum less the sum of squares, so a text is scored in time linear in its words. Trained in numpy on a bounded,
hash-chosen sample of labelled rows (`sample`); every whole text is scored.

Defined results: null and empty texts get the score of an empty text; null ids count as the empty text in the fold rule and
join no label; rows with a null label are not learned from; repeated rows are scored alike; without both
labels every score is the share of good labels (1 with no labels at all); other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc32_mod, table

FOLDS, HELD_OUT, THRESHOLD = 5, 0, 0.3
SAMPLE, WORDS, BINS, RANK = 12_000, 4096, 8, 6
#: Upper edges of the statistics' bins, BINS - 1 each.
EDGES = {
    "upper": (0.01, 0.03, 0.06, 0.12, 0.25, 0.5, 0.8),
    "symbol": (0.01, 0.02, 0.04, 0.07, 0.12, 0.2, 0.35),
    "digit": (0.001, 0.005, 0.01, 0.03, 0.06, 0.12, 0.25),
    "different": (0.05, 0.1, 0.2, 0.35, 0.5, 0.65, 0.8),
    "commonest": (0.03, 0.06, 0.1, 0.15, 0.25, 0.4, 0.7),
    "word": (2.5, 3.5, 4.5, 5.5, 6.5, 8.0, 12.0),
    "marked": (0.02, 0.05, 0.1, 0.2, 0.35, 0.6, 0.9),
    "line": (1, 3, 8, 20, 50, 120, 400),
    "same_line": (0.01, 0.05, 0.1, 0.2, 0.35, 0.5, 0.8),
    "neighbour": (0.005, 0.01, 0.02, 0.05, 0.15, 0.4, 0.8),
    "space": (0.08, 0.12, 0.15, 0.18, 0.22, 0.28, 0.4),
    "length": (3, 4, 5, 6, 7, 8, 9),
}
WIDTH = WORDS + BINS * len(EDGES)


class _Buckets(dict):
    """Bucket of a word, kept for the words met first."""

    def __missing__(self, word: str) -> int:
        got = zlib.crc32(word.encode("utf-8", "surrogatepass")) % WORDS
        if len(self) < 150_000:
            self[word] = got
        return got


_buckets = _Buckets()


def structure(text: str, tokens: list[str], ids: np.ndarray) -> list[float]:
    """Values of the statistics, in the order of EDGES."""
    n, k = max(1, len(text)), max(1, len(tokens))
    lines = text.split("\n")
    raw = text.encode("utf-8", "surrogatepass")
    counts = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    upper = counts[65:91].sum()
    letters = max(1, upper + counts[97:123].sum() + counts[192:].sum())
    symbols = counts[33:48].sum() + counts[58:65].sum() + counts[91:97].sum() + counts[123:127].sum()
    common = np.bincount(ids, minlength=1).max() if len(ids) else 0
    doubled = sum(map(str.__eq__, tokens, tokens[1:]))
    ends = sum(not t[-2:].isalnum() and len(t) > 2 and not t[-2].isalnum() for t in tokens)
    return [
        upper / letters, symbols / n, counts[48:58].sum() / n, len(set(tokens)) / k, common / k, sum(map(len, tokens)) / k, ends / k,
        k / len(lines), 1 - len(set(lines)) / len(lines), doubled / k, (counts[32] + counts[9:14].sum()) / n, np.log1p(len(text)),
    ]


def inputs(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """Places and values of a text's inputs: words with their square-root shares, and one bin of each statistic."""
    text = text or ""
    tokens = text.split()
    ids = np.fromiter(map(_buckets.__getitem__, map(str.lower, tokens)), np.int64, len(tokens))
    values = structure(text, tokens, ids)
    bins = [WORDS + BINS * j + int(np.searchsorted(edges, v, side="right")) for j, (edges, v) in enumerate(zip(EDGES.values(), values, strict=True))]
    counts = np.bincount(ids, minlength=WORDS) if len(ids) else np.zeros(WORDS, dtype=np.int64)
    places = np.flatnonzero(counts)
    shares = np.sqrt(counts[places] / max(1, len(ids)))
    return np.concatenate((places, bins)), np.concatenate((shares, np.ones(len(bins)))).astype(np.float32)


class FactorisationMachine:
    def __init__(self, width: int = WIDTH, rank: int = RANK, seed: int = 0):
        self.w0, self.w = 0.0, np.zeros(width, dtype=np.float32)
        self.v = np.random.default_rng(seed).normal(0, 0.05, (width, rank)).astype(np.float32)

    def raw(self, at: np.ndarray, x: np.ndarray) -> float:
        v = self.v[at] * x[:, None]
        return float(self.w0 + self.w[at] @ x + 0.5 * (np.square(v.sum(axis=0)).sum() - np.square(v).sum()))

    def fit(self, rows: list[tuple[np.ndarray, np.ndarray]], y: np.ndarray, epochs: int = 8, batch: int = 64, rate: float = 0.05, decay: float = 1e-5, seed: int = 1) -> None:
        """Logistic loss with AdaGrad steps on the inputs that a batch holds."""
        rng = np.random.default_rng(seed)
        self.w0 = float(np.log(max(y.mean(), 1e-3) / max(1 - y.mean(), 1e-3)))
        gw, gv = np.full(len(self.w), 1e-6, dtype=np.float32), np.full(self.v.shape, 1e-6, dtype=np.float32)
        for _ in range(epochs):
            for part in np.array_split(rng.permutation(len(rows)), max(1, len(rows) // batch)):
                at = np.concatenate([rows[k][0] for k in part])
                x = np.concatenate([rows[k][1] for k in part])
                sizes = np.array([len(rows[k][0]) for k in part])
                heads = np.cumsum(sizes) - sizes
                vx = self.v[at] * x[:, None]
                total = np.add.reduceat(vx, heads, axis=0)
                s = self.w0 + np.add.reduceat(self.w[at] * x, heads) + 0.5 * (np.square(total).sum(axis=1) - np.add.reduceat(np.square(vx).sum(axis=1), heads))
                e = (1 / (1 + np.exp(-np.clip(s, -30, 30))) - y[part]) / len(part)
                each = np.repeat(e, sizes)
                used, back = np.unique(at, return_inverse=True)
                dw = np.bincount(back, weights=each * x, minlength=len(used)) + decay * self.w[used]
                dv = np.zeros((len(used), self.v.shape[1]), dtype=np.float32)
                np.add.at(dv, back, (each * x)[:, None] * (np.repeat(total, sizes, axis=0) - vx))
                dv += decay * self.v[used]
                gw[used] += np.square(dw)
                gv[used] += np.square(dv)
                self.w[used] -= rate * dw / np.sqrt(gw[used])
                self.v[used] -= rate * dv / np.sqrt(gv[used])
                self.w0 -= rate * float(e.sum())


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> FactorisationMachine:
    """Learns from at most `sample` labelled rows of the learning folds, taken by hash of the id."""
    known = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & (crc32_mod("doc_id", FOLDS) != HELD_OUT))
    known = known.groupBy(F.col("doc_id").cast("long").alias("_id")).agg(F.max("quality").alias("y"))
    ids = docs.select(F.col("doc_id").cast("long").alias("_id")).distinct()
    chosen = known.join(ids, "_id", "left_semi").orderBy(F.xxhash64("_id"), "_id").limit(sample)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            got = [inputs(t) for t in pdf["text"]]
            yield pd.DataFrame({"_id": pdf["_id"], "y": pdf["y"], "at": [a.astype("<i4").tobytes() for a, _ in got], "x": [x.astype("<f4").tobytes() for _, x in got]})

    texts = docs.select(F.col("doc_id").cast("long").alias("_id"), "text")
    rows = texts.join(F.broadcast(chosen), "_id").select("_id", "y", "text").mapInPandas(run, "_id long, y int, at binary, x binary")
    got = sorted(rows.collect(), key=lambda r: (r["_id"], r["at"], r["x"]))  # the bounded sample
    fm = FactorisationMachine()
    y = np.array([r.y for r in got], dtype=np.float64)
    if len(set(y.tolist())) < 2:
        fm.w0, fm.v = (30.0 if not len(y) or y[0] == 1 else -30.0), fm.v * 0
        return fm
    fm.fit([(np.frombuffer(r["at"], "<i4"), np.frombuffer(r["x"], "<f4")) for r in got], y)
    return fm


def score_quality(docs: DataFrame, fm: FactorisationMachine) -> DataFrame:
    """row (docs' columns as a struct, so that no name can clash), held_out, score, predicted."""
    shared = docs.sparkSession.sparkContext.broadcast((fm.w0, fm.w, fm.v))  # a fixed width

    @F.pandas_udf("double")
    def score(texts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        model = FactorisationMachine()
        model.w0, model.w, model.v = shared.value
        for part in texts:
            raw = np.array([model.raw(*inputs(t)) for t in part], dtype=np.float64)
            yield pd.Series(1 / (1 + np.exp(-np.clip(raw, -30, 30))))

    packed = docs.select(F.struct(*docs.columns).alias("row"), (crc32_mod("doc_id", FOLDS) == HELD_OUT).alias("held_out"))
    scored = packed.withColumn("score", score("row.text"))
    return scored.withColumn("predicted", (F.col("score") >= THRESHOLD).cast("int"))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = score_quality(docs, train(docs, table(spark, sf_dir, "labels")))
    return scored.select("row.doc_id", "held_out", "score", "predicted")
