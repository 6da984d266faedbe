"""Language-model scoring by masked pseudo-likelihood.

A window network in numpy predicts each token from the two tokens to its left and the two to its right; the token itself
is never an input. The sum of these conditional log-probabilities scores a document. Words are counted over all
documents; the commonest get ids of their own, in order of frequency, the others share hashed ids. The output is a
softmax over classes of neighbouring ids and one within the class. A word without an id of its own also gets its share
within its hashed id, add-one smoothed, from the counts of the whole corpus: the commonest of these words from a table
of TABLE entries, the others by a join, so that every token has a probability of its own.

The network starts from the corpus's word shares and learns from all documents: in each one every MASK-th token, drawn by
a hash of document and place, is masked and predicted. Documents are dealt by a hash of id and text into groups of a
bounded expected number of tokens, the groups into rounds. In a round each group starts from the same parameters and
learns from its documents in the order of their keys; then the groups' parameters are averaged in their order, weighted
by their masked tokens. So the parameters don't depend on how the rows are spread over files or tasks.

Defined results: null and empty texts have no tokens and score 0; repeated rows are scored alike; an empty table gives no
rows; null ids are kept; a text of any length is one sequence of ids; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, table, text_key

CLASSES, WIDE, RARE = 64, 64, 32
VOCABULARY = CLASSES * WIDE
EMBEDDING, HIDDEN, SIDE = 16, 24, 2
MASK, ROUNDS, CHUNK = 8, 8, 16_384
#: Tokens expected in one group.
GROUP = 1_000_000
TABLE = 100_000
PAD = 0
SHAPES = {
    "embed": (VOCABULARY, EMBEDDING), "mix": (2 * SIDE * EMBEDDING, HIDDEN), "mix0": (HIDDEN,), "cls": (HIDDEN, CLASSES),
    "cls0": (CLASSES,), "out": (CLASSES, HIDDEN, WIDE), "out0": (CLASSES, WIDE),
}


def bucket(word: str) -> int:
    """The hashed id of a word without an id of its own, from 0."""
    return zlib.crc32(word.encode("utf-8", "surrogatepass")) % RARE


def tokens(text: str | None) -> list[str]:
    return (text or "").lower().split()


def count_words(docs: DataFrame) -> DataFrame:
    """word, n over all documents; each task adds up its own first."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        counts: Counter = Counter()
        for pdf in batches:
            for text in pdf["text"]:
                counts.update(tokens(text))
            if len(counts) > 400_000:  # bounded memory; the shuffle adds the parts up
                yield pd.DataFrame({"word": list(counts.keys()), "n": list(counts.values())})
                counts = Counter()
        yield pd.DataFrame({"word": list(counts.keys()), "n": list(counts.values())}).astype({"word": "object", "n": "int64"})

    return docs.select("text").mapInPandas(run, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))


@dataclass
class Lexicon:
    """Words with ids of their own (1 and up) and their counts, the commonest others with theirs, and for each hashed id
    what its counts, its different words and an unseen word add up to, and its counts alone. Sizes are fixed."""

    words: list[str]
    counts: list[int]
    others: list[str]
    other_counts: list[int]
    whole: np.ndarray
    rare: np.ndarray
    tokens: int


class Codes(dict):
    """A number for each word: its id, a place in the table of other words, or its hashed id beyond both."""

    def __init__(self, known: Lexicon):
        names = known.words + known.others
        super().__init__(zip(names, range(1, len(names) + 1), strict=True))
        self.end = len(names) + 1
        near = [bucket(w) for w in known.others]
        self.ids = np.array([PAD, *range(1, len(known.words) + 1), *(VOCABULARY - 1 - k for k in near), *range(VOCABULARY - 1, VOCABULARY - 1 - RARE, -1)], dtype=np.int16)
        share = np.log(np.array(known.other_counts) + 1.0) - known.whole[near] if near else []
        self.share = np.concatenate((np.zeros(1 + len(known.words)), share, -known.whole))

    def __missing__(self, word: str) -> int:
        return self.end + bucket(word)


def lexicon(counts: DataFrame, most: int = VOCABULARY - 1 - RARE, others: int = TABLE) -> Lexicon:
    """From counts (word, n) of a corpus; most: words with ids of their own, others: words in the table."""
    # words by size class of their counts: only the classes that hold the commonest are ordered, not every task's share of all
    level = F.floor(F.log2(F.col("n").cast("double")) * 8)
    classes, need, least = counts.groupBy(level.alias("level")).agg(F.count(F.lit(1)).alias("k")).collect(), most + others, 0  # some hundred rows
    for r in sorted(classes, key=lambda r: -r.level):
        least, need = r.level, need - r.k
        if need <= 0:
            break
    top = counts.where(level >= least).orderBy(F.desc("n"), "word").limit(most + others).collect()  # a fixed number
    known = F.broadcast(counts.sparkSession.createDataFrame([(r.word,) for r in top[:most]], "word string"))
    sums = counts.join(known, "word", "left_anti").groupBy((F.crc32(F.col("word").cast("binary")) % RARE).alias("k")).agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("different")).collect()
    whole, rare = np.zeros(RARE), np.zeros(RARE)
    for r in sums:
        whole[r.k], rare[r.k] = np.log(r.n + r.different + 1), r.n
    own, rest = top[:most], top[most:]
    return Lexicon([r.word for r in own], [r.n for r in own], [r.word for r in rest], [r.n for r in rest], whole, rare, int(sum(r.n for r in own) + rare.sum()))


def initial(known: Lexicon | None = None, seed: int = 0) -> dict[str, np.ndarray]:
    """Parameters that give each id its share of the counts, add-one smoothed; inputs draw random weights."""
    rng = np.random.default_rng(seed)
    scale = {"embed": 0.3, "mix": 0.15}
    p = {k: rng.normal(0, scale[k], s).astype(np.float32) if k in scale else np.zeros(s, dtype=np.float32) for k, s in SHAPES.items()}
    if known is not None:
        n = np.ones(VOCABULARY)
        n[1 : 1 + len(known.words)] += known.counts
        n[VOCABULARY - RARE :] += known.rare[::-1]
        n = n.reshape(CLASSES, WIDE)
        p["cls0"], p["out0"] = np.log(n.sum(axis=1) / n.sum()).astype(np.float32), np.log(n / n.sum(axis=1, keepdims=True)).astype(np.float32)
    return p


def encode(docs: DataFrame, known: Lexicon, groups: int) -> DataFrame:
    """at, doc_id, key_a, key_b, deal, part, n_tokens, ids binary, share (of the words within their hashed ids) and rest
    (hashes of the words whose counts a join has to bring) for each row of docs, as a table parted by round."""
    shared = docs.sparkSession.sparkContext.broadcast(known)  # fixed sizes

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        codes = Codes(shared.value)
        for pdf in batches:
            rows = []
            for text in pdf["text"]:
                words = tokens(text)
                got = np.fromiter(map(codes.__getitem__, words), np.int32, len(words))
                rest = [xxhash.xxh64_intdigest(words[k].encode("utf-8", "surrogatepass"), 42) for k in np.flatnonzero(got >= codes.end).tolist()]
                rows.append((len(words), codes.ids[got].tobytes(), float(codes.share[got].sum()), np.array(rest, dtype=np.uint64).view(np.int64)))
            n, ids, share, rest = zip(*rows, strict=True) if rows else ((),) * 4
            yield pdf.drop(columns="text").astype({"doc_id": "Int64"}).assign(n_tokens=np.array(n, dtype=np.int64), ids=list(ids), share=np.array(share, dtype=np.float64), rest=list(rest))

    deal = F.pmod(F.xxhash64("doc_id", "key_a"), F.lit(groups)).cast("int").alias("deal")  # copies are dealt apart by their ids
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), *text_key("text"), "text").select("doc_id", "key_a", "key_b", deal, "text")
    fields = "doc_id long, key_a long, key_b long, deal int, n_tokens long, ids binary, share double, rest array<long>"
    return cut(rows.mapInPandas(run, fields).withColumn("part", F.col("deal") % ROUNDS).withColumn("at", F.monotonically_increasing_id()), "lm-tokens", "part")


def stream(parts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids of all texts with pads between them, the places of their tokens, and each text's number of tokens."""
    sizes = np.array([len(x) // 2 for x in parts], dtype=np.int64)
    gap = np.full(SIDE, PAD, dtype=np.int16).tobytes()
    flat = np.frombuffer(gap + b"".join(x + gap for x in parts), np.int16).astype(np.int32)
    return flat, np.arange(sizes.sum()) + np.repeat(SIDE * np.arange(1, len(sizes) + 1), sizes), sizes


def _context(flat: np.ndarray, at: np.ndarray) -> np.ndarray:
    return np.stack([flat[at + k] for k in range(-SIDE, SIDE + 1) if k], axis=1)


def _log_softmax(z: np.ndarray) -> np.ndarray:
    z = z - z.max(axis=1, keepdims=True)
    return z - np.log(np.exp(z).sum(axis=1, keepdims=True))


def _chosen(z: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Log-softmax of one entry of each row; overwrites z."""
    z -= z.max(axis=1, keepdims=True)
    own = z[np.arange(len(z)), at]
    return own - np.log(np.exp(z, out=z).sum(axis=1))


def log_probabilities(p: dict, flat: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Log-probability of each token given the tokens beside it."""
    out = np.empty(len(at), dtype=np.float32)
    for lo in range(0, len(at), CHUNK):
        here = at[lo : lo + CHUNK]
        target = flat[here]
        order = np.argsort(target // WIDE, kind="stable")
        here, target = here[order], target[order]
        h = np.tanh(p["embed"][_context(flat, here)].reshape(len(here), -1) @ p["mix"] + p["mix0"])
        got = _chosen(h @ p["cls"] + p["cls0"], target // WIDE)
        ends = np.searchsorted(target // WIDE, np.arange(CLASSES + 1))
        for g in range(CLASSES):
            a, b = ends[g], ends[g + 1]
            if a < b:
                got[a:b] += _chosen(h[a:b] @ p["out"][g] + p["out0"][g], target[a:b] % WIDE)
        out[lo + order] = got
    return out


def gradients(p: dict, flat: np.ndarray, here: np.ndarray) -> tuple[float, dict]:
    """Mean loss of the tokens at these places and its slopes."""
    n = len(here)
    target = flat[here]
    order = np.argsort(target // WIDE, kind="stable")
    here, target = here[order], target[order]
    context = _context(flat, here)
    x = p["embed"][context].reshape(n, -1)
    h = np.tanh(x @ p["mix"] + p["mix0"])
    z = _log_softmax(h @ p["cls"] + p["cls0"])
    rows, cls = np.arange(n), target // WIDE
    loss = -z[rows, cls].sum()
    dz = np.exp(z)
    dz[rows, cls] -= 1
    dz /= n
    g = {k: np.zeros(s, dtype=np.float32) for k, s in SHAPES.items()}
    g["cls"], g["cls0"], dh = h.T @ dz, dz.sum(axis=0), dz @ p["cls"].T
    ends = np.searchsorted(cls, np.arange(CLASSES + 1))
    for k in range(CLASSES):
        a, b = ends[k], ends[k + 1]
        if a < b:
            z = _log_softmax(h[a:b] @ p["out"][k] + p["out0"][k])
            loss -= z[np.arange(b - a), target[a:b] % WIDE].sum()
            dz = np.exp(z)
            dz[np.arange(b - a), target[a:b] % WIDE] -= 1
            dz /= n
            g["out"][k], g["out0"][k] = h[a:b].T @ dz, dz.sum(axis=0)
            dh[a:b] += dz @ p["out"][k].T
    da = dh * (1 - h * h)
    g["mix"], g["mix0"] = x.T @ da, da.sum(axis=0)
    dx = (da @ p["mix"].T).reshape(-1, EMBEDDING)
    flat_context = context.ravel()
    by = np.argsort(flat_context, kind="stable")
    used, first = np.unique(flat_context[by], return_index=True)
    g["embed"][used] = np.add.reduceat(dx[by], first, axis=0)
    return float(loss / n), g


class Adam:
    def __init__(self, rate: float):
        self.rate, self.t = rate, 0
        self.m, self.v = ({k: np.zeros(s, dtype=np.float32) for k, s in SHAPES.items()} for _ in range(2))

    def step(self, p: dict, g: dict) -> None:
        self.t += 1
        for k in SHAPES:
            self.m[k] += 0.1 * (g[k] - self.m[k])
            self.v[k] += 0.01 * (g[k] * g[k] - self.v[k])
            p[k] -= self.rate * (self.m[k] / (1 - 0.9**self.t)) / (np.sqrt(self.v[k] / (1 - 0.99**self.t)) + 1e-8)


def masked(key: int, doc_id: int, n: int) -> np.ndarray:
    """Which of a document's n places are masked: one in MASK, by hash."""
    x = np.arange(n, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64((key ^ (doc_id * 0xC2B2AE3D27D4EB4F)) & 0xFFFFFFFFFFFFFFFF)
    x ^= x >> np.uint64(31)
    x *= np.uint64(0xD6E8FEB86659FD93)
    return (x >> np.uint64(33)) % np.uint64(MASK) == 0


def learn(p: dict, rows: list[tuple[int, int, bytes]], adam: Adam, batch: int = 1024, seed: int = 0) -> int:
    """One pass over the masked tokens of rows (doc_id, key, ids); their number."""
    flat, places, _ = stream([ids for _, _, ids in rows])
    drawn = [masked(key, doc_id, len(ids) // 2) for doc_id, key, ids in rows]
    places = np.random.default_rng(seed).permutation(places[np.concatenate(drawn)] if drawn else places)
    for lo in range(0, len(places), batch):
        adam.step(p, gradients(p, flat, places[lo : lo + batch])[1])
    return len(places)


PARTS = "name string, weight long, values binary, deal int, heap int"


def _learnt(shared, turn: int, rounds: int, rate: float):
    """A group's parameters after its documents."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        own, deal = {n: a.copy() for n, a in shared.value.items()}, int(pdf["deal"].iloc[0])
        pdf = pdf.assign(doc_id=pdf["doc_id"].astype("Int64").fillna(-1).astype(np.int64)).sort_values(["key_a", "key_b", "doc_id"], kind="stable")
        seen = learn(own, list(zip(pdf["doc_id"].tolist(), pdf["key_a"].tolist(), pdf["ids"], strict=True)), Adam(rate / (1 + turn)), seed=deal)
        return pd.DataFrame({"name": list(SHAPES), "weight": seen, "values": [own[n].astype("<f4").tobytes() for n in SHAPES], "deal": deal, "heap": deal // rounds % 16})

    return run


def _mean(pdf: pd.DataFrame) -> pd.DataFrame:
    """Weighted average of one array over groups, or over heaps of them, in their order; weight 0 where nothing was learnt."""
    pdf = pdf.sort_values("deal")
    weight = int(pdf["weight"].sum())
    total = sum(w * np.frombuffer(v, "<f4").astype(np.float64) for w, v in zip(pdf["weight"], pdf["values"], strict=True))
    heap = int(pdf["heap"].iloc[0])
    return pd.DataFrame({"name": [pdf["name"].iloc[0]], "weight": [weight], "values": [(total / max(1, weight)).astype("<f4").tobytes()], "deal": [heap], "heap": [heap]})


def train(encoded: DataFrame, known: Lexicon, rounds: int = ROUNDS, rate: float = 0.01) -> dict[str, np.ndarray]:
    """Parameters after the rounds of learning within groups and averaging over them."""
    context = encoded.sparkSession.sparkContext
    p = initial(known)
    for k in range(rounds):
        shared = context.broadcast(p)  # a fixed number of parameters
        rows = encoded.where(F.col("part") == k).select("deal", "doc_id", "key_a", "key_b", "ids")
        parts = rows.groupBy("deal").applyInPandas(_learnt(shared, k, rounds, rate), PARTS)
        for keys in (("name", "heap"), ("name",)):
            parts = parts.groupBy(*keys).applyInPandas(_mean, PARTS)
        got = {r.name: np.frombuffer(r["values"], "<f4") for r in parts.where("weight > 0").collect()}  # a row for each array
        if got:
            p = {n: got[n].reshape(s).copy() for n, s in SHAPES.items()}
    return p


def score(encoded: DataFrame, p: dict, counts: DataFrame) -> DataFrame:
    """doc_id, n_tokens, pseudo_log_likelihood, mean_log_probability for each encoded row; counts (word, n) of the corpus."""
    shared = encoded.sparkSession.sparkContext.broadcast(p)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = shared.value
        for pdf in batches:
            sums = []
            for lo in range(0, len(pdf), 512):
                flat, places, n = stream(list(pdf["ids"][lo : lo + 512]))
                total = np.concatenate(([0.0], np.cumsum(log_probabilities(own, flat, places), dtype=np.float64)))
                ends = np.cumsum(n)
                sums.append(total[ends] - total[ends - n])
            out = pdf.drop(columns=["ids", "share"]).astype({"doc_id": "Int64"})
            yield out.assign(pseudo_log_likelihood=(np.concatenate(sums) if sums else np.zeros(0)) + pdf["share"].to_numpy())

    rows = encoded.select("at", "doc_id", "n_tokens", "ids", "share").mapInPandas(run, "at long, doc_id long, n_tokens long, pseudo_log_likelihood double")
    logs = counts.select(F.xxhash64("word").alias("h"), F.log(F.col("n") + 1.0).alias("log_n"))
    brought = encoded.select("at", F.explode("rest").alias("h")).join(logs, "h").groupBy("at").agg(F.sum("log_n").alias("more"))
    total = F.col("pseudo_log_likelihood") + F.coalesce("more", F.lit(0.0))
    rows = rows.join(brought, "at", "left").select("doc_id", "n_tokens", total.alias("pseudo_log_likelihood"))
    return rows.withColumn("mean_log_probability", F.when(F.col("n_tokens") > 0, F.col("pseudo_log_likelihood") / F.col("n_tokens")).otherwise(0.0))


def score_documents(docs: DataFrame) -> DataFrame:
    """Scores of docs (doc_id, text) by a network that learns from them."""
    counts = cut(count_words(docs), "word-counts")
    known = lexicon(counts)
    encoded = encode(docs, known, ROUNDS * max(1, -(-known.tokens // (ROUNDS * GROUP))))
    return score(encoded, train(encoded, known), counts)


def op5_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(table(spark, sf_dir, "documents"))
