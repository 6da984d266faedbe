"""SimHash near-duplicates with pivot distance tables.

Fingerprints link at a Hamming distance of at most RADIUS. Every distinct fingerprint gets its table row: its distances
to many reference fingerprints. By the triangle inequality two fingerprints that link differ by at most RADIUS in every
coordinate, so a pair with a larger difference is discarded before it is verified.

Distances to random references concentrate round 32 and can't deal fingerprints out to tasks, so pairs are met by
blocks: 64 bits in `blocks` blocks, of which at least blocks - RADIUS agree in any linking pair; each choice of that
many blocks is a key. (A block is a reference too: the distances to the all-zero word and to the block's single bits
give its bits.) Within a key, only a spanning forest of the links is emitted, never all pairs. Keys of more than
`most` fingerprints are split into chunks that meet pairwise in tasks of their own, so no link is lost.

Defined results: null and empty texts have fingerprint zero and link like any other; rows with a null doc_id take part,
a component of null ids alone has a null component_id; repeated rows each get their row; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, table

SHINGLE, SEED, RADIUS = 4, 42, 4
PIVOTS = 16


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """Bits set in over half of the shingles' hashes."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()  # bytes: A-Z alone, and \\x20 \\x09-\\x0D
    if not words:
        return 0
    joined, hash64 = b" ".join(words), xxhash.xxh64_intdigest
    if len(words) <= shingle:
        return hash64(joined, SEED)
    ends = np.cumsum(np.fromiter(map(len, words), dtype=np.int64, count=len(words)) + 1)
    starts = [0, *ends[: len(words) - shingle].tolist()]
    stops = (ends[shingle - 1 :] - 1).tolist()
    h = np.array([hash64(joined[a:b], SEED) for a, b in zip(starts, stops, strict=True)], dtype=np.uint64)
    ones = np.zeros(64, dtype=np.int64)
    for k in range(0, len(h), 65_280):  # parts of 255 rows fit a byte each
        bits = np.unpackbits(h[k : k + 65_280].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        for lo in range(0, len(bits), 255):
            ones += np.add.reduce(bits[lo : lo + 255], axis=0, dtype=np.uint8)
    return int(sum(1 << k for k in np.flatnonzero(2 * ones > len(h)).tolist()))


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, fp long (the 64 bits, as signed)."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            fps = np.array([fingerprint(t) for t in pdf["text"]], dtype=np.uint64).view(np.int64)
            yield pd.DataFrame({"doc_id": pdf["doc_id"].astype("Int64"), "fp": fps})

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInPandas(run, "doc_id long, fp long")


def block_masks(blocks: int, radius: int = RADIUS) -> list[int]:
    """A mask for each choice of blocks that may agree."""
    edges = [round(64 * k / blocks) for k in range(blocks + 1)]
    parts = [((1 << (b - a)) - 1) << a for a, b in zip(edges, edges[1:], strict=False)]
    return [sum(c) for c in combinations(parts, blocks - radius)]


def pivot_table(fps: np.ndarray, pivots: int = PIVOTS) -> np.ndarray:
    """Distances of each fingerprint to references drawn once and for all, int8, one column for each."""
    refs = np.random.default_rng(64).integers(0, 1 << 64, size=pivots, dtype=np.uint64, endpoint=False)
    return np.stack([np.bitwise_count(fps ^ r) for r in refs], axis=1).astype(np.int8)


def _links(fps: np.ndarray, near: np.ndarray, i: np.ndarray, j: np.ndarray, radius: int) -> np.ndarray:
    """Which pairs (i, j) link: pivots first, a few columns at a time, then the bits of the survivors."""
    live = np.arange(len(i))
    for k in range(0, near.shape[1], 4):
        if not len(live):
            break
        live = live[(np.abs(near[i[live], k : k + 4] - near[j[live], k : k + 4]) <= radius).all(axis=1)]
    return live[np.bitwise_count(fps[i[live]] ^ fps[j[live]]) <= radius]


def spanning_links(keys: np.ndarray, fps: np.ndarray, side: np.ndarray, radius: int = RADIUS, near: np.ndarray | None = None) -> np.ndarray:
    """Links (rows of two indices) that connect whatever links within a key; equal keys stand together. Only pairs of
    different sides are met. Pairs that are connected already are not compared, so a dense group costs few links."""
    near = pivot_table(fps) if near is None else near
    n = len(fps)
    root = np.arange(n)  # flat between the steps: each row has its component's smallest row
    out: list[np.ndarray] = []
    live, step = np.arange(n), 1
    while True:
        live = live[live + step < n]
        live = live[keys[live] == keys[live + step]]
        if not len(live):
            break
        met = live[(root[live] != root[live + step]) & (side[live] != side[live + step])]
        at = met[_links(fps, near, met, met + step, radius)]
        joined = []
        for i, a, b in zip(at.tolist(), root[at].tolist(), root[at + step].tolist(), strict=True):
            while root[a] != a:
                a = int(root[a])
            while root[b] != b:
                b = int(root[b])
            if a != b:
                root[max(a, b)] = min(a, b)
                joined.append(i)
        if joined:
            while (root[root] != root).any():
                root = root[root]
            out.append(np.stack([np.array(joined), np.array(joined) + step], axis=1))
        step += 1
    return np.concatenate(out) if out else np.zeros((0, 2), dtype=np.int64)


def _forest(radius: int):
    """Batches sorted by key: whole keys at a time, the last one kept until it is known to be whole."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []

        def emit(pdf: pd.DataFrame) -> pd.DataFrame:
            fps = pdf["fp"].to_numpy().view(np.uint64)
            keys = pdf["key"].to_numpy()
            # pairs within one chunk are met elsewhere when two chunks meet; side 0 meets itself
            side = pdf["side"].to_numpy()
            pair = spanning_links(keys, fps, np.where(side == 0, np.arange(len(side)) + 10, side), radius, np.frombuffer(b"".join(pdf["near"]), np.int8).reshape(len(fps), -1))
            return pd.DataFrame({"a": fps[pair[:, 0]].view(np.int64), "b": fps[pair[:, 1]].view(np.int64)})

        for pdf in batches:
            if not len(pdf):
                continue
            held.append(pdf)
            last = pdf["key"].iloc[-1]
            if pdf["key"].iloc[0] == last:
                continue
            whole = pd.concat(held, ignore_index=True)
            done = int(np.searchsorted((whole["key"].to_numpy() == last), True))
            held = [whole.iloc[done:].reset_index(drop=True)]
            yield emit(whole.iloc[:done].reset_index(drop=True))
        if held:
            yield emit(pd.concat(held, ignore_index=True))

    return run


def _pivots(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for pdf in batches:
        if len(pdf):
            yield pdf.assign(near=[r.tobytes() for r in pivot_table(pdf["fp"].to_numpy().view(np.uint64))])


def blocks_for(n: int, radius: int = RADIUS) -> int:
    """So many blocks that the keys' bits leave a few unrelated ones of n fingerprints under one key; every choice is exact."""
    return next((b for b in range(radius + 2, radius + 4) if 64 * (b - radius) // b >= n.bit_length() - 2), radius + 4)


def links(distinct: DataFrame, blocks: int | None = None, radius: int = RADIUS, most: int = 4096) -> DataFrame:
    """Links (a, b) between different fingerprints that connect all that link; distinct: fp, each once. The pivot table is
    computed and written once; a fingerprint's row of it goes with its keys."""
    distinct = cut(distinct.select("fp").mapInPandas(_pivots, "fp long, near binary"), "pivots")
    masks = block_masks(blocks or blocks_for(distinct.count(), radius), radius)
    choice = F.explode(F.array([F.struct(F.lit(k).alias("c"), F.lit(m - (1 << 64) if m >> 63 else m).cast("long").alias("m")) for k, m in enumerate(masks)]))
    keyed = distinct.select("fp", "near", choice.alias("x")).select("fp", "near", F.xxhash64("x.c", F.col("fp").bitwiseAND(F.col("x.m"))).alias("key"))
    heavy = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > most).select("key", F.ceil(F.col("n") / most).cast("int").alias("chunks"))
    heavy = cut(heavy, "heavy-keys")
    plain = keyed.join(heavy, "key", "left_anti").select("key", "fp", "near", F.lit(0).alias("side"))
    # a fingerprint of chunk c meets chunks 0..chunks-1; side tells the two chunks of a task apart
    c = F.pmod(F.xxhash64(F.lit("chunk"), "fp"), "chunks").cast("int")
    other = F.explode(F.expr("sequence(0, chunks - 1)"))
    spread = keyed.join(heavy, "key").select("key", "fp", "near", c.alias("c"), "chunks").select("key", "fp", "near", "c", other.alias("o"))
    spread = spread.select(
        F.xxhash64("key", F.least("c", "o"), F.greatest("c", "o")).alias("key"), "fp", "near",
        F.when(F.col("c") == F.col("o"), 0).when(F.col("c") < F.col("o"), 1).otherwise(2).alias("side"),
    )
    dealt = plain.union(spread).repartition("key").sortWithinPartitions("key", "fp")
    return dealt.mapInPandas(_forest(radius), "a long, b long").distinct()


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(fp, root) of every fingerprint with a link: large-star and small-star steps until nothing changes. Stars turn a
    component into one around its smallest member; a round's state is a written table."""
    state = cut(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u != v").distinct(), "links")
    before = None
    for _ in range(rounds):
        both = state.union(state.select("v", "u"))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("x"), F.least("u", "m").alias("m"))
        large = both.join(low, both.u == low.x).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.where("u != v")
        least = large.groupBy("u").agg(F.min("v").alias("m")).withColumnRenamed("u", "x")
        met = large.join(least, large.u == least.x)
        state = cut(met.select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").union(least.select(F.col("x").alias("u"), F.col("m").alias("v"))).distinct(), "stars")
        now = state.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.sum(F.col("v").cast("decimal(38,0)"))).collect()[0]
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"components haven't settled in {rounds} rounds")
    return state.groupBy("u").agg(F.min("v").alias("root")).select(F.col("u").alias("fp"), "root")


def near_duplicates(docs: DataFrame, blocks: int | None = None, radius: int = RADIUS) -> DataFrame:
    """doc_id, fp, fingerprint, component_id for each row of docs (doc_id, text)."""
    prints = cut(fingerprints(docs), "fingerprints")
    classes = cut(prints.groupBy("fp").agg(F.min("doc_id").alias("first")), "classes")
    roots = components(links(classes.select("fp"), blocks, radius))
    grouped = classes.join(roots, "fp", "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    ids = grouped.groupBy("root").agg(F.min("first").alias("component_id"))
    named = grouped.join(ids, "root").select("fp", "component_id")
    return prints.join(named, "fp").select("doc_id", "fp", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def op3_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents")).drop("fp")
