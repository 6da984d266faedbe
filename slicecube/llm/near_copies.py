"""Groups of near copies by shingle sets: texts link where their sets of SHINGLE words have a Jaccard similarity of at
least ALIKE, counted on the sets themselves, and where op3's fingerprints link.

Candidates come from MinHash bands: a pair at the limit shares none of the BANDS with a chance of 4e-4. In a bucket of at
most WHOLE texts all pairs are looked at. Of its larger buckets a text takes one for each of the DEALS of a round, in a
chunk of it at random, where each text proposes its nearest and the one nearest to all; rounds go on, over what isn't
connected yet, until one brings no link. What is still apart in a bucket then is compared in whole: every text outside its
most common group with all of the bucket. Sketches of a byte for each minimum drop the pairs that are far from the limit.

Defined results: words as in simhash; a text of fewer words is one shingle; null and empty texts are alike; equal texts
are one node.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, text_key
from .neighbours import _bounds, whole_runs
from .simhash import components, fingerprint
from .simhash import links as fingerprint_links

SHINGLE, ALIKE = 5, 0.8
BANDS, ROWS = 20, 5
#: Least share of equal sketch bytes: four deviations under a pair at the limit.
LOOSE = 0.64
WHOLE, MOST, DEALS = 64, 512, 3
#: Texts of a bucket that meet MOST strays at once in the last comparison.
SIDE = 8192
#: Bits of a filter of node hashes, whatever their number: 262144 words of 64 bits.
SLOTS = 24


def shingles(text: str | None, shingle: int = SHINGLE) -> np.ndarray:
    """Hashes of the different runs of `shingle` words."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    runs = [b" ".join(words[k : k + shingle]) for k in range(max(1, len(words) - shingle + 1))] if words else []
    return np.unique(np.fromiter(map(xxhash.xxh64_intdigest, runs), np.uint64, len(runs)))


def minima(h: np.ndarray) -> np.ndarray:
    """The least value of each of BANDS * ROWS hashes over a set; an empty set has zeros."""
    rng = np.random.default_rng(5)
    odd, add = (rng.integers(0, 1 << 64, size=BANDS * ROWS, dtype=np.uint64) for _ in range(2))
    odd |= np.uint64(1)
    if not len(h):
        return np.zeros(BANDS * ROWS, dtype=np.uint64)
    parts = [(h[k : k + 4096, None] * odd + add).min(axis=0) for k in range(0, len(h), 4096)]
    return np.min(parts, axis=0)


def sketches(docs: DataFrame) -> DataFrame:
    """node (hash of the text), fp (op3's fingerprint), sketch (a byte for each minimum), bands (keys) for each row of docs (text)."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            least = [minima(shingles(t)) for t in pdf["text"]]
            bands = [[xxhash.xxh64_intdigest(m[k * ROWS : (k + 1) * ROWS].tobytes(), k) - (1 << 63) for k in range(BANDS)] for m in least]
            fps = np.array([fingerprint(t) for t in pdf["text"]], dtype=np.uint64).view(np.int64)
            yield pd.DataFrame({"node": pdf["node"], "fp": fps, "sketch": [(m >> np.uint64(20)).astype(np.uint8).tobytes() for m in least], "bands": bands})

    return docs.select(text_key("text")[0].alias("node"), "text").mapInPandas(run, "node long, fp long, sketch binary, bands array<long>")


def _propose(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Rows (at, node, root, sketch) sorted by at: pairs of nodes of different roots that may link."""
    for pdf in whole_runs(batches, "at"):
        node, root = pdf["node"].to_numpy(), pdf["root"].to_numpy()
        x = np.frombuffer(b"".join(pdf["sketch"]), np.uint8).reshape(len(node), -1)
        found: list[tuple[np.ndarray, np.ndarray]] = []
        bounds = _bounds(pdf["at"].to_numpy())
        for a, b in zip(bounds, bounds[1:], strict=False):
            if b - a < 2:
                continue
            alike = np.stack([(x[a:b] == row).mean(axis=1, dtype=np.float32) for row in x[a:b]])
            hub = int(alike.sum(axis=1).argmax())
            alike[root[a:b, None] == root[None, a:b]] = 0
            if b - a <= WHOLE:
                i, j = np.nonzero(np.triu(alike >= LOOSE, 1))
            else:
                i = np.tile(np.arange(b - a), 2)
                j = np.concatenate([alike.argmax(axis=1), np.full(b - a, hub)])
                ok = alike[i, j] >= LOOSE
                i, j = i[ok], j[ok]
            found.append((node[a:b][i], node[a:b][j]))
        if found:
            u, v = (np.concatenate(c) for c in zip(*found, strict=True))
            yield pd.DataFrame({"a": np.minimum(u, v), "b": np.maximum(u, v)}).drop_duplicates()


def _strays(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Rows (at, stray, node, root, sketch) sorted by at: pairs of a stray and any other row, of different roots, that may link."""
    for pdf in whole_runs(batches, "at"):
        node, root, stray = pdf["node"].to_numpy(), pdf["root"].to_numpy(), pdf["stray"].to_numpy()
        x = np.frombuffer(b"".join(pdf["sketch"]), np.uint8).reshape(len(node), -1)
        bounds = _bounds(pdf["at"].to_numpy())
        for a, b in zip(bounds, bounds[1:], strict=False):
            all_ = a + np.flatnonzero(~stray[a:b])
            near = []
            for i in a + np.flatnonzero(stray[a:b]):
                j = all_[((x[all_] == x[i]).mean(axis=1, dtype=np.float32) >= LOOSE) & (root[all_] != root[i])]
                near.append(pd.DataFrame({"a": np.minimum(node[i], node[j]), "b": np.maximum(node[i], node[j])}))
            if near:
                yield pd.concat(near, ignore_index=True).drop_duplicates()


def _apart(here: DataFrame, marks: DataFrame) -> DataFrame:
    """Every pair (a, b) that may link in the buckets of here (key, node, root), less those within a bucket's most common root:
    strays in chunks of MOST meet all of the bucket in chunks of SIDE."""
    counted = here.groupBy("key", "root").agg(F.count(F.lit(1)).alias("k"))
    common = cut(counted.groupBy("key").agg(F.sum("k").alias("n"), F.max_by("root", F.struct("k", "root")).alias("most"), F.max("k").alias("k")).where("k < n"), "open-counts")
    rows = here.select("key", "node", "root").join(common, "key").join(marks, "node")
    strays, sides = F.ceil((F.col("n") - F.col("k")) / MOST), F.ceil(F.col("n") / SIDE)
    own, other = F.pmod(F.xxhash64("node"), strays), F.pmod(F.xxhash64("node"), sides)
    left = rows.where("root != most").withColumn("side", F.explode(F.sequence(F.lit(0).cast("long"), sides - 1)))
    left = left.select(F.xxhash64("key", own, "side").alias("at"), F.lit(True).alias("stray"), "node", "root", "sketch")
    right = rows.withColumn("chunk", F.explode(F.sequence(F.lit(0).cast("long"), strays - 1)))
    right = right.select(F.xxhash64("key", "chunk", other).alias("at"), F.lit(False).alias("stray"), "node", "root", "sketch")
    met = left.union(right).repartition("at").sortWithinPartitions("at")
    return cut(met.mapInPandas(_strays, "a long, b long").distinct(), "apart")


def among(rows: DataFrame, nodes: DataFrame, col: str = "node") -> tuple[DataFrame, DataFrame]:
    """rows whose hash may be one of nodes, and the rows whose hash is none: a filter of 2**SLOTS bits, which is broadcast, so
    that long rows need no shuffle to be told apart. The more nodes, the more of the others stay in the first part."""
    slot = lambda c: F.shiftrightunsigned(F.col(c), 64 - SLOTS)
    at = nodes.select(slot("node").alias("_s")).distinct()
    words = at.groupBy(F.shiftright("_s", 6).alias("_w")).agg(F.bit_or(F.expr("shiftleft(1L, cast(_s & 63 as int))")).alias("_bits"))
    words = F.broadcast(cut(words, "filter"))  # 2**(SLOTS - 6) rows at most
    met = rows.withColumn("_w", F.shiftright(slot(col), 6)).withColumn("_s", slot(col)).join(words, "_w", "left")
    known = F.coalesce(F.expr("getbit(_bits, cast(_s & 63 as int))"), F.lit(0)) == 1
    return tuple(met.where(c).select(*rows.columns) for c in (known, ~known))


def _sets(docs: DataFrame, nodes: DataFrame) -> DataFrame:
    """(node, s) with the shingle set of every text of docs that is one of nodes, written once for all rounds."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pd.DataFrame({"node": pdf["node"], "s": [shingles(t).view(np.int64) for t in pdf["text"]]})

    texts, _ = among(docs.select(text_key("text")[0].alias("node"), "text"), nodes)
    texts = texts.join(nodes.select("node").distinct(), "node", "left_semi")
    return cut(texts.dropDuplicates(["node"]).mapInPandas(run, "node long, s array<long>"), "shingle-sets")


def _verified(pairs: DataFrame, sets: DataFrame, alike: float) -> DataFrame:
    """The pairs (a, b) whose sets reach the limit."""
    left, right = sets.select(F.col("node").alias("a"), F.col("s").alias("sa")), sets.select(F.col("node").alias("b"), F.col("s").alias("sb"))
    both = pairs.join(left, "a").join(right, "b").withColumn("n", F.size(F.array_intersect("sa", "sb")))
    return both.where(F.col("n") >= alike * (F.size("sa") + F.size("sb") - F.col("n"))).select("a", "b")


def _printed(prints: DataFrame) -> DataFrame:
    """Links (a, b) of nodes whose fingerprints are equal or link; each fingerprint stands for its nodes by the least one."""
    least = cut(prints.groupBy("fp").agg(F.min("node").alias("rep")), "fingerprint-nodes")
    equal = prints.join(least, "fp").where("node != rep").select(F.col("node").alias("a"), F.col("rep").alias("b"))
    near = fingerprint_links(least.select("fp"))
    a, b = least.select(F.col("fp").alias("a"), F.col("rep").alias("ra")), least.select(F.col("fp").alias("b"), F.col("rep").alias("rb"))
    return equal.union(near.join(a, "a").join(b, "b").select("ra", "rb"))


def near_copies(docs: DataFrame, alike: float = ALIKE) -> DataFrame:
    """(node, root) of every text of docs (text) that has a link."""
    prints = cut(sketches(docs).dropDuplicates(["node"]), "sketches")
    keyed = prints.select("node", F.explode("bands").alias("key"))
    common = cut(keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "common-bands")
    shared = cut(keyed.join(common, "key"), "buckets")
    marks, sets, large = prints.select("node", "sketch"), _sets(docs, shared), F.col("n") > WHOLE
    roots, links, turn = None, cut(_printed(prints), "fingerprint-links"), 0
    while True:
        if roots is None:
            here = shared.withColumn("root", F.col("node"))
        else:
            here = shared.where(large).join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
            open_ = cut(here.groupBy("key").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo < hi").select("key"), "open-buckets")
            if not open_.limit(1).count():
                return roots
            here = here.join(open_, "key", "left_semi")
        deals = F.explode(F.array([F.lit(turn * DEALS + k) for k in range(DEALS)]))
        dealt = here.where(large).withColumn("deal", deals).groupBy("node", "deal").agg(F.min(F.struct(F.xxhash64("key", "deal"), "key", "n", "root")).alias("x"))
        rows = here.where(~large).withColumn("deal", F.lit(0)).unionByName(dealt.select("node", "deal", "x.key", "x.n", "x.root"))
        part = F.pmod(F.xxhash64("node", "deal"), F.ceil(F.col("n") / MOST))
        rows = rows.join(marks, "node").select(F.xxhash64("key", "deal", part).alias("at"), "node", "root", "sketch")
        pairs = cut(rows.repartition("at").sortWithinPartitions("at").mapInPandas(_propose, "a long, b long").distinct(), "candidates")
        new = cut(_verified(pairs, sets, alike), "near-links")
        brought = new.limit(1).count()
        if turn and not brought:
            break
        links = links.union(new)
        roots = cut(components(links).withColumnRenamed("fp", "node"), "roots")
        turn += 1
    new = cut(_verified(_apart(here.select("key", "node", "root"), marks), sets, alike), "last-links")
    return cut(components(links.union(new)).withColumnRenamed("fp", "node"), "roots") if new.limit(1).count() else roots
