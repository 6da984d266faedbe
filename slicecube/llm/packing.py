"""Sequence packing: first-fit decreasing on a tournament tree of bin capacities, in randomised groups of documents.

A document is its token ids and one end token. It is cut into full sequences and one rest; the rests of a group
are packed by first-fit decreasing. Groups come from a hash of the document, hold a bounded expected number of rests and are packed independently, so no task depends on the size of the corpus.

Defined results: a null text is an empty one (one end token); repeated rows are documents of their own; null ids are
kept; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import zlib
from array import array
from collections.abc import Iterator
from functools import lru_cache
from itertools import islice
from string import punctuation

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, table

SEQUENCE = 4096
END = 2
_MARKS = punctuation
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, deal long"


def default_tokenizer() -> str:
    from slicecube import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


class WordIds:
    """Ids of a text as little-endian uint32 bytes. Spaces and line feeds are never part of a token of this vocabulary,
    so what stands between them is encoded once. The first `most` words met are kept, which are the frequent ones;
    later words are encoded once for each batch."""

    def __init__(self, path: str, most: int = 700_000):
        from tokenizers import Tokenizer

        self.tokenizer, self.most, self.known = Tokenizer.from_file(path), most, {"": b""}
        vocabulary = self.tokenizer.get_vocab()
        self.closes = np.zeros(max(vocabulary.values()) + 1, dtype=bool)
        self.closes[[i for token, i in vocabulary.items() if token.endswith("</w>")]] = True

    def _one_by_one(self, words: list[str]) -> None:
        for word, got in zip(words, self.tokenizer.encode_batch_fast(words, add_special_tokens=False), strict=True):
            self.known[word] = array("I", got.ids).tobytes()

    def _together(self, words: list[str]) -> None:
        """Words of letters alone: each is one piece for the merges, whose last id closes a word."""
        for k in range(0, len(words), 4000):
            part = words[k : k + 4000]
            ids = np.asarray(self.tokenizer.encode(" ".join(part), add_special_tokens=False).ids, dtype="<u4")
            stops = (4 * (np.flatnonzero(self.closes[ids]) + 1)).tolist()
            if len(stops) != len(part):
                self._one_by_one(part)
                continue
            data = ids.tobytes()
            self.known.update(zip(part, (data[a:b] for a, b in zip([0, *stops], stops, strict=False)), strict=True))

    def _learn(self, new: list[str]) -> None:
        """Letters with ASCII marks behind them are two pieces: the letters and the marks."""
        split = [(w, w.rstrip(_MARKS)) for w in new]
        cores = {c for w, c in split if c.isalpha()}
        self._together([c for c in cores if c not in self.known])
        rest = [w for w, c in split if not c.isalpha()]
        self._one_by_one(list({w[len(c) :] for w, c in split if c.isalpha() and len(c) < len(w)}.difference(self.known).union(rest)))
        known = self.known
        for w, c in split:
            if len(c) < len(w) and c.isalpha():
                known[w] = known[c] + known[w[len(c) :]]

    def encode(self, texts: list[str]) -> list[bytes]:
        """One bytes object for each text."""
        split = [t.replace("\n", " ").split(" ") for t in texts]
        before = len(self.known)
        self._learn(list(set().union(*split).difference(self.known)))
        out = [b"".join(map(self.known.__getitem__, words)) for words in split]
        if len(self.known) > self.most:  # what this batch has brought goes again
            for word in list(islice(reversed(self.known), len(self.known) - max(before, self.most))):
                del self.known[word]
        return out


@lru_cache(maxsize=1)
def word_ids(path: str) -> WordIds:
    """One for each Python worker, whatever number of tasks it runs."""
    return WordIds(path)


def _pieces(path: str, size: int, end: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ids, stop = word_ids(path), np.asarray([end], dtype="<u4").tobytes()
        for pdf in batches:
            rows = []
            texts = ["" if t is None else t for t in pdf["text"]]
            for lo in range(0, len(texts), 1024):
                for doc_id, data, deal in zip(pdf["doc_id"][lo : lo + 1024], ids.encode(texts[lo : lo + 1024]), pdf["deal"][lo : lo + 1024], strict=True):
                    data += stop
                    total = len(data) // 4
                    for start in range(0, total, size):
                        part = data[4 * start : 4 * (start + size)]
                        rows.append((doc_id, start, len(part) // 4, zlib.crc32(part), total, deal))
            out = pd.DataFrame(rows, columns=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "deal"])
            yield out.astype({"doc_id": "Int64"})

    return run


def first_fit_decreasing(lengths: np.ndarray, size: int = SEQUENCE) -> tuple[np.ndarray, np.ndarray]:
    """Bin and offset of each item. The tree's leaves hold what is left in each bin, each inner node the larger of its
    two children; going left whenever the left child is large enough finds the first bin that fits in log2(items)."""
    n = len(lengths)
    leaves = 1 << max(0, (n - 1).bit_length())
    tree = [size] * (2 * leaves)
    bins, offsets = np.zeros(n, dtype=np.int64), np.zeros(n, dtype=np.int64)
    for item in np.argsort(-lengths, kind="stable").tolist():
        need, node = int(lengths[item]), 1
        while node < leaves:
            node *= 2
            if tree[node] < need:
                node += 1
        bins[item], offsets[item] = node - leaves, size - tree[node]
        tree[node] -= need
        while node > 1:
            node //= 2
            tree[node] = max(tree[2 * node], tree[2 * node + 1])
    return bins, offsets


def _pack(size: int):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["doc_id", "start", "length", "ids_crc32"], kind="stable").reset_index(drop=True)
        bins, offsets = first_fit_decreasing(pdf["length"].to_numpy(), size)
        return pdf.assign(sequence_id=pdf["deal"].astype("int64") * (1 << 32) + bins, offset=offsets).drop(columns="deal")

    return run


def pack(docs: DataFrame, tokenizer_path: str | None = None, size: int = SEQUENCE, end: int = END, group: int = 4000) -> DataFrame:
    """Pieces of documents (doc_id, text) with their sequence and their offset in it. group: documents expected in one group."""
    groups = max(1, -(-docs.count() // group))
    deal = F.pmod(F.xxhash64("doc_id", "text", F.monotonically_increasing_id()), F.lit(groups))
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").withColumn("deal", deal)
    # written before they are dealt: a task that runs again finds every piece in its group
    pieces = cut(slim.mapInPandas(_pieces(tokenizer_path or default_tokenizer(), size, end), PIECES), "pieces")
    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    return pieces.groupBy("deal").applyInPandas(_pack(size), schema)


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
