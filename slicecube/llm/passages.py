"""Texts that hold a passage of WORDS words which also stands elsewhere, whatever its bytes.

Of the grams of GRAM words in each window of WORDS words the one of the smallest hash is the window's fingerprint, so two
places with the same window have the same fingerprint. Fingerprints that stand at one place only end there. Around the
others each window gets a 128-bit hash of its own, and windows that stand at two places or more are the passages. Words
are parted by blanks (space, tab to carriage return) and compared as they are.

Defined results: null and empty texts and texts of fewer words hold none; a text that stands in two rows holds what it
holds twice; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, text_key

WORDS, GRAM = 51, 16
_SEEDS = (0, 1)
_ODD = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)]


def _joined(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Hash of two neighbouring stretches from their hashes."""
    z = x * _ODD[0] + (y ^ (y >> np.uint64(31))) * _ODD[1]
    return z ^ (z >> np.uint64(29))


def stretches(h: np.ndarray, size: int) -> np.ndarray:
    """Hash of every `size` neighbouring values."""
    parts, cur, width, at = [], h, 1, 0
    while width <= size:
        if size & width:
            parts.append((at, cur))
            at += width
        cur, width = (_joined(cur[:-width], cur[width:]) if len(cur) > width else cur[:0]), 2 * width
    n = max(0, len(h) - size + 1)
    got = parts[0][1][:n]
    for start, part in parts[1:]:
        got = _joined(got, part[start : start + n])
    return got


def word_hashes(text: str, seed: int) -> np.ndarray:
    words = text.encode("utf-8", "surrogatepass").split()
    return np.fromiter((xxhash.xxh64_intdigest(w, seed) for w in words), np.uint64, len(words))


def grams_and_minima(h: np.ndarray, words: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the grams, and of each window the smallest of them."""
    least, have, size = stretches(h, gram), 1, words - gram + 1
    grams = least
    while 2 * have <= size:
        least = np.minimum(least[:-have], least[have:])
        have *= 2
    rest = size - have
    return grams, np.minimum(least[: len(least) - rest], least[rest:]) if rest else least


def _fingerprints(words: int, gram: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = []
            for a, b, text in zip(pdf["key_a"], pdf["key_b"], pdf["text"], strict=True):
                h = word_hashes(text, _SEEDS[0])
                if len(h) < words:
                    continue
                grams, least = grams_and_minima(h, words, gram)
                prints, (each, times) = np.unique(least), np.unique(grams, return_counts=True)
                out.append((np.full(len(prints), a), np.full(len(prints), b), prints.view(np.int64), times[np.searchsorted(each, prints)]))
            if out:
                yield pd.DataFrame(dict(zip(("key_a", "key_b", "print", "places"), map(np.concatenate, zip(*out, strict=True)), strict=True)))

    return run


def _windows(words: int, gram: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for a, b, text, wanted in zip(pdf["key_a"], pdf["key_b"], pdf["text"], pdf["wanted"], strict=True):
                h = word_hashes(text, _SEEDS[0])
                asked = np.isin(grams_and_minima(h, words, gram)[1], np.asarray(wanted).view(np.uint64))
                wa, wb = stretches(h, words)[asked], stretches(word_hashes(text, _SEEDS[1]), words)[asked]
                yield pd.DataFrame({"key_a": a, "key_b": b, "wa": wa.view(np.int64), "wb": wb.view(np.int64)})

    return run


def repeated_passages(docs: DataFrame, known: DataFrame, words: int = WORDS, gram: int = GRAM) -> DataFrame:
    """(key_a, key_b) of the texts of docs (text) that hold a repeated passage, besides those of known (key_a, key_b)."""
    texts = docs.where(F.octet_length("text") >= 2 * words - 1).select(*text_key("text"), "text")
    prints = cut(texts.mapInPandas(_fingerprints(words, gram), "key_a long, key_b long, print long, places long"), "passage-prints")
    twice = prints.groupBy("print").agg(F.sum("places").alias("n")).where("n > 1").select("print")
    asking = prints.join(known.hint("shuffle_hash"), ["key_a", "key_b"], "left_anti").select("print").distinct()
    asked = cut(twice.join(asking, "print", "left_semi"), "passage-asked")
    wanted = prints.join(asked, "print", "left_semi").groupBy("key_a", "key_b").agg(F.collect_set("print").alias("wanted"))
    near = texts.join(wanted.hint("shuffle_hash"), ["key_a", "key_b"])
    windows = cut(near.mapInPandas(_windows(words, gram), "key_a long, key_b long, wa long, wb long"), "passage-windows")
    again = cut(windows.groupBy("wa", "wb").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("wa", "wb"), "passages")
    return windows.join(again, ["wa", "wb"], "left_semi").select("key_a", "key_b").distinct()
