"""Exact repeated-substring removal with run-length indexes (the suffix-array way, for repetitive corpora).

A byte goes if a string of LENGTH bytes over it starts anywhere else in the corpus. Every window of LENGTH bytes has a
key: the smallest hash of its GRAM-byte substrings, the same for equal windows. Neighbouring windows with one key are a
run. Runs of one key that are equal as a whole are repeated as a whole and are counted, not compared. What is left are
keys with different runs; these runs (one of each content) meet in a run-length index: the Burrows-Wheeler transform
of their concatenation, as runs of equal characters, with the text positions and the neighbours' common prefix lengths
sampled at the run ends. Matching statistics are streamed from it: away from the samples a position's longest match is
its predecessor's less one byte. Windows whose longest match has LENGTH bytes are repeated.

Keys with more than `most` bytes of different runs are not brought into one task: their windows are counted by content
hash instead, which gives the same windows.

Defined results: a null text is an empty one; texts shorter than LENGTH lose nothing; rows with equal texts are all
repeated, whatever their ids; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, table, text_key
from .passages import repeated_passages

LENGTH, GRAM = 400, 64
#: Bytes of different runs of one key, and of an index over many keys.
MOST, INDEX = 12_000_000, 400_000
_ODD = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93)]


def gram_hashes(data: bytes, gram: int = GRAM) -> np.ndarray:
    """A 64-bit hash of the gram (a power of two, 8 at least) that starts at each byte."""
    h = np.ndarray((len(data) - 7,), "<u8", data, strides=(1,)) * _ODD[0]
    width = 8
    while width < gram:
        h = h[:-width] * _ODD[1] + (h[width:] ^ (h[width:] >> np.uint64(29))) * _ODD[2]
        h ^= h >> np.uint64(32)
        width *= 2
    return (h ^ (h >> np.uint64(31))) * _ODD[3]


def window_minima(h: np.ndarray, size: int) -> np.ndarray:
    """Minimum of every size neighbouring values."""
    m, have = h, 1
    while 2 * have <= size:
        m = np.minimum(m[:-have], m[have:])
        have *= 2
    rest = size - have
    return np.minimum(m[: len(m) - rest], m[rest:]) if rest else m


def split_runs(data: bytes, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Starts, numbers of windows and keys of the runs, and how often each run's key is met in it."""
    h = gram_hashes(data, gram)
    keys = window_minima(h, length - gram + 1)
    starts = np.concatenate(([0], np.flatnonzero(keys[1:] != keys[:-1]) + 1))
    sizes = np.diff(np.append(starts, len(keys)))
    own = keys[starts]
    span = length - gram
    times = np.fromiter((np.count_nonzero(h[s : s + n + span] == k) for s, n, k in zip(starts.tolist(), sizes.tolist(), own, strict=True)), np.int64, len(starts))
    return starts, sizes, own, times


RUNS = "key_a long, key_b long, start int, n int, run_key long, times int, ca long, cb long"


def _runs(length: int, gram: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            parts = []
            for key_a, key_b, text in zip(pdf["key_a"], pdf["key_b"], pdf["text"], strict=True):
                data = (text or "").encode("utf-8", "surrogatepass")
                if len(data) < length:
                    continue
                starts, sizes, keys, times = split_runs(data, length, gram)
                digests = b"".join(xxhash.xxh3_128_digest(data[s : s + n + length - 1]) for s, n in zip(starts.tolist(), sizes.tolist(), strict=True))
                content = np.frombuffer(digests, "<i8").reshape(-1, 2)
                parts.append((np.full(len(starts), key_a), np.full(len(starts), key_b), starts, sizes, keys.view(np.int64), times, content[:, 0], content[:, 1]))
            if parts:
                names = [x.split()[0] for x in RUNS.split(", ")]
                yield pd.DataFrame({k: np.concatenate(v) for k, v in zip(names, zip(*parts, strict=True), strict=True)})

    return run


class RunLengthIndex:
    """Run-length Burrows-Wheeler transform of strings, each closed by an end mark of its own."""

    def __init__(self, strings: list[bytes]):
        sizes = np.array([len(s) for s in strings], dtype=np.int64)
        codes = np.frombuffer(b"".join(s + b"\0" for s in strings), np.uint8).astype(np.uint16) + 1
        ends = np.cumsum(sizes + 1) - 1
        codes[ends] = 0
        self.n = n = len(codes)
        self.starts = ends - sizes
        left = np.repeat(ends, sizes + 1) - np.arange(n)  # characters before the end mark
        order = self._sort(codes, left)
        before = codes[order - 1].astype(np.int32)  # of position 0: the last end mark
        first = np.isin(order, self.starts)
        before[first] = -1 - np.flatnonzero(first)  # end marks differ from each other
        change = np.flatnonzero(before[1:] != before[:-1]) + 1
        self.run_starts = np.concatenate(([0], change))
        self.run_codes = before[self.run_starts]
        # samples: text positions at the first and the last row of each run, and how far they match the row beyond
        self.heads, self.head_match = order[change], self._common(codes, left, order[change], order[change - 1])
        self.tails, self.tail_match = order[change - 1], self.head_match

    @staticmethod
    def _sort(codes: np.ndarray, left: np.ndarray) -> np.ndarray:
        """Suffixes in order, by doubling; what is after an end mark doesn't count, equal suffixes stand by position."""
        n, width = len(codes), 7
        key = np.zeros(n, dtype=np.uint64)
        for k in range(width):
            key <<= np.uint64(9)
            live = left >= k
            key[: n - k] |= np.where(live[: n - k], codes[k:], 0).astype(np.uint64)
        classes = 0
        while True:
            order = np.argsort(key)
            ranked = key[order]
            new = np.empty(n, dtype=bool)
            new[0] = True
            np.not_equal(ranked[1:], ranked[:-1], out=new[1:])
            ranks = np.cumsum(new, dtype=np.uint32)
            rank = np.empty(n, dtype=np.uint32)
            rank[order] = ranks
            if int(ranks[-1]) == classes or int(ranks[-1]) == n:
                placed = (rank.astype(np.uint64) << np.uint64(32)) | np.arange(n, dtype=np.uint64)
                return (np.sort(placed) & np.uint64(0xFFFFFFFF)).astype(np.int64)
            classes = int(ranks[-1])
            key = rank.astype(np.uint64) << np.uint64(32)
            ok = np.flatnonzero(left[: max(0, n - width)] >= width)
            key[ok] |= rank[ok + width]
            width *= 2

    @staticmethod
    def _common(codes: np.ndarray, left: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Length of the common prefix of each two suffixes."""
        most, got, live = np.minimum(left[a], left[b]), np.zeros(len(a), dtype=np.int64), np.arange(len(a))
        width = 8
        while len(live):
            i, j = a[live] + got[live], b[live] + got[live]
            room = np.minimum(width, most[live] - got[live])
            steps = np.arange(width)
            at = steps[None, :] < room[:, None]
            same = (codes[np.where(at, i[:, None] + steps, 0)] == codes[np.where(at, j[:, None] + steps, 0)]) & at
            more = np.where(same.all(axis=1), width, np.argmin(same, axis=1))
            got[live] += more
            live = live[(more == width) & (got[live] < most[live])]
            width = min(64, 2 * width)
        return got

    def matching_statistics(self) -> np.ndarray:
        """For each position of the text the longest match that starts at another position."""
        best = np.zeros(self.n, dtype=np.int64)
        at = np.arange(self.n)
        for places, match in ((self.heads, self.head_match), (self.tails, self.tail_match)):
            until = np.zeros(self.n, dtype=np.int64)  # where the match of a sample ends; later samples never end earlier
            until[places] = places + match
            np.maximum.accumulate(until, out=until)
            np.maximum(best, until - at, out=best)
        return best


def repeated_windows(strings: list[bytes], length: int = LENGTH) -> list[np.ndarray]:
    """For each string, which of its windows have an equal one elsewhere in the strings."""
    index = RunLengthIndex(strings)
    enough = index.matching_statistics() >= length
    return [enough[s : s + len(x) - length + 1] for s, x in zip(index.starts.tolist(), strings, strict=True)]


def intervals(flags: np.ndarray) -> np.ndarray:
    """Rows of from, to (exclusive) of the true stretches."""
    edge = np.flatnonzero(np.diff(np.concatenate(([0], flags.astype(np.int8), [0]))))
    return edge.reshape(-1, 2)


SPANS = "key_a long, key_b long, lo int, hi int"


def _indexed(length: int, most: int):
    """Runs sorted by key: whole keys are gathered up to `most` bytes and indexed."""

    def emit(pdf: pd.DataFrame) -> pd.DataFrame:
        out = []
        for a, b, start, copies, flags in zip(pdf["key_a"], pdf["key_b"], pdf["start"], pdf["copies"], repeated_windows(list(pdf["content"]), length), strict=True):
            if copies == 1:
                out += [(a, b, start + lo, start + hi) for lo, hi in intervals(flags).tolist()]
        return pd.DataFrame(out, columns=["key_a", "key_b", "lo", "hi"])

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []
        size = 0
        for pdf in batches:
            while len(pdf):
                ends = size + np.cumsum(pdf["content"].map(len).to_numpy())
                keys = pdf["run_key"].to_numpy()
                first = np.concatenate(([bool(held) and held[-1]["run_key"].iloc[-1] != keys[0]], keys[1:] != keys[:-1]))
                stops = np.flatnonzero(first & (np.concatenate(([size], ends[:-1])) >= most))
                if not len(stops):
                    held.append(pdf)
                    size = int(ends[-1])
                    break
                whole = pd.concat([*held, pdf.iloc[: stops[0]]], ignore_index=True)
                if len(whole):
                    yield emit(whole)
                held, size, pdf = [], 0, pdf.iloc[stops[0] :]
        if held:
            yield emit(pd.concat(held, ignore_index=True))

    return run


def _contents(length: int):
    """Bytes of the wanted runs of each text."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = []
            for a, b, text, wanted in zip(pdf["key_a"], pdf["key_b"], pdf["text"], pdf["wanted"], strict=True):
                data = text.encode("utf-8", "surrogatepass")
                out += [(a, b, w["start"], w["run_key"], w["ca"], w["cb"], w["copies"], w["heavy"], data[w["start"] : w["start"] + w["n"] + length - 1]) for w in wanted]
            yield pd.DataFrame(out, columns=["key_a", "key_b", "start", "run_key", "ca", "cb", "copies", "heavy", "content"])

    return run


def _window_hashes(length: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for a, b, start, content, copies in zip(pdf["key_a"], pdf["key_b"], pdf["start"], pdf["content"], pdf["copies"], strict=True):
                n = len(content) - length + 1
                digests = np.frombuffer(b"".join(xxhash.xxh3_128_digest(content[k : k + length]) for k in range(n)), "<i8").reshape(-1, 2)
                yield pd.DataFrame({"key_a": a, "key_b": b, "at": start + np.arange(n), "copies": copies, "wa": digests[:, 0], "wb": digests[:, 1]})

    return run


def repeated_spans(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, most: int = MOST, index: int = INDEX) -> DataFrame:
    """key_a, key_b of each text with repeated windows, and spans array<struct<lo, hi>> of first and last + 1 window."""
    texts = docs.select(*text_key("text"), "text").where(F.octet_length("text") >= length)
    runs = cut(texts.mapInPandas(_runs(length, gram), RUNS), "runs")
    contents = runs.groupBy("run_key", "ca", "cb").agg(
        F.count(F.lit(1)).alias("copies"), F.min(F.struct("key_a", "key_b", "start")).alias("first"), F.first("n").alias("n"), F.first("times").alias("times")
    )
    contents = cut(contents.select("run_key", "ca", "cb", "copies", "first.*", "n", "times"), "contents")
    # a key that a run holds twice may repeat a window within the run
    groups = contents.groupBy("run_key").agg(F.count(F.lit(1)).alias("different"), F.sum(F.col("n") + length - 1).alias("bytes"), F.max("times").alias("times"), F.min("copies").alias("fewest"))
    # runs of which there are copies are repeated anyway: a key where all are so has nothing left to ask
    groups = groups.where("fewest = 1 and (different > 1 or times > 1)").select("run_key", (F.col("bytes") > most).alias("heavy"))
    wanted = contents.join(groups, "run_key").groupBy("key_a", "key_b").agg(F.collect_list(F.struct("start", "n", "run_key", "ca", "cb", "copies", "heavy")).alias("wanted"))
    found = texts.join(wanted.hint("shuffle_hash"), ["key_a", "key_b"]).mapInPandas(
        _contents(length), "key_a long, key_b long, start int, run_key long, ca long, cb long, copies long, heavy boolean, content binary"
    )
    # rows with equal texts give equal contents: one of each goes on
    found = cut(found.groupBy("run_key", "ca", "cb").agg(*[F.min(c).alias(c) for c in ("key_a", "key_b", "start", "copies", "heavy", "content")]), "run-contents")
    light = found.where("not heavy").repartition("run_key").sortWithinPartitions("run_key", "ca", "cb")
    matched = light.mapInPandas(_indexed(length, index), SPANS)
    windows = cut(found.where("heavy").mapInPandas(_window_hashes(length), "key_a long, key_b long, at int, copies long, wa long, wb long"), "heavy-windows")
    twice = windows.groupBy("wa", "wb").agg(F.count(F.lit(1)).alias("k")).where("k > 1").select("wa", "wb")
    hashed = windows.where("copies = 1").join(twice, ["wa", "wb"], "left_semi").selectExpr("key_a", "key_b", "at as lo", "at + 1 as hi")
    copied = runs.join(contents.where("copies > 1").select("run_key", "ca", "cb"), ["run_key", "ca", "cb"], "left_semi").selectExpr("key_a", "key_b", "start as lo", "start + n as hi")
    # equal texts say the same: one of each goes on
    return matched.union(hashed).union(copied).groupBy("key_a", "key_b").agg(F.collect_set(F.struct("lo", "hi")).alias("spans"))


def kept_ranges(spans: list[tuple[int, int]], n_bytes: int, length: int = LENGTH) -> tuple[list[tuple[int, int]], int]:
    """Byte ranges that stay, and the number of maximal removed runs. spans: windows, first and last + 1."""
    kept, at, removed = [], 0, 0
    for lo, hi in sorted(spans):
        end = hi - 1 + length
        if lo > at or not removed:
            if lo > at:
                kept.append((at, lo))
            removed += 1
        at = max(at, end)
    if at < n_bytes:
        kept.append((at, n_bytes))
    return kept, removed


def remove_repeats(docs: DataFrame, length: int = LENGTH, keep_text: bool = False, passages: bool = False, **sizes: int) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 and, if asked for, the kept bytes, for each row of docs (doc_id, text).
    passages: also repeats_passage, 1 if bytes went or a passage of over 50 words stands elsewhere too, though under `length` bytes."""
    spans = repeated_spans(docs, length, **sizes)
    if passages:
        spans = cut(spans, "spans")
        more = repeated_passages(docs, spans.select("key_a", "key_b")).withColumn("again", F.lit(1))
        spans = spans.join(more, ["key_a", "key_b"], "full_outer")
    else:
        spans = spans.withColumn("again", F.lit(None).cast("int"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), *text_key("text"), "text")
    joined = rows.join(spans.hint("shuffle_hash"), ["key_a", "key_b"], "left").select("doc_id", "text", F.col("spans.lo").alias("lo"), F.col("spans.hi").alias("hi"), F.coalesce("again", F.lit(0)).alias("again"))
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * keep_text + ", repeats_passage int" * passages

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = []
            for doc_id, text, lo, hi, again in zip(pdf["doc_id"].astype("Int64"), pdf["text"], pdf["lo"], pdf["hi"], pdf["again"], strict=True):
                data = (text or "").encode("utf-8", "surrogatepass")
                kept, n = data, 0
                if lo is not None:
                    ranges, n = kept_ranges(list(zip(lo.tolist(), hi.tolist(), strict=True)), len(data), length)
                    kept = b"".join(data[a:b] for a, b in ranges)
                row = (doc_id, len(data), len(data) - len(kept), n, hashlib.sha256(kept).hexdigest())
                out.append(row + (kept,) * keep_text + (int(again or n > 0),) * passages)
            yield pd.DataFrame(out, columns=[x.split()[0] for x in schema.split(", ")]).astype({"doc_id": "Int64"})

    return joined.mapInPandas(run, schema)


def op10_run_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"), passages=True)
