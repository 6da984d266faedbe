"""Operators with exact answers against brute force, on small fixtures with nulls, ties, repeated rows and empty tables."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pandas as pd
import pytest
import xxhash
from pyspark.sql import functions as F

from slicecube.llm import chat, decontaminate, line_dedup, packing, registry, run_index, simhash

DOCS = "doc_id long, text string, key_a string, fp int, lang string"
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def documents(spark, rows):
    """Documents with further columns whose names the operators use themselves."""
    return spark.createDataFrame([(i, t, "x", 1, None) for i, t in rows], DOCS)


def corpus(seed=0, n=60):
    rng = random.Random(seed)
    words = ["alpha", "Beta", "gamma", "ÉTÉ", "été", "delta.", "x", "42", "Ωmega", "fin"]
    shared = " ".join(rng.choice(words) for _ in range(40))
    rows = []
    for i in range(n):
        text = " ".join(rng.choice(words) + str(rng.randint(0, 30)) for _ in range(rng.randint(0, 80)))
        if i % 4 == 0:
            text += "\n" + shared + "\n" + rng.choice(["tail", ""])
        if i % 7 == 0:
            text += "\nrow one\nrow two\nrow three"
        rows.append((i, text))
    rows += [(None, rows[3][1]), (5, rows[5][1]), (5, "other text of a repeated id"), (100, None), (101, ""), (102, rows[8][1]), (103, rows[8][1]), (104, "\n\n"), (105, "word " * 3000)]
    return rows


def words_of(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").translate(LOWER))


@pytest.mark.parametrize("items", [[(1, "alpha Beta, gamma"), (2, "x"), (3, None), (4, ""), (None, "fin fin")], []])
def test_decontamination(spark, items):
    rows = corpus()
    long = [(10, " ".join(words_of(rows[4][1])[-38:-10])), (11, " ".join(words_of(rows[9][1])[:12])), (12, " ".join(words_of(rows[9][1])[:12])), (7, "word " * 11)]
    items = items and items + long
    got = decontaminate.contamination(documents(spark, rows), spark.createDataFrame(items, "item_id long, text string")).collect()
    windows = defaultdict(set)
    for i, t in items:
        w = words_of(t)
        for k in range(max(1, len(w) - 9) if w else 0):
            windows[tuple(w[k : k + 10])].add("null" if i is None else str(i))
    want = []
    for i, t in rows:
        w, hit, found = words_of(t), set(), set()
        for win, ids in windows.items():
            for k in range(len(w) - len(win) + 1):
                if tuple(w[k : k + len(win)]) == win:
                    hit |= set(range(k, k + len(win)))
                    found |= ids
        want.append((i, len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit)))
    assert sorted(map(str, want)) == sorted(str((r.doc_id, r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated)) for r in got)


def test_decontamination_of_nothing(spark):
    none = spark.createDataFrame([], DOCS)
    assert decontaminate.contamination(none, spark.createDataFrame([(1, "a b c d e f g h i j k")], "item_id long, text string")).count() == 0


def reference_fingerprint(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(LOWER))
    if not w:
        return 0
    shingles = [" ".join(w[k : k + 4]) for k in range(len(w) - 3)] if len(w) >= 4 else [" ".join(w)]
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash(spark):
    rows = corpus(1) + [(200 + k, corpus(1)[8][1] + f" more{k}") for k in range(6)]
    got = simhash.near_duplicates(documents(spark, rows)).collect()
    fps = [reference_fingerprint(t) for _, t in rows]
    assert Counter((r.doc_id, r.fingerprint) for r in got) == Counter((i, f"{f:016x}") for (i, _), f in zip(rows, fps, strict=True))
    group = list(range(len(rows)))
    for _ in rows:
        for a in range(len(rows)):
            for b in range(len(rows)):
                if (fps[a] ^ fps[b]).bit_count() <= 4:
                    group[a] = group[b] = min(group[a], group[b])
    least = defaultdict(list)
    for (i, _), g in zip(rows, group, strict=True):
        least[g] += [i] if i is not None else []
    assert Counter((r.doc_id, r.component_id) for r in got) == Counter((i, min(least[g], default=None)) for (i, _), g in zip(rows, group, strict=True))
    assert simhash.near_duplicates(spark.createDataFrame([], DOCS)).count() == 0


@pytest.mark.parametrize("most", [4096, 40])
def test_links_of_dense_and_sparse_groups(spark, most):
    """A ball of fingerprints with chains round it; hot keys are split into chunks that meet pairwise."""
    rng = np.random.default_rng(5)
    centre = int(rng.integers(0, 1 << 63))
    fps = {centre ^ sum(1 << int(b) for b in rng.choice(64, rng.integers(0, 4), replace=False)) for _ in range(300)} | {int(x) for x in rng.integers(0, 1 << 63, 300)}
    signed = [f - (1 << 64) if f >> 63 else f for f in sorted(fps)]
    df = spark.createDataFrame([(f,) for f in signed], "fp long")
    got = {r.fp: r.root for r in simhash.components(simhash.links(df, most=most)).collect()}
    arr = np.array(signed, dtype=np.int64).view(np.uint64)
    root = list(range(len(arr)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(arr)):
        for b in np.flatnonzero(np.bitwise_count(arr[a + 1 :] ^ arr[a]) <= 4) + a + 1:
            x, y = find(a), find(int(b))
            root[max(x, y)] = min(x, y)
    want = defaultdict(set)
    for k in range(len(arr)):
        want[find(k)].add(signed[k])
    have = defaultdict(set)
    for f in signed:
        have[got.get(f, f)].add(f)
    assert sorted(map(sorted, want.values())) == sorted(map(sorted, have.values()))


def test_line_dedup_and_its_sql(spark):
    rows = corpus(2) + [(300, "a\nb\nc\na\nb\nc\na"), (301, "b\nc"), (302, "c\na\nz"), (300, "a\nb\nc\na\nb\nc\na")]
    got = line_dedup.dedup_lines(documents(spark, rows)).select("row.doc_id", "row.key_a", "text", "n_lines", "n_removed").collect()
    con = duckdb.connect()
    docs = pd.DataFrame({"doc_id": pd.array([i for i, _ in rows], dtype="Int64"), "text": [t for _, t in rows]})
    con.register("documents", docs)
    want = con.execute(line_dedup.ORACLE_SQL).fetchall()
    names = [c[0] for c in con.execute(line_dedup.ORACLE_SQL).description]
    want = [tuple(r[names.index(c)] for c in ("doc_id", "text", "n_lines", "n_removed")) for r in want]
    assert Counter((r.doc_id, r.text, r.n_lines, r.n_removed) for r in got) == Counter(want)
    assert {r.key_a for r in got} == {"x"}
    assert {r.text for r in got if r.doc_id == 301} == {""}
    assert line_dedup.dedup_lines(spark.createDataFrame([], DOCS)).count() == 0


def test_chat(spark):
    turns = [(1, 0, "user", "a"), (1, 1, "bot", "b"), (2, 0, "user", "a"), (3, 0, "user", "a"), (3, 1, "bot", "b"), (3, 2, "user", "c"), (4, 0, "user", "a"), (4, 1, "bot", "B"), (None, 0, None, None), (5, 0, "", ""), (6, 0, None, ""), (7, 5, "user", "a"), (7, 9, "bot", "B"), (8, 0, "user", "a"), (8, 0, "user", "a")]
    df = spark.createDataFrame([(*t, 1) for t in turns], "conv_id long, turn long, role string, text string, whole int")
    got = chat.render(chat.collapse(df)).collect()
    con = duckdb.connect()
    con.execute("CREATE TABLE conversations (conv_id BIGINT, turn BIGINT, role VARCHAR, text VARCHAR)")
    con.executemany("INSERT INTO conversations VALUES (?, ?, ?, ?)", turns)
    assert sorted(map(str, con.execute(chat.ORACLE_SQL).fetchall())) == sorted(str((r.conv_id, r.n_turns, r.n_copies, r.rendered)) for r in got)
    assert {r.conv_id for r in got} == {3, 4, None, 5, 6, 8}
    assert chat.collapse(spark.createDataFrame([], df.schema)).count() == 0


def test_packing_round_trip(spark):
    from tokenizers import Tokenizer

    rows = corpus(3) + [(400, "Don't <|endoftext|> x" * 3), (401, "ΑΣ, İ½ 日本語。\x1c\tab12!!'s"), (402, "long words here " * 4000)]
    got = packing.pack(documents(spark, rows)).toPandas()
    t = Tokenizer.from_file(packing.default_tokenizer())
    want = Counter()
    for i, text in rows:
        ids = np.array([*t.encode(text or "", add_special_tokens=False).ids, 2], dtype="<u4")
        want.update((-1 if i is None else i, k, len(ids[k : k + 4096]), zlib.crc32(ids[k : k + 4096].tobytes()), len(ids)) for k in range(0, len(ids), 4096))
    have = got.assign(doc_id=got.doc_id.fillna(-1).astype(int))
    assert Counter(map(tuple, have[["doc_id", "start", "length", "ids_crc32", "doc_tokens"]].itertuples(index=False))) == want
    ordered = got.sort_values(["sequence_id", "offset"])
    ends = ordered.groupby("sequence_id").length.cumsum()
    assert (ends - ordered.length == ordered.offset).all() and ends.max() <= 4096
    assert packing.pack(spark.createDataFrame([], DOCS)).count() == 0


def test_first_fit_decreasing():
    rng = np.random.default_rng(0)
    for n in (0, 1, 2, 7, 100):
        sizes = rng.integers(1, 100, n)
        bins, offsets = packing.first_fit_decreasing(sizes, 100)
        left, expected = [], {}
        for k in np.argsort(-sizes, kind="stable"):
            b = next((b for b, room in enumerate(left) if room >= sizes[k]), len(left))
            left += [100] * (b == len(left))
            expected[k] = (b, 100 - left[b])
            left[b] -= sizes[k]
        assert {k: (bins[k], offsets[k]) for k in range(n)} == expected


def brute_repeats(texts, length):
    data = [(t or "").encode() for t in texts]
    seen = Counter(d[k : k + length] for d in data for k in range(len(d) - length + 1))
    out = []
    for d in data:
        gone = np.zeros(len(d) + 1, dtype=int)
        for k in range(len(d) - length + 1):
            if seen[d[k : k + length]] > 1:
                gone[k] += 1
                gone[k + length] -= 1
        flags = np.cumsum(gone)[: len(d)] > 0
        kept = bytes(np.frombuffer(d, np.uint8)[~flags])
        out.append((len(d), int(flags.sum()), int((np.diff(np.concatenate(([0], flags.astype(int)))) == 1).sum()), hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("most", [12_000_000, 300])
def test_run_index(spark, most):
    """Passages, periodic texts and near copies; the second size sends keys round the index."""
    rng = random.Random(9)
    noise = lambda n: "".join(rng.choice("abcdefgh é\0") for _ in range(n))
    passage = noise(90)
    rows = [(k, noise(rng.randint(0, 200)) + (passage[: rng.randint(30, 90)] if k % 3 else passage) + noise(rng.randint(0, 60))) for k in range(40)]
    rows += [(50, "ab" * 100), (51, "x" * 300), (52, "x" * 45), (None, rows[1][1]), (1, rows[1][1]), (60, None), (61, ""), (62, rows[2][1][:70] + "!" + rows[2][1][71:])]
    got = run_index.remove_repeats(documents(spark, rows), length=40, gram=8, most=most, index=2000).collect()
    want = Counter(zip([i for i, _ in rows], brute_repeats([t for _, t in rows], 40), strict=True))
    assert Counter((r.doc_id, (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256)) for r in got) == want
    assert run_index.remove_repeats(spark.createDataFrame([], DOCS)).count() == 0


def test_index_finds_every_repeat():
    rng = random.Random(4)
    for _ in range(30):
        strings = ["".join(rng.choice("ab") for _ in range(rng.randint(5, 40))).encode() for _ in range(rng.randint(1, 6))]
        strings += strings[:1]
        seen = Counter(s[k : k + 5] for s in strings for k in range(len(s) - 4))
        got = run_index.repeated_windows(strings, 5)
        assert [x.tolist() for x in got] == [[seen[s[k : k + 5]] > 1 for k in range(len(s) - 4)] for s in strings]


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_registered_sql(spark, tiny, name):
    got = registry.queries()[name](spark, tiny)
    con = duckdb.connect()
    for t in ("documents", "benchmark", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    want = con.execute(registry.oracle_sql()[name]).fetchdf()
    columns = sorted(want.columns)
    have = got.select(*[F.col(c).cast("string") for c in columns]).toPandas()
    show = lambda v: "null" if pd.isna(v) else {"True": "true", "False": "false"}.get(str(v), str(v))
    assert Counter(map(tuple, have.map(show).itertuples(index=False))) == Counter(map(tuple, want[columns].astype(object).map(show).itertuples(index=False)))
