"""The mark for repeated passages of over 50 words, against a count of all windows."""

import random
from collections import Counter

from slicecube.llm import run_index


def test_repeated_passages(spark):
    rng = random.Random(2)
    word = lambda: rng.choice("abcdefghij") * rng.randint(1, 2) + str(rng.randint(0, 99))
    passages = [[word() for _ in range(n)] for n in (49, 50, 51, 52, 70)]
    rows = []
    for k in range(80):
        words = [word() for _ in range(rng.randint(0, 150))]
        if k % 3 == 0:
            at = rng.randint(0, len(words))
            words[at:at] = passages[k % 5]
        rows.append((k, rng.choice([" ", "\n", "  "]).join(words)))
    own = [word() for _ in range(55)]
    rows += [(90, " ".join(own + [word()] + own)), (91, None), (92, ""), (None, " ".join(word() for _ in range(60))), (93, "same " * 51), (94, "one " * 52)]
    twin = " ".join(word() for _ in range(51))
    rows += [(95, twin), (95, twin), (96, " ".join(word() for _ in range(20000)) + " " + " ".join(passages[2]))]
    windows = [[tuple(w[k : k + 51]) for k in range(len(w) - 50)] for w in ((t or "").split() for _, t in rows)]
    times = Counter(w for own_ in windows for w in own_)
    got = run_index.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"), passages=True).collect()
    want = Counter((i, int(any(times[w] > 1 for w in ws))) for (i, _), ws in zip(rows, windows, strict=True))
    found = Counter((r.doc_id, r.repeats_passage) for r in got if r.n_removed == 0)
    assert all(r.repeats_passage == 1 for r in got if r.n_removed)
    assert not found - want and sum(found.values()) > 60 and found[(90, 1)] + found[(95, 1)] >= 1
    lost = {r.doc_id for r in got if r.n_removed}
    assert {k for k in (want - found) if k[0] not in lost} == set()
    assert run_index.remove_repeats(spark.createDataFrame([], "doc_id long, text string"), passages=True).count() == 0
