"""The pipeline's near-duplicate stage against brute force over all pairs."""

import random

import corpus_pipeline
import numpy as np

SCHEMA = "doc_id long, text string"


def _kept(rows):
    sets = []
    for _, t in rows:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))})
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, x in enumerate(sets):
        for j, y in enumerate(sets[:i]):
            if 5 * len(x & y) >= 4 * len(x | y):
                root[max(find(i), find(j))] = min(find(i), find(j))
    least = {}
    for k, (i, _) in enumerate(rows):
        least[find(k)] = min(least.get(find(k), i), i)
    return sorted(i for i, _ in rows if i in least.values())


def near_rows(seed=3):
    r = random.Random(seed)
    rows = []
    for n, changes in ((300, 2), (300, 5), (100, 2), (1000, 20), (60, 1), (30, 1), (300, 8), (12, 1)):
        for _ in range(6):
            w = [f"w{r.randrange(5000)}" for _ in range(n)]
            rows.append(w)
            near = list(w)
            for k in r.sample(range(n), changes):
                near[k] = f"x{r.randrange(5000)}"
            rows.append(near)
    base = [f"b{k}" for k in range(200)]
    for _ in range(40):  # one group of edited copies, and long common openings of texts that are no copies
        w = list(base)
        for k in r.sample(range(200), r.randint(1, 3)):
            w[k] = f"y{r.randrange(500)}"
        rows.append(w)
        rows.append(base[:100] + [f"z{r.randrange(9000)}" for _ in range(100)])
    rows += [base[:k] for k in (8, 9, 4, 3, 0, 0)]
    r.shuffle(rows)
    return [(k, " ".join(w)) for k, w in enumerate(rows)]


def test_near_copies(spark):
    rows = near_rows()
    want = _kept(rows)
    got = corpus_pipeline.near_dedup(spark, spark.createDataFrame(rows, SCHEMA), "")
    assert got.columns == ["doc_id", "text"] and sorted(r.doc_id for r in got.collect()) == want
    assert len(want) < len(rows) - 45
    odd = [(5, "a b"), (5, "other words"), (7, None), (6, ""), (None, "A b"), (8, "a B")]
    kept = corpus_pipeline.near_dedup(spark, spark.createDataFrame(odd, SCHEMA), "").collect()
    assert sorted((r.doc_id or 0, r.text) for r in kept) == [(0, "A b"), (5, "a b"), (5, "other words"), (6, "")]
    assert corpus_pipeline.near_dedup(spark, spark.createDataFrame([], SCHEMA), "").count() == 0


def test_long_runs(spark, monkeypatch):
    from varietywin.llm import near_copies

    monkeypatch.setattr(near_copies, "CHUNK", 20)
    rows = near_rows(4)
    got = corpus_pipeline.near_dedup(spark, spark.createDataFrame(rows, SCHEMA), "")
    assert sorted(r.doc_id for r in got.collect()) == _kept(rows)


def test_bit_sliced_distances():
    from varietywin.llm import near_copies

    fps = np.random.default_rng(1).integers(-(2**63), 2**63, 90)
    fps[40:] = fps[:50] ^ np.random.default_rng(2).integers(0, 2**40, 50)
    got = {(i, i + s) for s, places in near_copies.close(fps, 26, lambda s: np.ones(90 - s, bool)) for i in places}
    assert got == {(i, j) for j in range(90) for i in range(j) if (int(fps[i]) ^ int(fps[j])) & (1 << 64) - 1 and ((int(fps[i]) ^ int(fps[j])) & (1 << 64) - 1).bit_count() <= 26}
