"""The pipeline's near-duplicate stage against all pairs, with planted near copies."""

import random

import corpus_pipeline as cp


def fives(text):
    w = text.split()
    return set(zip(*(w[i:] for i in range(5)), strict=False))


def test_planted_near_copies(spark):
    rng = random.Random(5)
    rows = []
    passage = [f"common{k}" for k in range(90)]
    for k in range(60):
        words = [f"w{rng.randrange(4000)}" for _ in range(rng.choice((60, 200, 500)))]
        words = words[:60] + passage if k % 3 == 0 else words
        rows.append((10 * k, " ".join(words)))
        for c in range(1, 5):
            cut = rng.randrange(1, len(words) // 6)
            rows.append((10 * k + c, " ".join(words[cut:] if c % 2 else words[:-cut] + [f"new{k}x{c}"])))
    rng.shuffle(rows)
    root = {i: i for i, _ in rows}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    planted = 0
    sets = [(i, fives(t)) for i, t in rows]
    for x, (i, s) in enumerate(sets):
        for j, t in sets[:x]:
            v = len(s & t) / len(s | t)
            if v >= 0.8:
                planted += v < 0.95
                a, b = sorted((find(i), find(j)))
                root[b] = a
    assert planted > 40
    want = {i for i in root if find(i) == i}
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert {r.doc_id for r in cp.near_duplicates(spark, docs, None).collect()} == want


def test_rows_that_share_an_id_and_null_ids(spark):
    text = lambda k: " ".join(f"t{k}x{i}" for i in range(40))
    rows = [(1, text(0)), (1, text(1)), (2, text(0)), (None, text(0)), (None, text(2)), (None, text(2)), (3, text(3)), (3, text(3)), (4, text(1) + " more"), (5, None), (None, "")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(4)
    got = sorted(map(tuple, cp.near_duplicates(spark, docs, None).collect()), key=repr)
    assert got == sorted([(1, text(0)), (1, text(1)), (None, text(2)), (3, text(3)), (5, None)], key=repr)
