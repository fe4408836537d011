"""A large group of near copies: what the first comparisons leave meets its nearest, and isn't paired with the whole class."""

import random
import tracemalloc

import numpy as np
import pyarrow as pa

from tests.llm.test_near_duplicates import fives
from veil.llm import jaccard
from veil.llm.common import Scratch


def copies(n):
    rng, base = random.Random(8), [f"b{k}" for k in range(150)]
    for k in range(n):
        words = list(base)
        for at in rng.sample(range(150), rng.randrange(4)):
            words[at] = f"x{k}y{at}"
        yield k, " ".join(words)


def test_pairs_left_grow_with_the_group(spark, monkeypatch):
    rows = list(copies(400))
    kept, keep = {}, Scratch.keep

    def keeps(self, d, name):
        kept[name] = keep(self, d, name)
        return kept[name]

    monkeypatch.setattr(Scratch, "keep", keeps)
    monkeypatch.setattr(Scratch, "drop", lambda self, *names: None)
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r.least.doc_id: r.root for r in jaccard.near_duplicates(docs, Scratch(spark, "crowded")).collect()}
    sets = [fives(t) for _, t in rows]
    root = np.arange(len(rows))
    for x, s in enumerate(sets):
        for y, t in enumerate(sets[:x]):
            if 5 * len(s & t) >= 4 * len(s | t) and root[x] != root[y]:
                root[root == root[x]] = root[y]
    classes = lambda of: {frozenset(k for k in got if of[k] == r) for r in set(of[k] for k in got)}
    want = classes(root.tolist())
    assert classes(got) == want and max(map(len, want)) > 250
    left = kept["cross-pairs"].count()
    assert left <= len(rows), left


def test_meetings_are_all_pairs_outside_the_largest_class(monkeypatch):
    monkeypatch.setattr(jaccard, "CHUNK", 7)
    rng = np.random.default_rng(2)
    token, n, root = np.sort(rng.integers(0, 6, 80)), rng.integers(50, 90, 80), rng.integers(0, 4, 80)
    order = np.lexsort((n, token))
    token, n, root = token[order], n[order], root[order]
    zero = np.zeros(80, np.int64)
    g = jaccard.Group(pa.table({"token": token, "node": np.arange(80), "n": n, "place": zero, "root": root, "top": zero, "bits": pa.array([b"\0" * 64] * 80)}))
    pairs = [(min(a, b), max(a, b)) for x, y in g.meetings() for a, b in zip(x.tolist(), y.tolist(), strict=True)]
    assert len(pairs) == len(set(pairs))
    apart = {(a, b) for a, b in pairs if root[a] != root[b]}
    assert apart == {(a, b) for a in range(80) for b in range(a + 1, 80) if token[a] == token[b] and root[a] != root[b] and 4 * n[b] <= 5 * n[a]}


def test_a_crowded_hash_takes_little_memory():
    """3000 points under one hash, half of them outside of its large class: tasks hold few of the four million pairs at a time."""
    n = 3000
    one = lambda x: pa.array(np.full(n, x))
    root = np.where(np.arange(n) % 2, np.arange(n), 0)
    rows = pa.RecordBatch.from_arrays(
        [one(5), pa.array(np.arange(n)), one(100), one(0), pa.array(root), one(9), pa.array([b"\1" * 64] * n)], ["token", "node", "n", "place", "root", "top", "bits"]
    )
    for run in (jaccard.centred(0), jaccard.nearest, jaccard.cross):
        tracemalloc.start()
        for _ in run(iter([rows])):
            pass
        peak = tracemalloc.get_traced_memory()[1] / 1e6
        tracemalloc.stop()
        assert peak < 64, (run, peak)
