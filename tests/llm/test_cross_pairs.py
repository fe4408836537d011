"""The near-duplicate stage on phrases of many texts: few pairs, each once, and none without verification."""

import random

import numpy as np
import pyarrow as pa

import corpus_pipeline as cp
from veil.llm import jaccard
from veil.llm.common import Scratch


def rows_of(tokens, nodes):
    t, n = np.repeat(np.arange(tokens), nodes), np.tile(np.arange(nodes), tokens)
    full = lambda x: np.full(len(t), x)
    return pa.RecordBatch.from_arrays(
        [pa.array(t), pa.array(n), pa.array(full(100).astype(np.int32)), pa.array(full(0).astype(np.int32)), pa.array(n), pa.array(full(0)), pa.array([b"\0" * 64] * len(t))],
        ["token", "node", "n", "place", "root", "top", "bits"],
    )


def test_a_pair_leaves_a_task_once():
    out = pa.Table.from_batches(list(jaccard.cross(iter([rows_of(30, 20)]))))
    assert out.num_rows == 190 and set(out.column("k").to_pylist()) == {30}
    tight = jaccard.Tally()
    parts = [b for _ in range(3) for b in tight.add((np.arange(jaccard.TALLY), np.arange(jaccard.TALLY) + 1, np.zeros(jaccard.TALLY, np.int64)))] + list(tight.rest())
    assert sum(pa.compute.sum(b.column("k")).as_py() for b in parts) == 3 * jaccard.TALLY


def test_a_phrase_of_many_texts_pairs_none(spark, monkeypatch):
    """Texts whose smallest hashes are a common phrase's meet by their own words, and none is compared."""
    rng, phrase = random.Random(3), " ".join(f"common{k}" for k in range(60))
    docs = spark.createDataFrame([(k, f"{phrase} " + " ".join(f"w{rng.randrange(10**6)}" for _ in range(60))) for k in range(300)], "doc_id bigint, text string")
    scratch = Scratch(spark, "cross")
    kept = []
    keep = Scratch.keep
    monkeypatch.setattr(Scratch, "keep", lambda self, d, name: kept.append((name, keep(self, d, name))) or kept[-1][1])
    monkeypatch.setattr(Scratch, "drop", lambda self, *names: None)
    assert jaccard.near_duplicates(docs, scratch).where("node <> root").count() == 0
    assert sum(d.count() for n, d in kept if n == "shared") == 0


def test_verification_keeps_unlike_texts(spark, monkeypatch):
    """Near copies of a similarity just below 0.8, in cells of few nodes: they stay, and without verification they would go."""
    monkeypatch.setattr(jaccard, "SIDE", 3)
    base = [f"b{k}" for k in range(120)]
    rows = [(0, " ".join(base))]
    for k in range(1, 25):  # every second one is similar
        n = 8 if k % 2 else 15
        rows.append((k, " ".join(base[:-n] + [f"x{k}y{i}" for i in range(n)])))
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert {r.doc_id for r in cp.near_duplicates(spark, docs, None).collect()} == {0, *range(2, 25, 2)}
    monkeypatch.setattr(jaccard, "similar", lambda pairs, own: pairs.select(["a", "b"]))
    assert len(cp.near_duplicates(spark, docs, None).collect()) < 13
