"""Copies in op8 are rows, not ids."""

import numpy as np

from tests.llm.test_operators import slow_suffix
from veil.llm import substring, suffix


def test_copies_are_matched_by_text(spark, monkeypatch):
    monkeypatch.setattr(suffix, "BUCKET_BYTES", 1 << 30)
    text = lambda k: " ".join(f"t{k}x{i * i}" for i in range(30))
    # many null ids over the eight buckets: some of them, copy and unique, share one
    rows = [(1, text(0)), (2, text(1)), (2, text(0))] + [(None, text(k)) for k in (0, *range(2, 26))]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = [tuple(r) for r in suffix.suffix_query(docs).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256").collect()]
    assert sorted(got, key=repr) == sorted(slow_suffix(rows), key=repr)


def test_only_pieces_that_repeat_reach_the_suffix_array(monkeypatch):
    """The edges of one passage in many documents: a fragment for each, that share a key and hardly a window."""
    rng, put, array = np.random.default_rng(4), [], suffix.suffix_array
    monkeypatch.setattr(suffix, "suffix_array", lambda s, *more: put.append(len(s)) or array(s, *more))
    tail = lambda: rng.integers(97, 123, 40).astype(np.uint8).tobytes()
    passage = tail()
    fragments = [passage + tail() for _ in range(500)]
    fragments += [b"head" + f[:70] for f in fragments[:5]] + [b"x" * 60, b"x" * 70, passage + fragments[9][40:60] + tail()]
    ids = rng.permutation(len(fragments))
    least: dict[bytes, int] = {}
    windows = [[f[a : a + 50] for a in range(len(f) - 49)] for f in fragments]
    for own, i in zip(windows, ids.tolist(), strict=True):
        for w in own:
            least[w] = min(i, least.get(w, i))
    owner, length, value = suffix.window_runs(fragments, ids)
    assert np.repeat(owner, length).tolist() == [k for k, own in enumerate(windows) for _ in own]
    assert np.repeat(value, length).tolist() == [least[w] for own in windows for w in own]
    assert sum(put) < 1000 < sum(map(len, fragments)) / 10


def test_runs_of_texts_together(monkeypatch):
    rng = np.random.default_rng(6)
    texts = [rng.integers(97, 99 + k % 9, 50 + k * k % 300).astype(np.uint8).tobytes() for k in range(60)] + [b"a" * 400]
    want = []
    for k, t in enumerate(texts):
        key = suffix.minimizers(t).tolist()
        for a, x in enumerate(key):
            if a and key[a - 1] == x:
                want[-1][2] += 1
            else:
                want.append([k, a, 1, x])
    for together in (1, 700, 1 << 15):
        monkeypatch.setattr(suffix, "TOGETHER", together)
        assert [list(r) for r in zip(*(c.tolist() for c in suffix.runs(texts)), strict=True)] == want
        assert suffix.whole_hashes(texts[-1]).tolist() == [suffix.whole_hashes(texts[-1][:50])[0]] * 351


def test_distinct():
    rng = np.random.default_rng(7)
    for n, k in ((0, 2), (1, 2), (500, 30), (500, 1 << 40)):
        h = np.sort(rng.integers(0, k, n).astype(np.uint64))
        assert substring.distinct(h).tolist() == sorted(set(h.tolist()))
