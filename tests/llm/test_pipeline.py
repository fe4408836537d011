"""The pipeline's stages, each against brute force on its own input."""

import corpus_pipeline as cp
from veil.llm import quality
from veil.llm.common import Scratch, alnum_words, read

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    scratch, docs = Scratch(spark, "p"), read(spark, SF, "documents")
    names = [n for n, _ in cp.STAGES]
    assert len(names) == 5
    seen = {}
    for k, (name, stage) in enumerate(cp.STAGES):
        before = {r.doc_id: r.text for r in docs.collect()}
        columns = docs.columns
        docs = scratch.keep(stage(spark, docs, SF), f"s{k}")
        after = {r.doc_id: r.text for r in docs.collect()}
        assert set(after) <= set(before)
        assert docs.columns[: len(columns)] == columns
        seen[k] = before, after
    before, after = seen[0]
    kept = {r.doc_id for r in quality.quality(read(spark, SF, "documents")).where("kept").collect()}
    assert set(after) == kept
    before, after = seen[1]
    ids = sorted(before)
    sets = [{w[a : a + 5] for w in [tuple((before[i] or "").lower().split())] for a in range(max(1, len(w) - 4)) if w} for i in ids]
    root = list(range(len(ids)))

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for x, s in enumerate(sets):
        for y, t in enumerate(sets[:x]):
            if s == t or 5 * len(s & t) >= 4 * len(s | t) > 0:
                a, b = sorted((find(x), find(y)))
                root[b] = a
    assert set(after) == {ids[k] for k in range(len(ids)) if root[k] == k}
    before, after = seen[2]
    where = {}
    for i, t in before.items():
        w = t.split()
        for a in range(len(w) - 34):
            where.setdefault(tuple(w[a : a + 35]), []).append((i, a))
    gone = {}
    for places in where.values():
        if len(places) > 1:
            for i, a in places:
                gone.setdefault(i, set()).update(range(a, a + 35))
    for i, t in before.items():
        assert after[i].split() == [w for k, w in enumerate(t.split()) if k not in gone.get(i, ())]
    before, after = seen[3]
    grams = set()
    for r in read(spark, SF, "benchmark").collect():
        w = alnum_words(r.text)
        grams |= {tuple(w[a : a + 10]) for a in range(max(1, len(w) - 9))}
    clean = {i for i, t in before.items() if not any(tuple(w[a : a + 10]) in grams for w in [alnum_words(t)] for a in range(len(w)))}
    assert set(after) == clean
    before, after = seen[4]
    assert after == before and {"rate", "copies", "posterior"} <= set(docs.columns)


def test_strange_and_empty_tables(spark, tmp_path):
    """Null and shared ids, clashing columns, and no rows at all go through all stages."""
    text = lambda k: " ".join(f"plain{k} word{(i * 7 + k) % 50} and text{i}." for i in range(40))
    rows = [(2**53 + 1, text(0)), (2**53 + 2, text(1)), (None, text(2)), (None, text(3)), (5, text(4)), (5, text(5)), (6, text(0)), (7, None), (8, "")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").selectExpr("doc_id", "text", "'en' lang", "'s' source", "cast(length(text) as bigint) n_chars", "'x' spans", "'x' n_tokens", "'x' rate", "'x' kept", "'x' copies")
    read(spark, SF, "benchmark").write.parquet(f"{tmp_path}/benchmark.parquet")
    read(spark, SF, "labels").write.parquet(f"{tmp_path}/labels.parquet")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    got = [(r.doc_id, r.text) for r in cp.run(spark, str(tmp_path)).collect()]
    assert sorted(got, key=repr) == sorted([(i, t) for i, t in rows if t and i != 2**53 + 1], key=repr)
    docs.limit(0).write.mode("overwrite").parquet(f"{tmp_path}/documents.parquet")
    assert cp.run(spark, str(tmp_path)).collect() == []
