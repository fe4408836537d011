"""The ten operators against brute force and DuckDB, and on odd tables."""

import hashlib
import random
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from veil.llm import decontaminate, language_id, licences, mixing, quality, simhash, substring, suffix, tokencount, urls
from veil.llm.common import Scratch, alnum_words, read

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def docs(spark):
    return read(spark, SF, "documents")


@pytest.fixture(scope="module", autouse=True)
def small_buckets():
    old = substring.BUCKET_BYTES, suffix.BUCKET_BYTES
    substring.BUCKET_BYTES = suffix.BUCKET_BYTES = 150_000
    yield
    substring.BUCKET_BYTES, suffix.BUCKET_BYTES = old


def rows(df):
    return [r.asDict() for r in df.collect()]


def texts(df):
    return [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]


# SQL ----------------------------------------------------------------------------------------------------------------


def test_quality_sql(docs, same):
    same(quality.quality_query(docs), quality.SQL)


def test_urls_sql(spark, same):
    same(urls.url_query(read(spark, SF, "pages"), Scratch(spark, "u")), urls.SQL)


def test_decontamination_sql(spark, docs, same):
    b = read(spark, SF, "benchmark")
    same(decontaminate.contamination_query(docs, b, Scratch(spark, "t")), decontaminate.SQL)


def test_substring_sql(docs, same):
    same(substring.substring_dedup(docs, digests=True), substring.SQL)


def test_suffix_sql(docs, same):
    same(suffix.suffix_query(docs), suffix.SQL)


def test_substring_refutes_false_matches(docs, same, monkeypatch):
    """Few bits are counted first, so that most windows seem to be repeated."""
    monkeypatch.setattr(substring, "COUNTED", np.uint64(0x3FF << 54))
    same(substring.substring_dedup(docs, digests=True), substring.SQL)


# brute force --------------------------------------------------------------------------------------------------------


def components(fps: list[int]) -> list[int]:
    root = list(range(len(fps)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 3:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(fps))]


def slow_fingerprint(text):
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    grams = [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [b" ".join(words)]
    hashes = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_simhash(spark, docs):
    got = {r["doc_id"]: r for r in rows(simhash.simhash_query(docs, Scratch(spark, "t")))}
    ids = sorted(got)
    by = dict(texts(docs))
    fps = [slow_fingerprint(by[i]) for i in ids]
    assert [int(got[i]["fingerprint"], 16) for i in ids] == fps
    assert [got[i]["component_id"] for i in ids] == [ids[k] for k in components(fps)]


def test_simhash_cuts_dense_groups(spark, monkeypatch):
    monkeypatch.setattr(simhash, "GROUP", 16)
    rng = random.Random(4)
    fps = sorted({rng.getrandbits(63) for _ in range(60)} | {(1 << 40) ^ (1 << rng.randrange(62)) ^ (1 << rng.randrange(62)) for _ in range(250)})
    sc = Scratch(spark, "dense")
    found = simhash.components(simhash.edges(spark.createDataFrame([(f,) for f in fps], "fp bigint"), sc), sc).collect()
    root = {r.node: r.root for r in found}
    want = components(fps)
    assert [root.get(f, f) for f in fps] == [fps[k] for k in want]


def test_licences(spark, docs, odd):
    for table in (docs, odd):
        got = rows(licences.scan(table, Scratch(spark, "t")))
        want = []
        for i, t in texts(table):
            w = [x.decode() for x in alnum_words(t)]
            at, labels = [], set()
            for phrase, label in licences.BASE:
                p = phrase.split()
                own = [k for k in range(len(w)) if w[k : k + len(p)] == p]
                at += own
                labels |= {label} if own else set()
            want.append((i, len(w), len(at), min(at, default=None), max(at, default=None), ",".join(sorted(labels))))
        key = lambda x: (x[0] is None, x[0] or 0)
        assert sorted(((r["doc_id"], r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) for r in got), key=key) == sorted(want, key=key)
        assert all(set(filter(None, r["base_labels"].split(","))) <= set(r["labels"].split(",")) and 0 <= r["score"] <= 1 for r in got)


def test_licences_sql(spark, docs, same, duck):
    same(licences.scan(docs, Scratch(spark, "t")), licences.SQL)
    rng = random.Random(6)
    made = ["Creative Commons Attribution", "GNU gpl of this software", "cc by nc cc by nc", None, "", "Ünder the MIT license"]
    pieces = [" ".join(w) for w, *_ in licences.templates()]
    for _ in range(400):  # notices with words lost at either end or changed, one after the other
        words = []
        for piece in rng.sample(pieces, rng.randint(1, 3)):
            own = piece.split()[rng.choice((0, 0, 1, 3)) :]
            words += [w if rng.random() < 0.95 else "other" for w in own[: len(own) - rng.choice((0, 0, 1, 3))]]
        made.append(rng.choice((" ", ", ", "\n-")).join(words).title())
    spark.createDataFrame(list(enumerate(made)), "doc_id bigint, text string").createOrReplaceTempView("made")
    here = duck.cursor()
    here.execute("CREATE TABLE made_rows (doc_id BIGINT, text VARCHAR)")
    here.executemany("INSERT INTO made_rows VALUES (?, ?)", list(enumerate(made)))
    same(licences.scan(spark.table("made"), Scratch(spark, "t")), licences.SQL.replace("FROM documents", "FROM made_rows"))
    here.execute("DROP TABLE made_rows")


def test_licence_notices(spark):
    text = "Permission is hereby granted, free of charge, to any person obtaining a copy of this software"
    d = spark.createDataFrame([(1, text), (2, "GNU General Public License"), (3, "This work is licensed under the GNU General Public License, version 3.")], "doc_id bigint, text string")
    got = {r["doc_id"]: r["labels"] for r in rows(licences.scan(d, Scratch(spark, "t")))}
    assert got == {1: "mit", 2: "", 3: "gpl-3"}


def slow_suffix(table):
    docs = [(suffix.LAST if i is None else i, i, (t or "").encode()) for i, t in table]
    first = {}
    for k, _, raw in sorted(docs):
        for a in range(len(raw) - 49):
            first.setdefault(raw[a : a + 50], k)
    out = []
    for k, i, raw in docs:
        gone = np.zeros(len(raw) + 1, bool)
        for a in range(len(raw) - 49):
            if first[raw[a : a + 50]] < k:
                gone[a : a + 50] = True
        kept = bytes(x for x, g in zip(raw, gone, strict=False) if not g)
        out.append((i, len(raw), int(gone.sum()), int((gone[:-1] & ~np.r_[False, gone[:-2]]).sum()) if raw else 0, hashlib.sha256(kept).hexdigest()))
    return out


def test_suffix(docs, odd):
    for table in (docs.limit(60), odd.where("doc_id is null or doc_id <> 4")):
        table = table.sparkSession.createDataFrame(table.select("doc_id", "text").collect(), "doc_id bigint, text string")
        got = [tuple(r) for r in suffix.suffix_query(table).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256").collect()]
        assert sorted(got, key=repr) == sorted(slow_suffix(texts(table)), key=repr)


def test_suffix_array():
    rng = np.random.default_rng(2)
    for n, k in ((1, 1), (7, 1), (400, 2), (2000, 5)):
        s = np.r_[rng.integers(1, k + 1, n), 0].astype(np.int16)
        raw = bytes(s.astype(np.uint8))
        assert suffix.suffix_array(s, 258, n + 2).tolist() == sorted(range(n + 1), key=lambda i: raw[i:])


def test_permuted_prefixes(monkeypatch):
    rng = np.random.default_rng(3)
    for n, k, chain in ((1, 1, 4096), (90, 1, 7), (600, 1, 4096), (900, 2, 3), (900, 4, 4096), (1500, 200, 64)):
        monkeypatch.setattr(suffix, "CHAIN", chain)
        raw = rng.integers(0, k, n).astype(np.uint8)
        raw[n // 2 : n // 2 + n // 3] = raw[: n // 3]
        whole = raw.tobytes()
        shared = lambda a, b: next((i for i in range(50) if max(a, b) + i >= n or raw[a + i] != raw[b + i]), 50)  # noqa: B023, E731
        ordered = sorted(range(n), key=lambda i: whole[i : i + 60])  # ties beyond 60 bytes stay in the order of the text
        for sa in (np.array(ordered), np.array([i for i in ordered if i % 5], np.int64), rng.permutation(n), np.arange(n)):
            got = suffix.permuted_prefixes(raw, sa)
            assert [got[p] for p in sa] == [0, *(shared(a, b) for a, b in zip(sa[:-1], sa[1:], strict=True))][: len(sa)]


def test_language(spark, docs):
    got = language_id.language_query(docs).join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in got)
    out = [r.lang_pred == r.lang for r in got if r.held_out]
    assert sum(out) / len(out) >= 0.95


def test_language_ignores_labels_when_predicting(spark, docs):
    a = language_id.language_query(docs)
    held = language_id.held_out(F.col("doc_id"))
    b = language_id.language_query(docs.withColumn("lang", F.when(held, "xx").otherwise(F.col("lang"))))
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))


def test_language_sizes(spark, docs):
    """Each prediction against sizes from plain zstandard calls, with the dictionaries that were learned."""
    import zstandard

    known = language_id.learn(docs.where(~language_id.held_out(F.col("doc_id"))).select("doc_id", "text", "lang"))
    assert len(known) == 4 and all(len(v) <= language_id.DICT_BYTES for v in known.values())
    packs = {}
    for lang, raw in known.items():
        d = zstandard.ZstdCompressionDict(raw, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        packs[lang] = zstandard.ZstdCompressor(level=language_id.LEVEL, dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False)
    by = dict(texts(docs))
    for r in language_id.predict(docs, known).collect():
        raw = (by[r.doc_id] or "").lower().encode()
        sizes = sorted((sum(len(p.compress(raw[i : i + 512])) for i in range(0, len(raw), 512)), lang) for lang, p in packs.items())
        margin = 1 - sizes[0][0] / sizes[1][0]
        assert (r.lang_pred, r.rejected) == (sizes[0][1], margin < 0.02) and abs(r.score - min(1, margin / 0.25)) < 1e-12


def test_mixing_by_hand(spark, docs):
    """Posteriors and the fit against NumPy: plain projected gradient descent over all rates at once."""
    labels = read(spark, SF, "labels")
    model = mixing.train(docs, mixing.domain(labels))
    names, weights, bias = model
    got = {r["doc_id"]: r for r in rows(mixing.score(docs, model, ["doc_id"]))}
    for i, t in texts(docs):
        words = (t or "").encode().lower().split()
        ids = sorted({zlib.crc32(w) & (1 << mixing.BITS) - 1 for w in words})
        z = bias + weights[ids].sum(axis=0, dtype=float) / max(1, len(ids)) ** 0.5
        p = np.exp(z - z.max())
        assert got[i]["n_tokens"] == len(words) and np.allclose(got[i]["posterior"], p / p.sum())
    n = np.array([r["n_tokens"] for r in got.values()], float)
    p = np.array([r["posterior"] for r in got.values()])
    want = np.array([mixing.TARGETS[k] for k in names])
    rate, step = np.ones(len(n)), None
    for _ in range(4000):  # the same scaling by tokens, the curvature of all as a fixed step
        m = (n[:, None, None] * p[:, :, None] * p[:, None, :]).sum(axis=0) / n.sum()
        left = want - (n[:, None] * p * rate[:, None]).sum(axis=0) / n.sum()
        rate = np.maximum(0, rate + p @ (np.linalg.pinv(m) @ left))
    steps, unmet = mixing.fit(spark.createDataFrame([(int(a), b.tolist()) for a, b in zip(n, p)], "n_tokens bigint, posterior array<double>"), names, mixing.TARGETS)
    mine = np.ones(len(n))
    for y in steps:
        mine = np.maximum(0, mine + p @ y)
    share = lambda r: (n[:, None] * p * r[:, None]).sum(axis=0) / n.sum()
    assert np.abs(unmet).max() <= 1e-5 and np.allclose(share(mine), share(rate), atol=1e-4)


def test_mixing_tells_what_cannot_be_met(spark):
    docs = spark.createDataFrame([(k, "fine words only") for k in range(20)], "doc_id bigint, text string")
    labels = spark.createDataFrame([(0, 1, 0), (1, 0, 0), (2, 1, 1)], "doc_id bigint, quality int, toxic int")
    got = rows(mixing.mix(docs, labels, Scratch(spark, "t"), {"good": 0.9, "poor": 0.1, "toxic": 0.0}))
    assert len(got) == 20 and got[0]["unmet"] > 0.1


def test_mixing(spark, docs):
    labels = read(spark, SF, "labels")
    got = rows(mixing.mixing_query(docs, labels, Scratch(spark, "t")))
    assert len(got) == docs.count() and all(r["rate"] >= 0 for r in got)
    n, p, w = (np.array([r[c] for r in got], float) for c in ("n_tokens", "posterior", "rate"))
    share = (n[:, None] * p * w[:, None]).sum(axis=0) / n.sum()
    names = sorted(mixing.TARGETS)
    assert np.allclose(share, [mixing.TARGETS[k] for k in names], atol=1e-4)


def test_token_counts_after_edits(docs):
    c, rng = tokencount.Counter(tokencount.load()), random.Random(7)
    letters = "ab c  \n'  12é!?,'ll 字"
    for _, text in texts(docs.limit(25)):
        tree, now = tokencount.Tree(c.leaves(text)), text
        assert tree.tokens[1] == c.whole(text)
        for _ in range(5):
            a = rng.randrange(len(now) + 1)
            b = min(len(now), a + rng.choice([0, 1, 3, 40, 900]))
            new = "".join(rng.choice(letters) for _ in range(rng.choice([0, 1, 2, 30, 2000])))
            tree, now, _ = tokencount.edit(c, tree, now, a, b, new)
            assert (tree.tokens[1], tree.chars[1]) == (c.whole(now), len(now))


def test_token_query(docs):
    c = tokencount.Counter(tokencount.load())
    by = dict(texts(docs))
    for r in rows(tokencount.count_query(docs)):
        t = by[r["doc_id"]]
        n = len(t)
        new = "Revised copy.\n" + t[: n // 2] + " it's   re-edited 2024 " + t[int(n / 2 + 9) : n - 12] if n >= 60 else t + " appended."
        assert (r["n_tokens"], r["n_after"]) == (c.whole(t), c.whole(new))


def test_bad_edits_are_left_out(spark):
    kind = "doc_id bigint, text string, edits array<struct<start:int,end:int,new:string>>"
    edits = [(0, 1, "B"), (None, 3, "x"), (2, None, "x"), None, (-1, 2, "x"), (5, 3, "x"), (4, 9, "y"), (6, 8, None), (90, 99, " end")]
    d = spark.createDataFrame([(1, "a text of some words", edits), (2, None, [(0, 5, "new")]), (3, "left", None)], kind)
    c = tokencount.Counter(tokencount.load())
    got = {r["doc_id"]: (r["n_after"], r["n_rejected"]) for r in rows(tokencount.counted(d))}
    # (4, 9) reaches into (6, 8), which is applied before it
    assert got == {1: (c.whole("B text" + "f some words end"), 6), 2: (c.whole("new"), 0), 3: (c.whole("left"), 0)}


def test_search_by_blocks(spark, docs):
    b = read(spark, SF, "benchmark").unionByName(spark.createDataFrame([(900, "the"), (901, ""), (902, None), (903, "of the and")], "item_id bigint, text string"))
    key = lambda d: sorted((r["doc_id"], r["n_hit"], tuple(r["items"])) for r in rows(d))
    one = key(decontaminate.contamination(docs, b, Scratch(spark, "t")))
    assert one == key(decontaminate.contamination(docs, b, Scratch(spark, "t"), table_bytes=2500))
    clean = {r.doc_id for r in decontaminate.clean(docs, b, Scratch(spark, "t"), table_bytes=2500).collect()}
    assert clean == {i for i, n, _ in one if not n}
    found = {}
    for item, text in b.select("item_id", "text").collect():
        words = alnum_words(text)
        for a in range(max(1, len(words) - 9)) if words else ():
            found.setdefault(tuple(words[a : a + 10]), set()).add(item)
    by = dict(texts(docs))
    for i, n, items in one:
        words, hit, ids = alnum_words(by[i]), set(), set()
        for a in range(len(words)):
            for m in (1, 3, 10):
                if v := found.get(tuple(words[a : a + m])) if a + m <= len(words) else None:
                    hit |= set(range(a, a + m))
                    ids |= v
        assert (n, items) == (len(hit), tuple(sorted(map(str, ids))))


# odd tables ---------------------------------------------------------------------------------------------------------


def test_odd_tables(spark, odd, empty):
    bench = spark.createDataFrame([(1, "shared1 shared2 shared3 shared4 shared5 shared6 shared7 shared8 shared9 shared10")], "item_id bigint, text string")
    labels = spark.createDataFrame([(5, 1, 0), (6, 0, 0), (None, 1, 1), (7, None, None), (5, 1, 0)], "doc_id bigint, quality int, toxic int")
    pages = odd.select(F.col("doc_id").alias("page_id"), F.when(F.col("doc_id") > 5, F.concat(F.lit("http://A.Example.com:80/en/7?x="), "h")).otherwise(F.col("text")).alias("url"), F.lit("x").alias("host"))
    operators = {
        "language": lambda d: language_id.language_query(d),
        "mixing": lambda d: mixing.mixing_query(d, labels, Scratch(spark, "o")),
        "simhash": lambda d: simhash.simhash_query(d, Scratch(spark, "o")),
        "licences": lambda d: licences.scan(d, Scratch(spark, "o")),
        "substring": lambda d: substring.substring_dedup(d, digests=True),
        "tokens": lambda d: tokencount.count_query(d),
        "quality": lambda d: quality.quality_query(d),
        "suffix": lambda d: suffix.suffix_query(d),
        "decontamination": lambda d: decontaminate.contamination_query(d, bench, Scratch(spark, "o")),
    }
    for name, f in operators.items():
        got = rows(f(odd))
        assert Counter(r["doc_id"] for r in got) == Counter([1, 2, 3, None, 4, 5, 6, 6, 7, 8, 9, 10]), name
        assert rows(f(empty)) == [], name
    assert len(rows(urls.url_query(pages, Scratch(spark, "u")))) == 12 and rows(urls.url_query(pages.limit(0), Scratch(spark, "u"))) == []
    lang = {r["doc_id"]: r["lang_pred"] for r in rows(operators["language"](odd))}
    assert lang[1] == lang[2] == lang[10] == "und" and lang[5] != "und"
    sub = {r["doc_id"]: r["n_removed"] for r in rows(operators["substring"](odd))}
    assert sub[5] == 60 and sub[6] == 62 and sub[4] == 0
    sim = {r["doc_id"]: r for r in rows(operators["simhash"](odd))}
    assert sim[3]["component_id"] == sim[2]["component_id"] == 1 and sim[None]["component_id"] is None


def test_text_is_cut_in_place(odd):
    got = {r["doc_id"]: r for r in rows(substring.substring_dedup(odd))}
    assert got[5]["text"] == "tail one" and got[6]["text"] == "" and got[1]["text"] is None and got[5]["h"] == "e"


BIG = 2**53


@pytest.fixture(scope="module")
def strange(spark):
    """Null ids with several texts, ids beyond 2**53 that doubles can't tell apart, one id for different texts, repeated rows,
    and columns that have the results' own names."""
    text = lambda k: " ".join(f"s{k}x{i * i}" for i in range(45))
    rows = [(BIG + 1, text(0)), (BIG + 2, text(1)), (BIG + 3, text(0)), (None, text(2)), (None, text(3)), (None, text(1)), (7, text(4)), (7, text(5)), (7, text(4)), (8, text(5)), (9, None), (9, ""), (None, None)]
    d = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(3)
    names = ("spans", "n_tokens", "posterior", "rate", "unmet", "copies", "n_words", "kept", "score", "labels", "items", "fp", "bucket", "host", "edits", "lang", "part", "veil_hash", "n")
    return d.select("doc_id", "text", *(F.lit(f"own {n}").alias(n) for n in names))


def test_strange_rows(spark, strange):
    given = Counter((r.doc_id, r.text) for r in strange.collect())
    ids = Counter(i for (i, _), n in given.items() for _ in range(n))
    labels = spark.createDataFrame([(7, 1, 0), (8, 0, 0), (BIG + 1, 1, 1)], "doc_id bigint, quality int, toxic int")
    bench = spark.createDataFrame([(1, " ".join(f"s0x{i * i}" for i in range(12)))], "item_id bigint, text string")
    sc = Scratch(spark, "strange")
    operators = {
        "language": language_id.language_query, "simhash": lambda d: simhash.simhash_query(d, Scratch(spark, "s")), "licences": lambda d: licences.scan(d, Scratch(spark, "s")),
        "substring": lambda d: substring.substring_dedup(d, digests=True), "cut": substring.substring_dedup, "tokens": tokencount.count_query, "quality": quality.quality_query,
        "suffix": suffix.suffix_query, "decontamination": lambda d: decontaminate.contamination_query(d, bench, sc), "mixing": lambda d: mixing.mix(d, labels, Scratch(spark, "s")),
    }
    for name, f in operators.items():
        assert Counter(r["doc_id"] for r in rows(f(strange))) == ids, name
    got = [tuple(r) for r in operators["suffix"](strange).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256").collect()]
    assert sorted(got, key=repr) == sorted(slow_suffix(texts(strange)), key=repr)
    words = Counter(t for _, t in texts(strange) if t)
    want = Counter((i, len((t or "").split()), 45 if words[t] > 1 else 0) for i, t in texts(strange))
    assert Counter((r["doc_id"], r["n_words"], r["n_removed"]) for r in rows(operators["substring"](strange))) == want
    cut = rows(operators["cut"](strange))
    assert all(r["lang"] == "own lang" and isinstance(r["spans"], list) for r in cut)
    mixed = rows(operators["mixing"](strange))
    assert all(isinstance(r["rate"], float) and r["copies"] == "own copies" for r in mixed)
    hit = {(r["doc_id"], r["n_hit"]) for r in rows(operators["decontamination"](strange))}
    assert {x for x in hit if x[1]} == {(BIG + 1, 12), (BIG + 3, 12)}
    pages = strange.select(F.col("doc_id").alias("page_id"), F.col("text").alias("url"), "host", "score", F.lit("x").alias("rule"), F.lit("y").alias("bound"))
    assert Counter(r["page_id"] for r in rows(urls.url_query(pages, Scratch(spark, "s")))) == ids
