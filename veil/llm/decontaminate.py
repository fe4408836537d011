"""Benchmark decontamination with Wu-Manber search over words.

Patterns are the windows of ``WINDOW`` consecutive words of each item; an item of fewer words is one pattern. Patterns of
one length share a shift table over blocks of two words (one word for patterns of one): where a block stands in no
pattern, the search skips ahead by nearly a whole window. A shift of zero leads to a bucket by suffix block, within it by
prefix block, and a direct comparison of all words confirms each occurrence.

Words are numbered by the patterns' vocabulary, and a pattern is a place in its item, so the tables take some 60 bytes for
each byte of item text. They travel with the tasks, ``TABLE_BYTES`` of item text at a time: a longer benchmark is dealt into
blocks by a hash of its items, the driver holds one block, and the documents with what was found so far are written
between the blocks. So all sizes take one path.

Null or empty texts have no words and no hits; items without words are never found. Repeated items are found as one id;
repeated documents are searched one by one. Other columns are never read.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from veil.llm.common import Scratch, alnum_words

WINDOW = 10
TABLE_BYTES = 4 << 20


class Search:
    """Wu-Manber tables of the items' windows. Words are numbers; two of them are a block."""

    def __init__(self, items: list[tuple], width: int = WINDOW):
        self.number: dict[bytes, int] = {}
        of = self.number.setdefault
        self.items = [(item, tuple(of(w, len(self.number)) for w in alnum_words(text))) for item, text in items]
        self.base = len(self.number) + 1
        self.groups: list = []
        for m in sorted({min(width, len(w)) for _, w in self.items} - {0}):
            shift: dict[int, int] = {}
            bucket: dict[int, dict[int, list]] = {}
            b = min(2, m)
            for k, (_, words) in enumerate(self.items):
                if min(width, len(words)) != m:
                    continue
                codes = self.blocks(words, b)
                last = len(words) - m
                for i, code in enumerate(codes):  # the block ends a window unless it is one of the item's first ones
                    shift[code] = min(shift.get(code, m), max(0, m - b - i))
                for i in range(last + 1):
                    bucket.setdefault(codes[i + m - b], {}).setdefault(codes[i], []).append((k, i))
            self.groups.append((m, b, shift, bucket))

    def blocks(self, words: tuple, b: int) -> list[int]:
        base = self.base
        return list(words) if b == 1 else [x * base + y for x, y in zip(words, words[1:], strict=False)]

    def occurrences(self, text: list[bytes]) -> Iterator[tuple[int, int, list]]:
        """(start, end, places in items) of each place where a window stands."""
        get = self.number.get
        words = tuple(get(w, -1) for w in text)
        n = len(words)
        for m, b, shift, bucket in self.groups:
            codes, far, get, at = self.blocks(words, b), m - b + 1, shift.get, m
            while at <= n:  # at: the end of the place that is looked at
                block = codes[at - b]
                if step := get(block, far):
                    at += step
                    continue
                start = at - m
                own = words[start:at]
                found = [k for k, i in bucket.get(block, {}).get(codes[start], ()) if self.items[k][1][i : i + m] == own]
                if found:
                    yield start, at, found
                at += 1


SPAN = pa.struct([("start", pa.int32()), ("end", pa.int32())])


def merged(spans) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for start, end in sorted(spans):
        if out and start <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], end))
        else:
            out.append((start, end))
    return out


FOUND = "n_words bigint, items array<string>, spans array<struct<start:int,end:int>>"


def searcher(items: list[tuple], width: int, keep_text: bool):
    """For mapInArrow over doc_id, text and what was found so far."""

    def run(batches):
        search = Search(items, width)
        for batch in batches:
            n_words, found, spans = [], [], []
            before = zip(batch.column("items").to_pylist(), batch.column("spans").to_pylist(), strict=True)
            for text, (own, old) in zip(batch.column("text").to_pylist(), before, strict=True):
                words = alnum_words(text)
                hits = list(search.occurrences(words))
                n_words.append(len(words))
                found.append(sorted({*own, *(str(search.items[k][0]) for _, _, ks in hits for k in ks)}))
                spans.append([{"start": x, "end": y} for x, y in merged([*((s["start"], s["end"]) for s in old), *((x, y) for x, y, _ in hits)])])
            batch = batch.drop_columns([*([] if keep_text else ["text"]), "n_words", "items", "spans"])
            for name, column in (("n_words", pa.array(n_words, pa.int64())), ("items", pa.array(found, pa.list_(pa.string()))), ("spans", pa.array(spans, pa.list_(SPAN)))):
                batch = batch.append_column(name, column)
            yield batch

    return run


def blocks(benchmark: DataFrame, table_bytes: int) -> Iterator[list[tuple]]:
    """The items with text, in blocks of about table_bytes at most, one after the other. One block at least."""
    items = benchmark.select("item_id", "text").where(F.col("text").isNotNull())
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = 1 if total <= table_bytes else -(-2 * total // table_bytes)
    for k in range(n):
        yield [tuple(r) for r in items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k).collect()]


def through(docs: DataFrame, benchmark: DataFrame, table_bytes: int, scratch: Scratch, step) -> DataFrame:
    """docs after a step for each block of items; written before the next one."""
    before = None
    for k, items in enumerate(blocks(benchmark, table_bytes)):
        if before is not None:
            docs = scratch.keep(docs, f"block{k}")
        docs = before = step(docs, items)
    return docs


def contamination(docs: DataFrame, benchmark: DataFrame, scratch: Scratch, width: int = WINDOW, table_bytes: int = TABLE_BYTES) -> DataFrame:
    """doc_id, n_words, n_hit, items (ids sorted as strings) and spans (hit word ranges), a row for each document."""
    d = docs.select("doc_id", "text")
    kind = dict(d.dtypes)["doc_id"]
    none = [F.lit(0).cast("bigint").alias("n_words"), F.array().cast("array<string>").alias("items"), F.array().cast("array<struct<start:int,end:int>>").alias("spans")]
    found = through(d.select("doc_id", "text", *none), benchmark, table_bytes, scratch, lambda x, items: x.mapInArrow(searcher(items, width, True), f"doc_id {kind}, text string, {FOUND}"))
    hit = F.aggregate("spans", F.lit(0).cast("bigint"), lambda a, s: a + (s["end"] - s["start"]).cast("bigint"))
    return found.select("doc_id", "n_words", hit.alias("n_hit"), "items", "spans")


def clean(docs: DataFrame, benchmark: DataFrame, scratch: Scratch, width: int = WINDOW, table_bytes: int = TABLE_BYTES) -> DataFrame:
    """The documents without a hit, with all their columns."""

    def keeper(items):
        def run(batches):
            search = Search(items, width)
            for batch in batches:
                hit = [next(search.occurrences(alnum_words(t)), None) is not None for t in batch.column("text").to_pylist()]
                yield batch.filter(pa.array([not h for h in hit], pa.bool_()))

        return run

    return through(docs, benchmark, table_bytes, scratch, lambda d, items: d.mapInArrow(keeper(items), docs.schema))


def contamination_query(docs: DataFrame, benchmark: DataFrame, scratch: Scratch) -> DataFrame:
    return contamination(docs, benchmark, scratch).select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("bigint").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
    )


def _sql() -> str:
    split = r"list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '')"
    grams = lambda n: f"concat_ws(' ', {', '.join(['x'] + [f'lead(x, {i}) OVER o' for i in range(1, n)])})"
    cut = lambda t, key, extra="": "\n  UNION ALL ".join(
        f"SELECT {key}, i, n, {k} AS l, {grams(k)} AS s FROM {t} {extra.format(k=k)}WINDOW o AS (PARTITION BY {key} ORDER BY i) QUALIFY lead(x, {k - 1}) OVER o IS NOT NULL"
        for k in range(1, WINDOW + 1)
    )
    return f"""
WITH dl AS (SELECT doc_id, {split} AS w FROM documents),
bl AS (SELECT item_id, {split} AS w FROM benchmark),
du AS (SELECT doc_id, len(w) AS n, unnest(w) AS x, unnest(range(len(w))) AS i FROM dl),
bu AS (SELECT item_id, len(w) AS n, unnest(w) AS x, unnest(range(len(w))) AS i FROM bl),
bg AS (SELECT DISTINCT item_id, l, s FROM ({cut("bu", "item_id")}) WHERE l = least(n, {WINDOW})),
dg AS ({cut("du", "doc_id")}),
m AS (SELECT doc_id, i, l, item_id FROM dg JOIN bg USING (l, s)),
h AS (SELECT doc_id, count(DISTINCT k) AS n_hit FROM (SELECT DISTINCT doc_id, unnest(range(i, i + l)) AS k FROM m) GROUP BY 1),
g AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS item_id FROM m) GROUP BY 1)
SELECT dl.doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM dl LEFT JOIN h ON h.doc_id = dl.doc_id LEFT JOIN g ON g.doc_id = dl.doc_id
"""


SQL = _sql()
