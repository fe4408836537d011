"""Substring dedup by Rabin-Karp hashes of every window of ``WINDOW`` words.

Documents are dealt into buckets by their place in the input. For each bucket all windows are hashed (polynomials over 64-bit
word hashes, modulo 2**64, then mixed) and the upper 48 bits of its distinct hashes leave as sorted, packed blobs, one for
each part of the hash range. So a passage that a third of all documents hold is one number for each bucket, not one row for
each document. Each part is counted on its own: what two buckets or more have goes back to them. There it joins
what occurs twice within the bucket. These windows, and they alone, leave once more with a second, independent hash
of 64 bits; pairs that only one window has are refuted and go back. Repeated windows that are left merge into maximal removal
intervals, and the covered words go. All passes read the texts of one shuffle (Spark reuses the exchange).

A window counts as repeated if 112 bits of hashes are; the chance of any false match among n windows is about n * n / 2**113.

Null texts: no words, nothing removed, kept text null. Texts of fewer words than a window lose nothing. Repeated rows are
documents of their own, so each is a repetition of the other. Other columns pass through unread, but for one of the name
that the result's ``spans`` has, which gives way to it. Empty tables give empty results.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

WINDOW = 35
#: bytes of text in a bucket; windows in a part of the hash range
BUCKET_BYTES = 6 << 20
PART_WINDOWS = 3_000_000
#: the bits of a hash that are counted first
COUNTED = np.uint64((1 << 64) - (1 << 16))
BASE = 0x9E3779B97F4A7C15
WORD = re.compile(rb"[^\x20\x09-\x0D]+")
BUCKET = "_veil_bucket"


def mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return h ^ (h >> np.uint64(32))


def window_hashes(h: np.ndarray, width: int) -> np.ndarray:
    """Polynomial hashes of all runs of width hashes, by doubling."""
    if len(h) < width:
        return np.empty(0, np.uint64)
    power, size, out, done = h, 1, None, 0
    while True:
        if width & size:  # put the run of this size behind what is done
            n = len(h) - done - size + 1
            tail = power[done : done + n]
            out = tail if out is None else out[:n] * np.uint64(pow(BASE, size, 1 << 64)) + tail
            done += size
        if done == width:
            return mixed(out)
        n = len(power) - size
        power = power[:n] * np.uint64(pow(BASE, size, 1 << 64)) + power[size:]
        size *= 2


def hashed(raw: bytes | None, width: int, seed: int = 0) -> np.ndarray:
    words = raw.split() if raw else []
    if len(words) < width:
        return np.empty(0, np.uint64)
    own = map(xxhash.xxh64_intdigest, words) if not seed else (xxhash.xxh64_intdigest(w, seed) for w in words)
    return window_hashes(np.fromiter(own, np.uint64, len(words)), width)


def pack(h: np.ndarray) -> bytes:
    """Sorted numbers as zstandard over their bytes, highest first: neighbours share those."""
    planes = np.ascontiguousarray(h.astype(">u8").view(np.uint8).reshape(-1, 8).T)
    return zstandard.ZstdCompressor(level=1).compress(planes.tobytes())


def unpack(b: bytes) -> np.ndarray:
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(b), np.uint8).reshape(8, -1)
    return np.ascontiguousarray(planes.T).view(">u8").reshape(-1).astype(np.uint64)


def part_of(h: np.ndarray, parts: int) -> np.ndarray:
    """Which of the parts of the hash range, by the upper half of the bits."""
    return ((h >> np.uint64(32)) * np.uint64(parts)) >> np.uint64(32)


BLOBS = "part bigint, bucket bigint, blob binary"


def dealt(docs: DataFrame, n_buckets: int) -> DataFrame:
    """docs with the bucket of each row, by its place in the input: neither copies nor repeated rows crowd into one."""
    return docs.withColumn(BUCKET, F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(n_buckets)))


def cut_up(bucket: int, h: np.ndarray, parts: int) -> pa.Table:
    """h: sorted. A row for each part that has any."""
    part = part_of(h, parts)
    edges = np.flatnonzero(np.diff(part, prepend=part[:1] - np.uint64(1) if len(part) else part)) if len(h) else np.empty(0, int)
    pieces = np.split(h, edges[1:]) if len(h) else []
    blobs = pa.array([pack(p) for p in pieces], pa.binary())
    return pa.table({"part": pa.array(part[edges].astype(np.int64)), "bucket": pa.array(np.full(len(pieces), bucket, np.int64)), "blob": blobs})


def repeated(blobs: pa.Table) -> pa.Table:
    """Of one part: for each bucket its hashes that another bucket has too."""
    each = [unpack(b) for b in blobs.column("blob").to_pylist()]
    h = np.concatenate(each)
    order = np.argsort(h, kind="stable")
    same = h[order][1:] == h[order][:-1]
    twice = np.zeros(len(h), bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    buckets, ends = blobs.column("bucket").to_pylist(), np.cumsum([0, *map(len, each)])
    found = [h[a:b][twice[a:b]] for a, b in zip(ends[:-1], ends[1:], strict=True)]  # each is sorted still
    out = [(b, pack(f)) for b, f in zip(buckets, found, strict=True) if len(f)]
    return pa.table({"bucket": pa.array([b for b, _ in out], pa.int64()), "blob": pa.array([x for _, x in out], pa.binary())})


def among(h: np.ndarray, known: np.ndarray) -> np.ndarray:
    """Which of h are in known, which is sorted."""
    if not len(known):
        return np.zeros(len(h), bool)
    return known[np.minimum(np.searchsorted(known, h), len(known) - 1)] == h


def distinct(ordered: np.ndarray) -> np.ndarray:
    """np.unique of sorted numbers, without its hash table."""
    return ordered[np.r_[True, ordered[1:] != ordered[:-1]][: len(ordered)]]


def intervals(again: np.ndarray, width: int) -> list[tuple[int, int]]:
    """Maximal word ranges that repeated windows cover. again: for each window whether it is repeated."""
    at = np.flatnonzero(again)
    if not len(at):
        return []
    gaps = np.flatnonzero(np.diff(at) > width)
    return list(zip(at[np.r_[0, gaps + 1]].tolist(), (at[np.r_[gaps, len(at) - 1]] + width).tolist(), strict=True))


def cut_text(raw: bytes, spans: list[tuple[int, int]]) -> bytes:
    """The text without the spans' words and the white space behind each."""
    starts = [m.start() for m in WORD.finditer(raw)] + [len(raw)]
    kept, at = [], 0
    for a, b in spans:
        kept.append(raw[at : starts[a]])
        at = starts[b]
    return b"".join([*kept, raw[at:]])


def digest(raw: bytes | None, spans: list[tuple[int, int]]) -> tuple[int, int, str]:
    words = raw.split() if raw else []
    n = len(words)
    for a, b in reversed(spans):
        del words[a:b]
    return n, n - len(words), hashlib.sha256(b" ".join(words)).hexdigest()


def pair_order(first: np.ndarray, second: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The order of pairs, and which of them, so ordered, equals the one before."""
    order = np.lexsort((second, first))
    a, b = first[order], second[order]
    return order, np.r_[np.zeros(min(1, len(a)), bool), (a[1:] == a[:-1]) & (b[1:] == b[:-1])]


class Windows:
    """The texts of a bucket and their windows' hashes. back: what came back to it."""

    def __init__(self, rows: pa.Table, width: int, back: pa.Table | None = None):
        self.raw, self.width = rows.column("text").cast(pa.binary()).to_pylist(), width
        self.keys = [hashed(t, width) & COUNTED for t in self.raw]
        self.every = np.sort(np.concatenate([np.empty(0, np.uint64), *self.keys]))
        if back is not None:
            blobs = back.column("blob").to_pylist()
            seconds = back.column("second").to_pylist() if "second" in back.column_names else [None] * len(blobs)
            again = [unpack(x) for x, y in zip(blobs, seconds, strict=True) if y is None]
            self.known = distinct(np.sort(np.concatenate([self.every[1:][self.every[1:] == self.every[:-1]], *again])))
            refuted = [(unpack(x), np.frombuffer(y, np.uint64)) for x, y in zip(blobs, seconds, strict=True) if y is not None]
            self.refuted = {p for x, y in refuted for p in zip(x.tolist(), y.tolist(), strict=True)}

    def pairs(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of windows whose key another one has: distinct pairs of hashes in order, and whether two windows have it here."""
        live = [among(k, self.known) for k in self.keys]
        first = [k[x] for k, x in zip(self.keys, live, strict=True)]
        second = [hashed(t, self.width, 1)[x] for t, x in zip(self.raw, live, strict=True) if x.any()]
        first, second = (np.concatenate([np.empty(0, np.uint64), *x]) for x in (first, second))
        order, same = pair_order(first, second)
        own = np.flatnonzero(~same)
        return first[order][own], second[order][own], np.diff(np.r_[own, len(order)]) > 1

    def spans(self, k: int) -> list[tuple[int, int]]:
        """What goes of a text."""
        again = among(self.keys[k], self.known)
        if self.refuted and again.any():
            second = hashed(self.raw[k], self.width, 1)
            for i in np.flatnonzero(again).tolist():
                again[i] = (int(self.keys[k][i]), int(second[i])) not in self.refuted
        return intervals(again, self.width)


PAIRS = "part bigint, bucket bigint, blob binary, second binary, twice binary"
BACK = pa.schema([("bucket", pa.int64()), ("blob", pa.binary()), ("second", pa.binary())])


def refuted(pairs: pa.Table) -> pa.Table:
    """Of one part: for each bucket its pairs that no other window has."""
    first = [unpack(x) for x in pairs.column("blob").to_pylist()]
    second = [np.frombuffer(x, np.uint64) for x in pairs.column("second").to_pylist()]
    twice = np.concatenate([np.frombuffer(x, bool) for x in pairs.column("twice").to_pylist()])
    ends = np.cumsum([0, *map(len, first)])
    order, same = pair_order(np.concatenate(first), np.concatenate(second))
    alone = np.empty(len(order), bool)
    alone[order] = ~(same | np.r_[same[1:], False])
    alone &= ~twice
    out = []
    for b, x, y, i in zip(pairs.column("bucket").to_pylist(), first, second, ends[:-1], strict=True):
        own = alone[i : i + len(x)]
        if own.any():
            out.append((b, pack(x[own]), y[own].tobytes()))
    return pa.Table.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*out, strict=True) if out else [()] * 3, BACK, strict=True)], schema=BACK)


SPAN = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))


def substring_dedup(docs: DataFrame, width: int = WINDOW, digests: bool = False, spans: str | None = "spans") -> DataFrame:
    """The documents with their columns, text cut to what is kept, and spans (removed word ranges) under that name, if any.

    digests: doc_id, n_words, n_removed and kept_sha256 in place of all that.
    """
    given = docs.select("doc_id", "text") if digests else docs.drop(spans) if spans else docs
    size = given.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n_buckets = max(8, -(-size // BUCKET_BYTES))
    parts = max(8, -(-(size // 5) // PART_WINDOWS))
    texts = dealt(given, n_buckets)

    def hashes(key, rows):
        return cut_up(key[0].as_py(), distinct(Windows(rows, width).every), parts)

    def seconds(key, rows, back):
        first, second, twice = Windows(rows, width, back).pairs()
        part = part_of(first, parts)
        cut = np.flatnonzero(np.r_[True, part[1:] != part[:-1]]) if len(part) else np.empty(0, int)
        ends = np.r_[cut[1:], len(part)][: len(cut)].astype(int)
        of = lambda f: pa.array([f(a, z) for a, z in zip(cut.tolist(), ends.tolist(), strict=True)], pa.binary())
        return pa.table({
            "part": pa.array(part[cut].astype(np.int64)), "bucket": pa.array([key[0].as_py()] * len(cut), pa.int64()), "blob": of(lambda a, z: pack(first[a:z])),
            "second": of(lambda a, z: second[a:z].tobytes()), "twice": of(lambda a, z: twice[a:z].tobytes()),
        })

    def finish(key, rows, back):
        w = Windows(rows, width, back)
        found = [w.spans(k) for k in range(len(w.raw))]
        if digests:
            each = [digest(t, s) for t, s in zip(w.raw, found, strict=True)]
            n, gone, sha = zip(*each, strict=True) if each else ((), (), ())
            return pa.table({"doc_id": rows.column("doc_id"), "n_words": pa.array(n, pa.int64()), "n_removed": pa.array(gone, pa.int64()), "kept_sha256": pa.array(sha, pa.string())})
        at = rows.column_names.index("text")
        kept = pa.array([cut_text(t, s) if s else t for t, s in zip(w.raw, found, strict=True)], pa.binary()).cast(pa.string())
        rows = rows.set_column(at, "text", kept).drop_columns([BUCKET])
        return rows.append_column(spans, pa.array([[{"start": a, "end": z} for a, z in s] for s in found], SPAN)) if spans else rows

    by = texts.groupBy(BUCKET)
    blobs = by.applyInArrow(hashes, BLOBS)
    again = blobs.groupBy("part").applyInArrow(repeated, "bucket bigint, blob binary")
    pairs = by.cogroup(again.groupBy("bucket")).applyInArrow(seconds, PAIRS)
    wrong = pairs.groupBy("part").applyInArrow(refuted, "bucket bigint, blob binary, second binary")
    back = again.withColumn("second", F.lit(None).cast("binary")).unionByName(wrong)
    kind = docs.schema["doc_id"].dataType
    if digests:
        schema = T.StructType([T.StructField("doc_id", kind), T.StructField("n_words", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("kept_sha256", T.StringType())])
    else:
        span = T.StructType([T.StructField("start", T.IntegerType()), T.StructField("end", T.IntegerType())])
        schema = T.StructType([*given.schema.fields, *([T.StructField(spans, T.ArrayType(span))] if spans else [])])
    return by.cogroup(back.groupBy("bucket")).applyInArrow(finish, schema)


#: DuckDB
SQL = r"""
WITH d AS (SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
u AS (SELECT doc_id, unnest(w) AS x, unnest(range(len(w))) AS i FROM d),
g AS (SELECT doc_id, i, sha256(concat_ws(' ', x, LEADS)) AS s, lead(i, 34) OVER o AS e FROM u WINDOW o AS (PARTITION BY doc_id ORDER BY i)),
c AS (SELECT s FROM g WHERE e IS NOT NULL GROUP BY s HAVING count(*) > 1),
r AS (SELECT DISTINCT doc_id, unnest(range(i, i + 35)) AS k FROM g WHERE e IS NOT NULL AND s IN (SELECT s FROM c)),
n AS (SELECT doc_id, count(*) AS n FROM r GROUP BY 1),
t AS (SELECT u.doc_id, string_agg(x, ' ' ORDER BY i) AS t FROM u LEFT JOIN r ON r.doc_id = u.doc_id AND r.k = u.i WHERE r.k IS NULL GROUP BY 1)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(n.n, 0)::BIGINT AS n_removed, sha256(coalesce(t.t, '')) AS kept_sha256
FROM d LEFT JOIN n ON n.doc_id = d.doc_id LEFT JOIN t ON t.doc_id = d.doc_id
""".replace("LEADS", ", ".join(f"lead(x, {i}) OVER o" for i in range(1, 35)))
