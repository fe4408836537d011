"""Suffix-array dedup of bytes: what a 50-byte string covers goes if that string also starts in a document of a smaller id.

Identical texts are one text with the smallest of their ids. Documents are dealt into buckets by their place in the input, so
that neither copies nor repeated rows crowd into one. Every 50-byte window has a
minimizer, the least mixed hash of its 16-byte grams; equal windows have equal minimizers, so a window whose minimizer no
other document has is unique. Minimizers are counted as packed blobs of hash parts. Runs of windows with one shared
minimizer leave as fragments, each bucket's distinct ones once, for the shard of their minimizer, so equal windows meet in
one shard. There windows whose hash is found once are unique, and equal pieces of the others are put in once. A shard's suffix array is induced from its sorted leftmost-smaller suffixes, permuted common prefixes (in the
order of the text, each from the one before it, less one, wherever that holds) cut it into groups of equal windows, and each
group's smallest document id goes back to the buckets, where windows of larger ids are merged into removal intervals.

Induction is vectorised by buckets of the first byte. Leftmost-smaller substrings are named after a first induction, and
their reduced string is ranked by doubling instead of a further recursion: ranks over 50 bytes are all that is asked for.

Null texts are empty. Texts under 50 bytes lose nothing. Rows of one id and one text are one document; a null id counts as
2**63 - 1, larger than all others. Other columns are never read. An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from veil.llm.substring import BASE, BLOBS, BUCKET, among, cut_up, dealt, distinct, mixed, repeated, unpack

WIDTH = 50
GRAM = 16
PART_KEYS = 3_000_000
#: bytes of documents for each shard: a fraction of them are fragments
SHARD_BYTES = 8 << 20
CHAIN = 4096
#: bytes that are hashed together: texts one by one cost calls, larger arrays leave the processor's cache
TOGETHER = 1 << 15
BUCKET_BYTES = 4 << 20
LAST = np.iinfo(np.int64).max


# suffix arrays ------------------------------------------------------------------------------------------------------


def types(s: np.ndarray) -> np.ndarray:
    """Whether each suffix is smaller than the next one. s ends in a unique least symbol."""
    n = len(s)
    differs = np.r_[s[:-1] != s[1:], True]
    at = np.where(differs, np.arange(n), n - 1)
    at = np.minimum.accumulate(at[::-1])[::-1]  # the next place whose symbol differs from its successor
    smaller = np.r_[s[:-1] < s[1:], True]
    return smaller[at]


def induce(s: np.ndarray, small: np.ndarray, lms: np.ndarray, symbols: int) -> np.ndarray:
    """The suffix array that follows from leftmost-smaller suffixes in the given order."""
    n = len(s)
    counts = np.bincount(s, minlength=symbols)
    ends = np.cumsum(counts)
    starts = ends - counts
    by = np.argsort(s[lms], kind="stable")
    lms = lms[by]
    cut = np.searchsorted(s[lms], np.arange(symbols + 1))
    sa = np.full(n, -1, np.int32)
    head = starts.copy()

    def put(p: np.ndarray, place: np.ndarray, sign: int) -> None:
        c = s[p]
        order = np.argsort(c, kind="stable")
        c, p = c[order], p[order]
        first = np.flatnonzero(np.r_[True, c[1:] != c[:-1]])
        size = np.diff(np.r_[first, len(c)])
        rank = np.arange(len(c)) - np.repeat(first, size)
        sa[place[c] + sign * rank] = p
        place[c[first]] += sign * size

    for c in np.flatnonzero(counts):  # larger ones, from the left
        done = starts[c]
        while done < head[c]:
            own = sa[done : head[c]]
            done = head[c]
            p = own[own > 0] - 1
            p = p[~small[p]]
            if len(p):
                put(p, head, 1)
        own = lms[cut[c] : cut[c + 1]]
        p = own[own > 0] - 1
        p = p[~small[p]]
        if len(p):
            put(p, head, 1)
    tail = ends - 1
    sa[0] = n - 1
    for c in np.flatnonzero(counts)[::-1]:  # smaller ones, from the right
        done = ends[c] - 1
        while done > tail[c]:
            own = sa[tail[c] + 1 : done + 1][::-1]
            done = tail[c]
            p = own[own > 0] - 1
            p = p[small[p]]
            if len(p):
                put(p, tail, -1)
        own = sa[starts[c] : head[c]][::-1]
        p = own[own > 0] - 1
        p = p[small[p]]
        if len(p):
            put(p, tail, -1)
    return sa


def suffix_array(s: np.ndarray, symbols: int, depth: int) -> np.ndarray:
    """Suffixes of s by their first depth symbols at least. s: small integers, the last one the unique least."""
    small = types(s)
    is_lms = np.r_[False, small[1:] & ~small[:-1]]
    lms = np.flatnonzero(is_lms)
    if len(lms) < 2:
        return induce(s, small, lms, symbols)
    sa = induce(s, small, lms, symbols)
    order = sa[is_lms[sa]]
    # names: neighbours are equal if their substrings, up to the next such place, are
    stop = np.zeros(len(s), np.int64)
    stop[lms] = np.r_[lms[1:] - lms[:-1], 1]
    a, b = order[:-1].astype(np.int64), order[1:].astype(np.int64)
    same = stop[a] == stop[b]
    live, k = np.flatnonzero(same), 0
    while len(live):
        ok = s[a[live] + k] == s[b[live] + k]
        same[live[~ok]] = False
        live = live[ok]
        k += 1
        live = live[stop[a[live]] >= k]
        live = live[(b[live] + k < len(s)) & (a[live] + k < len(s))]
    name = np.zeros(len(s), np.int64)
    name[order] = np.cumsum(np.r_[0, ~same])
    rank, m, reach = name[lms], len(lms), 1
    while reach * 2 < depth + 2 and rank.max() + 1 < m:  # a substring has two symbols of its own at least
        pair = rank * (m + 1) + np.r_[rank[reach:] + 1, np.zeros(min(reach, m), np.int64)]
        _, rank = np.unique(pair, return_inverse=True)
        reach *= 2
    return induce(s, small, lms[np.argsort(rank, kind="stable")], symbols)


def permuted_prefixes(raw: np.ndarray, sa: np.ndarray, width: int = WIDTH) -> np.ndarray:
    """By place in raw: how many bytes a suffix of sa shares with the one before it in sa; width and more are told as width.

    Where a suffix and its predecessor both stand one place after a suffix and its own predecessor, they share one byte less
    than those. So only the heads of such chains are compared, as far as the chain needs; chains of over CHAIN places are cut.
    """
    n = len(raw)
    before = np.full(n, -1)
    before[sa[1:]] = sa[:-1]
    words = np.lib.stride_tricks.as_strided(np.r_[raw, np.zeros(8, np.uint8)], (n + 1, 8), (1, 1)).copy().view("<u8").reshape(-1)

    def compared(a: np.ndarray, enough: np.ndarray) -> np.ndarray:
        b = before[a]
        enough = np.minimum(enough, n - np.maximum(a, b))
        shared, live, k = enough.copy(), np.arange(len(a)), 0
        while len(live):
            differ = words[a + k] ^ words[b + k]
            found = differ != 0
            low = differ[found]
            shared[live[found]] = np.int64(k) + (np.bitwise_count((low & -low) - np.uint64(1)) >> 3)
            k += 8
            on = np.flatnonzero(~found & (enough[live] > k))
            live, a, b = live[on], a[on], b[on]
        return np.minimum(shared, enough)

    at = np.flatnonzero(before >= 0)
    goes_on = np.r_[False, (at[1:] == at[:-1] + 1) & (before[at[1:]] == before[at[:-1]] + 1)][: len(at)]
    after = np.arange(len(at))
    after -= np.maximum.accumulate(np.where(goes_on, 0, after))  # places since the chain began
    head = np.flatnonzero(after % CHAIN == 0)
    length = np.diff(np.r_[head, len(at)])
    left = np.repeat(compared(at[head], length + width), length) - after % CHAIN
    over = np.flatnonzero((left <= 0) & (after % CHAIN > 0))  # a chain tells nothing past its head's count
    left[over] = compared(at[over], np.full(len(over), width))
    common = np.zeros(n, np.int64)
    common[at] = np.minimum(left, width)
    return common


def words(raw: bytes) -> np.ndarray:
    """The eight bytes from each place on, as a number."""
    return np.ndarray((len(raw) - 7,), "<u8", raw, strides=(1,)).copy()


def whole_hashes(raw: bytes, width: int = WIDTH) -> np.ndarray:
    """A hash of each window."""
    out = [np.empty(0, np.uint64)]
    for a in range(0, len(raw) - width + 1, TOGETHER):
        w = words(raw[a : a + TOGETHER + width - 1])
        n = len(w) - (width - 8)
        h = w[:n]
        for k in (*range(8, width - 8, 8), width - 8):
            h = h * np.uint64(BASE) + w[k : k + n]
        out.append(mixed(h))
    return np.concatenate(out)


def joined(texts: list[bytes], width: int) -> tuple[bytes, np.ndarray, np.ndarray]:
    """The texts with a zero behind each, the places where their windows start, and where the zeros are."""
    raw = b"\0".join(texts) + b"\0"
    ends = np.cumsum([len(x) + 1 for x in texts]) - 1
    starts = np.ones(len(raw), bool)
    for k in range(width):
        starts[ends - k] = False
    return raw, np.flatnonzero(starts), ends


def smallest(pieces: list[bytes], ids: np.ndarray, width: int = WIDTH) -> np.ndarray:
    """For each of the pieces' windows in order the smallest id of its equals."""
    raw, at, ends = joined(pieces, width)
    raw = np.frombuffer(raw, np.uint8)
    s = raw.astype(np.int16) + 2
    s[ends] = 1
    sa = suffix_array(np.r_[s, np.int16(0)], 258, width)
    owner = np.repeat(np.arange(len(pieces), dtype=np.int32), np.diff(np.r_[-1, ends]))
    starts = np.zeros(len(raw) + 1, bool)
    starts[at] = True
    sa = sa[starts[sa]]
    common = permuted_prefixes(raw, sa, width)
    first = np.flatnonzero(common[sa] < width)
    least = np.empty(len(raw), np.int64)
    low = np.minimum.reduceat(ids[owner[sa]], first)
    least[sa] = np.repeat(low, np.diff(np.r_[first, len(sa)]))
    return least[at]


def window_runs(fragments: list[bytes], ids: np.ndarray, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Over the fragments' windows in order, runs of windows whose equals have one smallest id: fragment, length and that id.

    A window whose hash no other one has is unique. Pieces of the other windows go into the suffix array, equal ones once.
    """
    raw, at, ends = joined(fragments, width)
    owner = np.searchsorted(ends, at)
    least = ids[owner]
    h = whole_hashes(raw, width)[at]
    ordered = np.sort(h)
    live = np.flatnonzero(among(h, ordered[1:][ordered[1:] == ordered[:-1]]))
    del h, ordered
    if len(live):
        first = np.flatnonzero(np.r_[True, np.diff(at[live]) > 1])
        size = np.diff(np.r_[first, len(live)])
        number: dict[bytes, int] = {}
        begin, of = at[live[first]], number.setdefault
        own = np.fromiter((of(raw[a:z], len(number)) for a, z in zip(begin.tolist(), (begin + size + width - 1).tolist(), strict=True)), np.int64, len(first))
        low = np.full(len(number), LAST)
        np.minimum.at(low, own, least[live[first]])
        length = np.array([len(x) - width + 1 for x in number])
        least[live] = smallest(list(number), low, width)[spread((np.cumsum(length) - length)[own], size)]
    first = np.flatnonzero(np.r_[True, (least[1:] != least[:-1]) | (owner[1:] != owner[:-1])])
    return owner[first], np.diff(np.r_[first, len(at)]), least[first]


# buckets ------------------------------------------------------------------------------------------------------------


def minimizers(raw: bytes, width: int = WIDTH) -> np.ndarray:
    """The key of each window."""
    if len(raw) < width:
        return np.empty(0, np.uint64)
    w = words(raw)
    h = mixed(w[: 8 - GRAM] * np.uint64(BASE) + w[GRAM - 8 :])
    span, size = width - GRAM + 1, 1
    while size * 2 <= span:
        h = np.minimum(h[:-size], h[size:])
        size *= 2
    # minima crowd at the low end: mixed again, they spread over the parts of the hash range
    return mixed(np.minimum(h[: len(h) - (span - size)], h[span - size :]))


def runs(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs of windows with one key: number of the text, start, length and key. No text is shorter than a window."""
    parts: list[tuple] = [(np.empty(0, np.int64),) * 3 + (np.empty(0, np.uint64),)]
    k = 0
    while k < len(texts):
        begin, size = k, 0
        while k < len(texts) and size < TOGETHER:
            size += len(texts[k])
            k += 1
        key = minimizers(b"".join(texts[begin:k]))
        length = np.array([len(x) for x in texts[begin:k]])
        ends = np.cumsum(length)
        inside = np.ones(len(key), bool)
        for e in ends[:-1].tolist():
            inside[e - WIDTH + 1 : e] = False
        at = np.flatnonzero(inside)
        key = key[at]
        first = np.flatnonzero(np.r_[True, (key[1:] != key[:-1]) | (np.diff(at) > 1)])
        of = np.searchsorted(ends, at[first], side="right")
        parts.append((begin + of, at[first] - (ends - length)[of], np.diff(np.r_[first, len(at)]), key[first]))
    doc, start, size, key = map(np.concatenate, zip(*parts, strict=True))
    return doc, start, size, key


def spread(first: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The numbers first[0] .. first[0] + size[0] - 1, and so on."""
    ends = np.cumsum(size)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(first - (ends - size), size)


class Bucket:
    """The texts of a bucket without copies, in a fixed order, and their fragments. side: what came back to it."""

    def __init__(self, rows: pa.Table, side: pa.Table):
        self.side: dict[str, list] = {}
        for kind, blob, least in zip(*(side.column(c).to_pylist() for c in ("kind", "blob", "least")), strict=True):
            self.side.setdefault(kind, []).append((blob, least))
        self.copied = {sha: LAST if least is None else least for sha, least in self.side.get("copy", ())}
        ids = (LAST if i is None else i for i in rows.column("doc_id").to_pylist())
        self.rows = [(i, t or b"") for i, t in zip(ids, rows.column("text").cast(pa.binary()).to_pylist(), strict=True)]
        self.docs = sorted(r for r in set(self.rows) if len(r[1]) >= WIDTH and not self.is_copy(*r))
        self.doc, self.start, self.size, self.key = runs([raw for _, raw in self.docs])
        self.order = np.argsort(self.key)

    def is_copy(self, i: int, raw: bytes) -> bool:
        """Whether a smaller id has the same text."""
        return bool(self.copied) and len(raw) >= WIDTH and i > self.copied.get(hashlib.sha256(raw).digest(), LAST)

    def keys(self) -> tuple[np.ndarray, np.ndarray]:
        """Distinct keys, and those that two documents have."""
        key, doc = self.key[self.order], self.doc[self.order]
        two = (key[1:] == key[:-1]) & (doc[1:] != doc[:-1])
        return distinct(key), distinct(key[1:][two])

    def fragments(self):
        """Distinct fragments in order, their keys and smallest ids; and of all occurrences: document, start, number of the fragment."""
        known = distinct(np.sort(np.concatenate([self.keys()[1], *(unpack(x) for x, _ in self.side.get("again", ()))])))
        live = np.empty(len(self.key), bool)
        live[self.order] = among(self.key[self.order], known)  # in order, as searches for neighbours are quick
        doc, start, key = self.doc[live], self.start[live], self.key[live]
        number: dict[bytes, int] = {}
        raws, of = [raw for _, raw in self.docs], number.setdefault
        at = np.fromiter((of(raws[d][a:z], len(number)) for d, a, z in zip(doc.tolist(), start.tolist(), (start + self.size[live] + WIDTH - 1).tolist(), strict=True)), np.int64, len(doc))
        first = np.flatnonzero(np.diff(np.maximum.accumulate(at), prepend=-1))
        ids = np.array([i for i, _ in self.docs], np.int64)
        return list(number), key[first], ids[doc[first]], (doc, start, at)


PIECES = pa.schema([("shard", pa.int64()), ("bucket", pa.int64()), ("number", pa.binary()), ("size", pa.binary()), ("keys", pa.binary()), ("least", pa.binary()), ("bytes", pa.binary())])
BACK = pa.schema([("bucket", pa.int64()), ("blob", pa.binary())])
SPAN = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))


def least_in_shard(t: pa.Table) -> pa.Table:
    """A shard's pieces to the smallest ids of their windows, a row for each bucket: for each of its fragments the runs' lengths and ids."""
    where: dict[bytes, int] = {}
    of, mine = where.setdefault, []
    sizes, keys, ids = ([np.frombuffer(x, k) for x in t.column(c).to_pylist()] for c, k in (("size", np.int32), ("keys", np.uint64), ("least", np.int64)))
    for size, raw in zip(sizes, t.column("bytes").to_pylist(), strict=True):
        ends = np.cumsum(size, dtype=np.int64)
        mine.append(np.fromiter((of(raw[a:z], len(where)) for a, z in zip((ends - size).tolist(), ends.tolist(), strict=True)), np.int64, len(size)))
    names, every = list(where), np.concatenate(mine)
    least, key = np.full(len(names), LAST), np.empty(len(names), np.uint64)
    np.minimum.at(least, every, np.concatenate(ids))
    key[every] = np.concatenate(keys)
    # Equal windows have equal keys: where a key has one fragment, all its windows have that fragment's smallest id.
    _, back, count = np.unique(key, return_inverse=True, return_counts=True)
    alone, several = np.flatnonzero(count[back] == 1), np.flatnonzero(count[back] > 1)
    owner, length, value = alone, np.array([len(names[k]) - WIDTH + 1 for k in alone.tolist()], np.int64), least[alone]
    if len(several):
        o, n, v = window_runs([names[k] for k in several.tolist()], least[several])
        owner, length, value = np.r_[owner, several[o]], np.r_[length, n], np.r_[value, v]
        order = np.argsort(owner, kind="stable")
        owner, length, value = owner[order], length[order], value[order]
    n_runs = np.bincount(owner, minlength=len(names))
    first, blobs, packer = np.cumsum(n_runs) - n_runs, [], zstandard.ZstdCompressor(level=1)
    for number, own in zip(t.column("number").to_pylist(), mine, strict=True):
        at = spread(first[own], n_runs[own])
        raw = np.int64([len(own), len(at)]).tobytes() + number + n_runs[own].astype(np.int32).tobytes() + length[at].astype(np.int32).tobytes() + value[at].tobytes()
        blobs.append(packer.compress(raw))
    return pa.Table.from_arrays([t.column("bucket"), pa.array(blobs, pa.binary())], schema=BACK)


def removed(b: Bucket) -> dict[tuple, list[tuple[int, int]]]:
    """For each document that loses bytes: its maximal removal intervals."""
    _, _, _, (doc, start, at) = b.fragments()
    parts: list[list] = [[np.empty(0, np.int64)] for _ in range(4)]
    unpacker = zstandard.ZstdDecompressor()
    for x, _ in b.side.get("least", ()):
        x = unpacker.decompress(x)
        n, m = np.frombuffer(x, np.int64, 2).tolist()
        for part, kind, count, place in zip(parts, (np.int32, np.int32, np.int32, np.int64), (n, n, m, m), (16, 16 + 4 * n, 16 + 8 * n, 16 + 8 * n + 4 * m), strict=True):
            part.append(np.frombuffer(x, kind, count, place).astype(np.int64))
    number, n_runs, length, value = map(np.concatenate, parts)
    if not len(number):
        return {}
    first, begin = np.cumsum(n_runs) - n_runs, np.cumsum(length) - length  # of each fragment's runs; of each run over all windows
    row = np.empty(len(number), np.int64)
    row[number] = np.arange(len(number))
    row = row[at]
    run = spread(first[row], n_runs[row])
    owner = np.repeat(np.arange(len(at)), n_runs[row])
    a = start[owner] + begin[run] - begin[first[row]][owner]
    ids = np.array([i for i, _ in b.docs], np.int64)
    hit = value[run] < ids[doc[owner]]
    a, z, d = a[hit], (a + length[run] + WIDTH - 1)[hit], doc[owner][hit]
    if not len(a):
        return {}
    cut = np.flatnonzero((d[1:] != d[:-1]) | (a[1:] > z[:-1]))
    gone: dict[tuple, list] = {}
    for k, x, y in zip(d[np.r_[0, cut + 1]].tolist(), a[np.r_[0, cut + 1]].tolist(), z[np.r_[cut, len(a) - 1]].tolist(), strict=True):
        gone.setdefault(b.docs[k], []).append((x, y))
    return gone


def suffix_dedup(docs: DataFrame, digests: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept (bytes) and spans (removed byte ranges), a row for each row of docs.

    digests: kept_sha256 in place of kept and spans.
    """
    d = docs.select("doc_id", "text")
    total = d.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n_buckets, parts, shards = max(8, -(-total // BUCKET_BYTES)), max(8, total // 18 // PART_KEYS), max(4, total // SHARD_BYTES)
    texts = dealt(d, n_buckets)
    # Copies: texts that more than one id has. A bucket sends each text once.
    sent = texts.where(F.octet_length("text") >= WIDTH).groupBy(BUCKET, F.unhex(F.sha2("text", 256)).alias("blob"))
    sent = sent.agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi"), F.max(F.col("doc_id").isNull()).alias("unnamed"))
    least = sent.groupBy("blob").agg(F.min("lo").alias("least"), F.max("hi").alias("most"), F.max("unnamed").alias("unnamed"))
    least = least.where((F.col("least") < F.col("most")) | (F.col("least").isNotNull() & F.col("unnamed"))).select("blob", F.col("least").cast("bigint").alias("least"))
    side = lambda df, kind: df.select("bucket", F.lit(kind).alias("kind"), "blob", F.lit(None).cast("bigint").alias("least"))
    copies = sent.select(F.col(BUCKET).alias("bucket"), "blob").join(least, "blob").select("bucket", F.lit("copy").alias("kind"), "blob", "least")

    def keys(key, rows, own):
        return cut_up(key[0].as_py() if rows.num_rows else 0, Bucket(rows, own).keys()[0], parts)

    def fragments(key, rows, own):
        names, keys, least, _ = Bucket(rows, own).fragments()
        shard = (keys % np.uint64(shards)).astype(np.int64)
        size = np.array([len(x) for x in names], np.int32)
        out = []
        order = np.argsort(shard, kind="stable")
        for at in np.split(order, np.flatnonzero(np.diff(shard[order])) + 1) if len(order) else ():
            out.append((int(shard[at[0]]), key[0].as_py(), at.astype(np.int32).tobytes(), size[at].tobytes(), keys[at].tobytes(), least[at].tobytes(), b"".join(names[k] for k in at.tolist())))
        return pa.Table.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*out, strict=True) if out else [()] * len(PIECES), PIECES, strict=True)], schema=PIECES)

    def finish(key, rows, own):
        b = Bucket(rows, own)
        gone = removed(b)
        n_removed, spans, kept = [], [], []
        for i, raw in b.rows:
            found = [(0, len(raw))] if b.is_copy(i, raw) else gone.get((i, raw), [])
            if found:
                edges = [0, *(x for s in found for x in s), len(raw)]
                rest = b"".join(raw[a:z] for a, z in zip(edges[::2], edges[1::2], strict=True))
            else:
                rest = raw
            n_removed.append(len(raw) - len(rest))
            kept.append(hashlib.sha256(rest).hexdigest() if digests else rest)
            spans.append([{"start": a, "end": z} for a, z in found])
        out = [rows.column("doc_id"), pa.array([len(raw) for _, raw in b.rows], pa.int64()), pa.array(n_removed, pa.int64()), pa.array(map(len, spans), pa.int64())]
        if digests:
            return pa.Table.from_arrays([*out, pa.array(kept, pa.string())], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])
        return pa.Table.from_arrays([*out, pa.array(kept, pa.binary()), pa.array(spans, SPAN)], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept", "spans"])

    by = texts.groupBy(BUCKET)
    blobs = by.cogroup(copies.groupBy("bucket")).applyInArrow(keys, BLOBS)
    again = blobs.groupBy("part").applyInArrow(repeated, "bucket bigint, blob binary")
    known = copies.unionByName(side(again, "again"))
    pieces = by.cogroup(known.groupBy("bucket")).applyInArrow(fragments, "shard bigint, bucket bigint, number binary, size binary, keys binary, least binary, bytes binary")
    back = pieces.groupBy("shard").applyInArrow(least_in_shard, "bucket bigint, blob binary")
    span = T.ArrayType(T.StructType([T.StructField("start", T.IntegerType()), T.StructField("end", T.IntegerType())]))
    last = [T.StructField("kept_sha256", T.StringType())] if digests else [T.StructField("kept", T.BinaryType()), T.StructField("spans", span)]
    schema = T.StructType([T.StructField("doc_id", docs.schema["doc_id"].dataType), *(T.StructField(n, T.LongType()) for n in ("n_bytes", "n_removed", "n_spans")), *last])
    return by.cogroup(known.unionByName(side(back, "least")).groupBy("bucket")).applyInArrow(finish, schema)


def suffix_query(docs: DataFrame) -> DataFrame:
    return suffix_dedup(docs, digests=True)


#: DuckDB, over hexadecimal digits of the UTF-8 bytes
SQL = """
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
w AS (SELECT doc_id, h, unnest(range(length(h) // 2 - 49)) AS i FROM d WHERE length(h) >= 100),
s AS MATERIALIZED (SELECT doc_id, i, sha256(substr(h, 2 * i + 1, 100)) AS k FROM w),
m AS (SELECT k, min(doc_id) AS least FROM s GROUP BY 1 HAVING count(*) > 1),
r AS MATERIALIZED (SELECT DISTINCT doc_id, unnest(range(i, i + 50)) AS b FROM s JOIN m USING (k) WHERE least < doc_id),
f AS (SELECT doc_id, b, lag(b) OVER (PARTITION BY doc_id ORDER BY b) AS before FROM r),
n AS (SELECT doc_id, count(*) AS n, count(*) FILTER (before IS NULL OR before < b - 1) AS spans FROM f GROUP BY 1),
b AS (SELECT doc_id, h, unnest(range(length(h) // 2)) AS b FROM d WHERE doc_id IN (SELECT doc_id FROM n)),
t AS (SELECT b.doc_id, string_agg(substr(h, 2 * b.b + 1, 2), '' ORDER BY b.b) AS t FROM b LEFT JOIN r ON r.doc_id = b.doc_id AND r.b = b.b WHERE r.b IS NULL GROUP BY 1)
SELECT d.doc_id, (length(h) // 2)::BIGINT AS n_bytes, coalesce(n.n, 0)::BIGINT AS n_removed, coalesce(n.spans, 0)::BIGINT AS n_spans,
  sha256(CASE WHEN n.n IS NULL THEN unhex(h) ELSE unhex(coalesce(t.t, '')) END) AS kept_sha256
FROM d LEFT JOIN n ON n.doc_id = d.doc_id LEFT JOIN t ON t.doc_id = d.doc_id
"""
