"""Near-duplicates by SimHash links and exact Jaccard similarity of word shingles.

A text is its set of XXH64-hashed shingles of ``WORDS`` words (ASCII white space and case are folded; a shorter text is one
shingle). Rows of one set are one point. Two points link at a similarity of ``LEAST`` or more; a class is what can be reached.

First come op3's links: fingerprints of the sets within its radius, found with its pivot distance tables, each verified by
the similarity of both sets. They hold near copies of almost every word; at a similarity of 0.8 fingerprints differ in some
ten bits, beyond any radius whose shared blocks could deal them out. So what they leave is completed without loss: two
sets that are so similar share one of their n - ceil(n * LEAST) + 1 first hashes at least, in whatever order all sets are
put, and points meet by those. The order is by hash, but that hashes which were counted over COMMON times come last, the most
frequent at the end: so a phrase of many texts is among the first ones of few. Each block of whole sets counts what it has
twice or more; what it misses of a hash is one for each block, and costs candidates, never links.
Under each hash that many have, points of different classes are first compared with ``CENTRES`` of them, drawn at random,
which joins most of a large group of near copies at a few comparisons each. What is left outside of a hash's largest class is compared
with the ``NEAREST`` points of other classes, by bitmaps, round after round while over one pair in ENOUGH joins (``ROUNDS`` at most): else each of
them would be paired with all of the large class. Then whatever isn't in one class yet is paired, less
the pairs that sizes, places of the hash, bitmaps of the sets, or the number of shared hashes among the first rule out
by upper bounds of the overlap. Hashes go to tasks by the smallest class among their points, so that most of a pair's
common hashes meet in one task and leave it as one row. Pairs that are left are compared in full: nodes of a neighbourhood
are cut into sides of SIDE, and a set goes once to each cell of two sides, however many pairs it has there; pairs
that others in the cell connect already aren't compared.

Equality of shingles is by 64-bit hashes. Only doc_id and text are read. An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from veil.llm.common import Scratch
from veil.llm.simhash import SEED, components, edges, majority
from veil.llm.substring import distinct, mixed

WORDS = 5
LEAST = (4, 5)
#: 64-bit words of a set's bitmap
BITS = 8
#: both are for hashes that more than CROWD points have; rounds of nearest points at most
CENTRES, CROWD, NEAREST, ROUNDS, ENOUGH = 6, 24, 3, 8, 100
#: pairs that are looked at together: each has two bitmaps of 64 bytes in memory; pairs whose nearest ones are held until they are sorted out
CHUNK, HELD = 1 << 15, 1 << 17
#: hashes of a block that is counted, a count from which on hashes are ranked, and ranks at most
COUNTED, COMMON, RANKS = 1 << 22, 8, 1 << 18
#: labels from here on are ranks. A hash that lies there by itself (one in 2 ** 46) adds candidates, no more
RANKED = np.uint64((1 << 64) - RANKS)
#: rows of one class that go to one task; pairs that a task counts before they leave
SLICE, TALLY = 1 << 14, 1 << 18
#: nodes of a side of a cell; bytes of sets in a task's group
SIDE, GROUP_BYTES = 128, 16 << 20
#: bits of the map that texts are looked up in before they are shuffled: 8 MB at most
LOOKUP = 1 << 26


def shingles(text: str | None, k: int = WORDS) -> np.ndarray:
    """Distinct hashes, in order."""
    words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
    if not words:
        return np.empty(0, np.uint64)
    grams = map(b" ".join, zip(*(words[i:] for i in range(k)), strict=False)) if len(words) >= k else (b" ".join(words),)
    return distinct(np.sort(np.fromiter((xxhash.xxh64_intdigest(g, SEED) for g in grams), np.uint64)))


def prefix(n: int) -> int:
    """How many of n hashes two similar sets can't both miss."""
    return n + (-LEAST[0] * n // LEAST[1]) + 1 if n else 0


def bitmap(s: np.ndarray) -> bytes:
    bits = np.zeros(64 * BITS, np.uint8)
    bits[s % np.uint64(64 * BITS)] = 1
    return np.packbits(bits).tobytes()


def frequent(batches):
    """(token, n): of each block of sets the hashes that it has twice or more. Copies within a block count once."""
    block: dict[bytes, np.ndarray] = {}
    size = 0

    def counts():
        token, n = np.unique(np.concatenate([np.empty(0, np.uint64), *block.values()]), return_counts=True)
        return pa.RecordBatch.from_arrays([pa.array(token[n > 1].view(np.int64)), pa.array(n[n > 1])], ["token", "n"])

    for batch in batches:
        for t in batch.column("text").to_pylist():
            s = shingles(t)
            if len(s) and (of := xxhash.xxh128_digest(s.tobytes())) not in block:
                block[of] = s
                size += len(s)
            if size >= COUNTED:
                yield counts()
                block, size = {}, 0
    yield counts()


def ranked(counts: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """The common hashes in order, and each one's rank: the most frequent has the highest. Which they are changes no result."""
    found = counts.groupBy("token").agg(F.sum("n").alias("n")).where(F.col("n") > COMMON).orderBy(F.desc("n"), "token").limit(RANKS).toArrow()
    token = found.column("token").to_numpy().view(np.uint64)
    order = np.argsort(token)
    return token[order], np.arange(len(token), dtype=np.uint64)[::-1][order]


def labels(s: np.ndarray, common: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """A set in the order that all sets are put in: hashes, behind them the common ones by rank."""
    if not len(common):
        return s
    at = np.minimum(np.searchsorted(common, s), len(common) - 1)
    return np.sort(np.where(common[at] == s, RANKED + rank[at], s))


def scan(common: np.ndarray, rank: np.ndarray):
    def run(batches):
        for batch in batches:
            out = []
            for t in batch.column("text").to_pylist():
                s = shingles(t)
                head = labels(s, common, rank)[: prefix(len(s))]
                out.append((xxhash.xxh64_intdigest(s.tobytes(), SEED), len(s), head.tobytes(), int(head[-1]) - (1 << 63) if len(s) else 0, bitmap(s), majority(s)))
            node, n, head, top, bits, fp = zip(*out, strict=True) if out else ((), (), (), (), (), ())
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("hash"), pa.array(np.array(node, np.uint64).view(np.int64)), pa.array(n, pa.int32()), pa.array(head, pa.binary()), pa.array(top, pa.int64()), pa.array(bits, pa.binary()), pa.array(np.array(fp, np.uint64).view(np.int64))],
                ["doc_id", "hash", "node", "n", "head", "top", "bits", "fp"],
            )

    return run


def postings(batches):
    for batch in batches:
        heads = batch.column("head").to_pylist()
        size = np.array([len(h) // 8 for h in heads], np.int64)
        token = np.frombuffer(b"".join(heads), np.int64)
        place = np.arange(len(token)) - np.repeat(np.cumsum(size) - size, size)
        node, n = (np.repeat(batch.column(c).to_numpy(), size) for c in ("node", "n"))
        yield pa.RecordBatch.from_arrays([pa.array(token), pa.array(node), pa.array(n), pa.array(place.astype(np.int32))], ["token", "node", "n", "place"])


def groups(batches):
    """Batches of rows in order of token to tables that cut no token's rows."""
    held: list = []
    for batch in batches:
        if not batch.num_rows:
            continue
        token = batch.column("token").to_numpy()
        new = np.flatnonzero(token[1:] != token[:-1]) + 1
        if held and held[-1].column("token")[-1].as_py() != token[0]:
            yield pa.Table.from_batches(held)
            held = []
        if not len(new):
            held.append(batch)
            continue
        yield pa.Table.from_batches([*held, batch.slice(0, int(new[-1]))])
        held = [batch.slice(int(new[-1]))]
    if held:
        yield pa.Table.from_batches(held)


def shared(batches):
    """Rows whose token another row has."""
    for t in groups(batches):
        token = t.column("token").to_numpy()
        same = token[1:] == token[:-1]
        yield from t.filter(pa.array(np.r_[False, same] | np.r_[same, False])).to_batches()


class Group:
    """Rows of whole tokens in order of (token, n), and the bounds of a pair's overlap."""

    def __init__(self, t: pa.Table):
        self.token, self.node, n, place, self.root, self.top = (t.column(c).to_numpy() for c in ("token", "node", "n", "place", "root", "top"))
        self.n, self.place = n.astype(np.int64), place.astype(np.int64)
        self.bits = np.frombuffer(b"".join(t.column("bits").to_pylist()), np.uint64).reshape(-1, BITS)

    def open(self, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The pairs of different classes that may be similar."""
        num, den = LEAST
        n, place = self.n, self.place
        ok = self.root[a] != self.root[b]
        a, b = a[ok], b[ok]
        most = np.minimum(place[a], place[b]) + np.minimum(n[a] - place[a], n[b] - place[b])
        ok = most * (num + den) >= num * (n[a] + n[b])
        a, b = a[ok], b[ok]
        lacks = lambda x, y: np.bitwise_count(self.bits[x] & ~self.bits[y]).sum(axis=1, dtype=np.int64)
        most = np.minimum(n[a] - lacks(a, b), n[b] - lacks(b, a))
        ok = most * (num + den) >= num * (n[a] + n[b])
        return a[ok], b[ok]

    def meetings(self):
        """All pairs of a token, in chunks, that sizes don't rule out and that aren't both of the token's largest class. Each pair once."""
        num, den = LEAST
        at = np.cumsum(np.r_[0, self.token[1:] != self.token[:-1]])
        order = np.lexsort((self.root, at))
        first = np.flatnonzero(np.r_[True, (np.diff(at[order]) > 0) | (np.diff(self.root[order]) != 0)])
        size = np.diff(np.r_[first, len(order)])
        by = np.lexsort((size, at[order][first]))  # of each token the largest class comes last
        most = self.root[order][first][by][np.flatnonzero(np.r_[np.diff(at[order][first][by]) > 0, True])]
        outer = self.outer = self.root != most[at]
        rows = np.flatnonzero(outer)
        key, step = at * (1 << 32) + self.n, at[rows] * (1 << 32)
        low = np.searchsorted(key, step + -(-num * self.n[rows] // den))
        high = np.searchsorted(key, step + den * self.n[rows] // num, side="right")
        ends = np.cumsum(high - low)
        begin = 0
        while begin < len(rows):
            end = max(begin + 1, int(np.searchsorted(ends, ends[begin] - (high - low)[begin] + CHUNK, side="right")))
            size = (high - low)[begin:end]
            a = np.repeat(rows[begin:end], size)
            b = np.arange(len(a)) + np.repeat(low[begin:end] - np.cumsum(size) + size, size)
            ok = ~outer[b] | (b > a)
            yield a[ok], b[ok]
            begin = end

    def pairs(self, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(a, b, least). least: how many of their first hashes they must share. All common ones up to the lower of both tops
        are rows here; above it the set of that top has n - prefix(n) hashes left."""
        num, den = LEAST
        rest = lambda x: (num * self.n[x] + den - 1) // den - 1
        least = -(-num * (self.n[a] + self.n[b]) // (num + den)) - np.where(self.top[a] <= self.top[b], rest(a), rest(b))
        a, b = self.node[a], self.node[b]
        return np.minimum(a, b), np.maximum(a, b), least


class Tally:
    """Pairs of a task, counted: (a, b, least) and k, how many hashes they were met under."""

    def __init__(self):
        self.held, self.size = [], 0

    def counted(self) -> tuple[np.ndarray, ...]:
        a, b, least, k = (np.concatenate(x) for x in zip(*self.held, strict=True))
        order = np.lexsort((b, a))
        a, b, least = a[order], b[order], least[order]
        first = np.flatnonzero(np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])])
        return a[first], b[first], least[first], np.add.reduceat(k[order], first)

    def add(self, pairs: tuple[np.ndarray, np.ndarray, np.ndarray]):
        """What has to leave, as there are too many pairs to hold."""
        self.held.append((*pairs, np.ones(len(pairs[0]), np.int64)))
        self.size += len(pairs[0])
        if self.size >= TALLY:
            self.held = [self.counted()]
            self.size = len(self.held[0][0])
            if 2 * self.size >= TALLY:
                yield from self.rest()

    def rest(self):
        if self.held:
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in self.counted()], ["a", "b", "least", "k"])
        self.held, self.size = [], 0


def centred(seed: int):
    """Rows in order of (token, n), to pairs of each token's centres with the points of other classes."""

    def run(batches):
        tally = Tally()
        for t in groups(batches):
            g = Group(t)
            draw = mixed(mixed(g.node.view(np.uint64) + np.uint64(seed)))
            order = np.lexsort((draw, g.token))
            first = np.flatnonzero(np.r_[True, g.token[order][1:] != g.token[order][:-1]])
            size = np.diff(np.r_[first, len(order)])
            rank = np.arange(len(order)) - np.repeat(first, size)
            for k in range(min(CENTRES, int(size.max(initial=0)))):
                every = np.flatnonzero(rank > k)
                for at in np.split(every, range(CHUNK, len(every), CHUNK)):
                    a, b = g.open(order[at - rank[at] + k], order[at])
                    if len(a):
                        yield from tally.add(g.pairs(a, b))
        yield from tally.rest()

    return run


def nearest(batches):
    """Rows in order of (token, n), to each point's pairs with the NEAREST ones of other classes, by bitmaps; none from a token's largest class."""
    found: list[tuple] = []
    size = 0

    def best():
        a, b, far = (np.concatenate(x) for x in zip(*found, strict=True))
        order = np.lexsort((b, far, a))
        a, b, far = a[order], b[order], far[order]
        new = np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])]  # one pair has one distance
        a, b, far = a[new], b[new], far[new]
        first = np.flatnonzero(np.r_[True, a[1:] != a[:-1]])
        own = np.arange(len(a)) - np.repeat(first, np.diff(np.r_[first, len(a)])) < NEAREST
        return a[own], b[own], far[own]

    for t in groups(batches):
        g = Group(t)
        for a, b in g.meetings():
            a, b = g.open(a, b)
            if len(a):
                far = np.bitwise_count(g.bits[a] ^ g.bits[b]).sum(axis=1, dtype=np.int64)
                both = g.outer[b]
                found.append((np.r_[g.node[a], g.node[b[both]]], np.r_[g.node[b], g.node[a[both]]], np.r_[far, far[both]]))
                size += len(found[-1][0])
            if size >= HELD:
                found = [best()]
                size = 0
    if found:
        a, b, _ = best()
        yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], ["a", "b"])


def cross(batches):
    """Rows in order of (token, n), to pairs of different classes that may be similar."""
    tally = Tally()
    for t in groups(batches):
        g = Group(t)
        for a, b in g.meetings():
            a, b = g.open(a, b)
            if len(a):
                yield from tally.add(g.pairs(a, b))
    yield from tally.rest()


def similar(pairs: pa.Table, own: pa.Table) -> pa.Table:
    """Pairs and the sets of their nodes, to pairs that reach LEAST: enough of them to connect whatever such pairs do."""
    num, den = LEAST
    sets = {k: np.frombuffer(x.as_buffer(), np.uint64) for k, x in zip(own.column("node").to_pylist(), own.column("s"), strict=True)}
    root: dict[int, int] = {}

    def find(k: int) -> int:
        while (up := root.get(k, k)) != k:
            root[k] = root.get(up, up)
            k = up
        return k

    out = []
    for a, b in zip(pairs.column("a").to_pylist(), pairs.column("b").to_pylist(), strict=True):
        p, q = find(a), find(b)
        if p == q:
            continue
        x, y = sets[a], sets[b]
        both = len(np.intersect1d(x, y, assume_unique=True))
        if both * den >= num * (len(x) + len(y) - both):
            root[max(p, q)] = min(p, q)
            out.append((a, b))
    return pa.table({"a": pa.array([a for a, _ in out], pa.int64()), "b": pa.array([b for _, b in out], pa.int64())})


def sets(batches):
    for batch in batches:
        s = [shingles(t).tobytes() for t in batch.column("text").to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column("node"), pa.array(s, pa.binary())], ["node", "s"])


PAIR = "a bigint, b bigint, least bigint, k bigint"


def near_duplicates(docs: DataFrame, scratch: Scratch) -> DataFrame:
    """node and root, a row for each distinct set, and least: its smallest row (unnamed, doc_id, hash of the text)."""
    texts = docs.select("doc_id", F.xxhash64("text").alias("hash"), "text")
    kind = dict(docs.dtypes)["doc_id"]
    rows = texts.mapInArrow(scan(*ranked(docs.select("text").mapInArrow(frequent, "token bigint, n bigint"))), f"doc_id {kind}, hash bigint, node bigint, n int, head binary, top bigint, bits binary, fp bigint")
    row = F.struct(F.col("doc_id").isNull().alias("unnamed"), "doc_id", "hash")
    points = scratch.keep(rows.groupBy("node").agg(F.min(row).alias("least"), *(F.first(c).alias(c) for c in ("n", "head", "top", "bits", "fp"))), "points")
    posted = points.select("node", "n", "head").mapInArrow(postings, "token bigint, node bigint, n int, place int")
    both = scratch.keep(posted.repartition("token").sortWithinPartitions("token").mapInArrow(shared, "token bigint, node bigint, n int, place int"), "shared")
    spark = scratch.spark

    def among(hashes: DataFrame) -> DataFrame:
        """The texts whose hash is in a map of these hashes' bits: all that are asked for, and few others unless most are."""
        bit = F.pmod("hash", F.lit(LOOKUP)) + 1
        made = hashes.select(F.bitmap_bucket_number(bit).alias("page"), F.bitmap_bit_position(bit).alias("at"))
        pages = F.broadcast(made.groupBy("page").agg(F.bitmap_construct_agg("at").alias("bits")))
        at = F.bitmap_bit_position(bit)
        byte = F.conv(F.hex(F.substring("bits", (F.floor(at / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
        found = texts.withColumn("page", F.bitmap_bucket_number(bit)).join(pages, "page")
        return found.where((F.floor(byte / F.pow(F.lit(2), at % 8)) % 2) == 1).select(*texts.columns)

    def verified(pairs: DataFrame, name: str) -> DataFrame:
        """Those of the written pairs that reach LEAST, written."""
        own = pairs.select("a").union(pairs.select("b")).distinct().withColumnRenamed("a", "node")
        own = scratch.keep(points.join(own, "node", "left_semi").select("node", "least.doc_id", "least.hash"), f"{name}-own")
        # rows of one id and one text are alike: any of them will do
        own = among(own).alias("t").join(own.alias("o"), F.col("t.doc_id").eqNullSafe(F.col("o.doc_id")) & (F.col("t.hash") == F.col("o.hash"))).select("node", "text").dropDuplicates(["node"])
        own = scratch.keep(own.mapInArrow(sets, "node bigint, s binary"), f"{name}-sets")
        # a pair's neighbourhood is the smallest node that either of its own meets; dense ones are cut into cells of two sides
        ends = lambda d, *more: d.select("a", *more).union(d.select("b", *more)).withColumnRenamed("a", "node").distinct()
        low = pairs.union(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"))).groupBy("a").agg(F.least("a", F.min("b")).alias("low")).withColumnRenamed("a", "node")
        near = pairs.join(low.select(F.col("node").alias("a"), F.col("low").alias("p")), "a").join(low.select(F.col("node").alias("b"), F.col("low").alias("q")), "b")
        near = scratch.keep(near.select("a", "b", F.least("p", "q").alias("low")), f"{name}-near")
        sides = ends(near, "low").groupBy("low").agg(F.ceil(F.count("*") / SIDE).alias("sides"))
        side = lambda c: F.pmod(F.xxhash64(c), F.col("sides"))
        cell = F.xxhash64("low", F.least(side("a"), side("b")), F.greatest(side("a"), side("b")))
        cells = scratch.keep(near.join(sides, "low").select("a", "b", cell.alias("cell")), f"{name}-cells")
        size = ends(cells, "cell").join(own.select("node", F.length("s").alias("z")), "node").agg(F.sum("z")).first()[0] or 0
        cells = cells.select("a", "b", F.pmod("cell", F.lit(max(8, -(-size // GROUP_BYTES)))).alias("bucket"))
        sent = ends(cells, "bucket").join(own, "node").select(F.col("bucket").alias("to"), "node", "s")
        out = scratch.keep(cells.groupBy("bucket").cogroup(sent.groupBy("to")).applyInArrow(similar, "a bigint, b bigint"), f"{name}-links")
        scratch.drop(f"{name}-near", f"{name}-cells")
        scratch.drop(f"{name}-sets", f"{name}-own")
        return out

    def classes(links: DataFrame, name: str) -> DataFrame:
        return scratch.keep(components(links, Scratch(spark, "near-classes")), name)

    crowded = scratch.keep(both.join(both.groupBy("token").count().where(F.col("count") > CROWD).select("token"), "token", "left_semi"), "crowded")

    def dealt(rows: DataFrame, root: DataFrame) -> DataFrame:
        """Rows of the hashes under which more than one class meets, in order of them; to one task what has one smallest class."""
        classed = scratch.keep(rows.join(root, "node", "left").withColumn("root", F.coalesce("root", "node")), "classed")
        meet = classed.groupBy("token").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.count("*").alias("rows")).where("lo <> hi")
        meet = scratch.keep(meet.select("token", "lo", "rows"), "meet")
        slices = meet.groupBy("lo").agg(F.ceil(F.sum("rows") / SLICE).alias("slices"))
        part = meet.join(slices, "lo").select("token", F.xxhash64("lo", F.pmod(F.xxhash64("token"), F.col("slices"))).alias("part"))
        rows = classed.join(part, "token").join(points.select("node", "top", "bits"), "node")
        return rows.repartition("part").sortWithinPartitions("part", "token", "n").select("token", "node", "n", "place", "root", "top", "bits")

    def counted(pairs: DataFrame) -> DataFrame:
        return pairs.groupBy("a", "b").agg(F.sum("k").alias("k"), F.first("least").alias("least"))

    # op3's links: each point hangs on the first of its fingerprint, and these on each other
    leads = scratch.keep(points.groupBy("fp").agg(F.min("node").alias("lead")), "leads")
    cut = Scratch(spark, "near-edges")
    near = edges(leads.select("fp"), cut)
    lead = lambda c, to: leads.select(F.col("fp").alias(c), F.col("lead").alias(to))
    near = near.join(lead("a", "x"), "a").join(lead("b", "y"), "b").select("x", "y")
    same = points.select("node", "fp").join(leads, "fp").where("node <> lead").select(F.col("node").alias("x"), F.col("lead").alias("y"))
    pairs, links = near.union(same).select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")), None
    root = points.select("node", F.col("node").alias("root")).limit(0)
    for k in range(ROUNDS + 1):
        if k:
            pairs = dealt(crowded, root).mapInArrow(nearest, "a bigint, b bigint")
        else:
            pairs = pairs.union(counted(dealt(crowded, root).mapInArrow(centred(k), PAIR)).where("4 * k >= least").select("a", "b"))  # a guess: what it misses is left
        pairs = scratch.keep(pairs.distinct(), f"round{k}-pairs")
        cut.clear()
        found = verified(pairs, f"round{k}")
        links = found if links is None else links.union(found)
        root = classes(links, f"root{k}")
        if k and found.count() * ENOUGH <= pairs.count():
            break
    pairs = counted(dealt(both, root).mapInArrow(cross, PAIR))
    pairs = scratch.keep(pairs.where("k >= least").select("a", "b"), "cross-pairs")
    root = components(links.union(verified(pairs, "cross")), Scratch(spark, "near-all"))
    out = scratch.keep(points.select("node", "least").join(root, "node", "left").withColumn("root", F.coalesce("root", "node")), "classes")
    scratch.drop("points", "shared", "crowded", "classed", "meet", "leads")
    return out
