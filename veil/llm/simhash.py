"""SimHash near-duplicates, with pivot distance tables.

Fingerprints: 64 bits over the XXH64 (seed 42) of three-word shingles, a bit being set if it is set in over half of them.
Two fingerprints link at ``RADIUS`` or fewer differing bits; a class is what can be reached over links.

Rows with one fingerprint are one point, so copies never meet as pairs. Each point's Hamming distances to ``PIVOTS``
reference fingerprints are tabled once for each task; by the triangle inequality a pair whose distances to some pivot
differ by more than the radius is no link. Pairs come from groups of points that agree on some of their bits: the bits
that aren't fixed yet are cut into RADIUS + 1 blocks, and a pair within the radius agrees on one block at least. A group
of over ``GROUP`` points isn't compared but cut again by its remaining bits, until it is small or at most RADIUS bits are
left, where all are links. So no link is lost, no group is unbounded, and a dense ball of near copies doesn't cost its
square. Within a group survivors of the pivot tables are verified by popcount, and only a spanning forest leaves the task.

Classes are found over the forests' edges by alternating large-star and small-star rounds on written tables.

Null texts and texts without words have fingerprint zero and link like any other. Null ids never name a class unless all
its ids are null. Repeated rows are in one class. Only doc_id and text are read. An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from veil.llm.common import Scratch

WORDS = 3
RADIUS = 3
PIVOTS = 24
GROUP = 512
SHARES = 1000
SEED = 42


def majority(h: np.ndarray) -> int:
    """The bits that are set in over half of the hashes."""
    bits = np.unpackbits(h.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * bits > len(h)).tobytes(), "big")


def fingerprint(text: str | None, k: int = WORDS) -> int:
    words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
    if not words:
        return 0
    grams = map(b" ".join, zip(*(words[i:] for i in range(k)), strict=False)) if len(words) >= k else (b" ".join(words),)
    return majority(np.fromiter((xxhash.xxh64_intdigest(g, SEED) for g in grams), np.uint64))


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id and fp, a signed 64-bit number, a row for each document."""

    def run(batches):
        for batch in batches:
            fp = np.array([fingerprint(t) for t in batch.column("text").to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(fp)], ["doc_id", "fp"])

    d = docs.select("doc_id", "text")
    return d.mapInArrow(run, f"doc_id {dict(d.dtypes)['doc_id']}, fp bigint")


def pivots(n: int = PIVOTS) -> np.ndarray:
    """The reference fingerprints: fixed pseudo-random numbers."""
    return np.array([xxhash.xxh64_intdigest(f"pivot {k}", SEED) for k in range(n)], np.uint64)


def blocks(fixed: int) -> list[int]:
    """The bits that aren't fixed, cut into RADIUS + 1 runs; each added to the fixed ones."""
    free = [b for b in range(64) if not fixed >> b & 1]
    n = RADIUS + 1
    cuts = [free[len(free) * k // n : len(free) * (k + 1) // n] for k in range(n)]
    return [fixed | sum(1 << b for b in cut) for cut in cuts]


def deal(batches):
    """(fp, mask) to (fp, mask, part): a row for each block, its mask being the bits that are fixed then, part their values."""
    known: dict[int, list[int]] = {}
    for batch in batches:
        fp = batch.column("fp").to_numpy().view(np.uint64)
        mask = batch.column("mask").to_numpy().view(np.uint64)
        for m in np.unique(mask):
            own = fp[mask == m]
            for sub in known.setdefault(int(m), blocks(int(m))):
                sub = np.uint64(sub)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(own.view(np.int64)), pa.array(np.full(len(own), sub).view(np.int64)), pa.array((own & sub).view(np.int64))],
                    ["fp", "mask", "part"],
                )


def forest(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Over edges (a, b) between 0..n-1: each node's smallest reachable node."""
    root = np.arange(n)
    while len(a):
        low = np.minimum(root[a], root[b])
        before = root.copy()
        np.minimum.at(root, a, low)
        np.minimum.at(root, b, low)
        np.minimum.at(root, before[a], low)
        np.minimum.at(root, before[b], low)
        while (root != root[root]).any():
            root = root[root]
        open_ = root[a] != root[b]
        a, b = a[open_], b[open_]
    return root


def compare(batches):
    """Groups (mask, part) in order, to edges (a, b): from each point to the first of its tree within its group."""
    pivot = pivots()

    def links(fp: np.ndarray, group: np.ndarray):
        table = np.bitwise_count(fp[:, None] ^ pivot[None, :]).astype(np.int8)
        order = np.lexsort((table[:, 0], group))
        fp, group, table = fp[order], group[order], table[order]
        lefts, rights = [], []
        at = np.arange(len(fp) - 1)
        for by in range(1, len(fp)):
            at = at[at + by < len(fp)]
            # sorted by the first pivot's distance, so once this fails for a point it fails for all that follow
            at = at[(group[at] == group[at + by]) & (table[at + by, 0] - table[at, 0] <= RADIUS)]
            if not len(at):
                break
            near = at[np.abs(table[at] - table[at + by]).max(axis=1) <= RADIUS]
            near = near[np.bitwise_count(fp[near] ^ fp[near + by]) <= RADIUS]
            lefts.append(near)
            rights.append(near + by)
        if not lefts:
            return None
        root = forest(np.concatenate(lefts), np.concatenate(rights), len(fp))
        own = np.flatnonzero(root != np.arange(len(fp)))
        return pa.RecordBatch.from_arrays([pa.array(fp[own].view(np.int64)), pa.array(fp[root[own]].view(np.int64))], ["a", "b"])

    rest = None
    for batch in batches:
        columns = [batch.column(c).to_numpy().view(np.uint64) for c in ("fp", "mask", "part")]
        rest = columns if rest is None else [np.concatenate(x) for x in zip(rest, columns, strict=True)]
        new = np.flatnonzero((rest[1][1:] != rest[1][:-1]) | (rest[2][1:] != rest[2][:-1])) + 1
        if not len(new):
            continue
        cut = new[-1]  # the last group may go on in the next batch
        group = np.searchsorted(new, np.arange(cut), side="right")
        if (out := links(rest[0][:cut], group)) is not None:
            yield out
        rest = [c[cut:] for c in rest]
    if rest is not None and len(rest[0]) > 1 and (out := links(rest[0], np.zeros(len(rest[0]), np.int64))) is not None:
        yield out


def edges(points: DataFrame, scratch: Scratch) -> DataFrame:
    """(a, b) pairs of linked fingerprints that connect whatever is within the radius. points: distinct fp."""
    todo = points.select("fp", F.lit(0).cast("bigint").alias("mask"))
    found = []
    for level in range(64):
        rows = scratch.keep(todo.mapInArrow(deal, "fp bigint, mask bigint, part bigint"), f"level{level}")
        size = rows.groupBy("mask", "part").count().where("count > 1")
        size = scratch.keep(size, f"size{level}")
        # at RADIUS free bits or fewer a group has at most 2 ** RADIUS points
        small = rows.join(size.where(F.col("count") <= GROUP).drop("count"), ["mask", "part"])
        dealt = small.repartition("mask", "part").sortWithinPartitions("mask", "part", "fp").select("fp", "mask", "part")
        found.append(scratch.keep(dealt.mapInArrow(compare, "a bigint, b bigint").distinct(), f"edges{level}"))
        large = size.where(F.col("count") > GROUP).drop("count")
        if large.isEmpty():
            break
        todo = rows.join(large, ["mask", "part"]).select("fp", "mask").distinct()
    out = found[0]
    for f in found[1:]:
        out = out.union(f)
    return out.distinct()


def components(pairs: DataFrame, scratch: Scratch) -> DataFrame:
    """(a, b) edges over bigint to (node, root): the smallest node that each is connected with."""
    e = scratch.keep(pairs.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), "star")
    count = lambda d: d.select(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
    before, k = count(e), 0
    while True:
        # large star: each neighbour that is larger hangs on the smallest of the neighbourhood
        both = e.union(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least("a", F.min("b")).alias("m"))
        large = both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        # small star: each smaller neighbour and the node itself hang on the smallest
        down = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(down, "a").select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("x"))
        small = small.select("x.a", "x.b").where("a <> b").distinct()
        now = scratch.keep(small, f"star{k}")
        # done when every tree is a star: no node has two parents and no parent has one. Rounds are some log2 of the nodes.
        now_count = count(now)
        scratch.drop(f"star{k - 1}" if k else "star")
        e = now
        if now_count == before:
            break
        before, k = now_count, k + 1
    return e.select(F.col("a").alias("node"), F.col("b").alias("root"))


def near_duplicates(docs: DataFrame, scratch: Scratch) -> DataFrame:
    """doc_id, fp (signed), component_id: the smallest doc_id reachable over links."""
    rows = scratch.keep(fingerprints(docs), "fingerprints")
    points = scratch.keep(rows.groupBy("fp").agg(F.min("doc_id").alias("least_id"), F.count("*").alias("n")), "points")
    root = components(edges(points.select("fp"), scratch), scratch)
    named = points.join(root.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = named.groupBy("root").agg(F.min("least_id").alias("component_id"))
    classes = scratch.keep(named.join(least, "root").select("fp", "component_id", "n"), "classes")
    # a fingerprint that over a thousandth of the rows have, as of all empty texts, isn't shuffled: there are under SHARES of them
    total = rows.count()
    heavy = F.broadcast(classes.where(F.col("n") * SHARES > total).select("fp", "component_id"))
    rest = rows.join(heavy, "fp", "left_anti").join(classes.where(F.col("n") * SHARES <= total).drop("n"), "fp")
    out = rows.join(heavy, "fp").unionByName(rest)
    return out.select("doc_id", "fp", "component_id")


def simhash_query(docs: DataFrame, scratch: Scratch) -> DataFrame:
    d = near_duplicates(docs, scratch)
    return d.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
