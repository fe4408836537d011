"""Token counts that survive edits: a segment tree over pre-tokens for each document.

Leaves hold runs of about ``LEAF`` pre-tokens with their characters and tokens; inner nodes hold sums. The pre-token
pattern reads from left to right and looks at most a few characters past a match, so after an edit only the text from the
leaf that ends within ``MARGIN`` characters of it up to the first old leaf border that the new matches meet again has to be
encoded. The leaves in between are refilled in place and the sums on their paths to the root are updated; where a leaf
would hold more than four times LEAF pre-tokens, the tree is built anew from the leaves.

Counts are those of byte-level BPE on whole texts. The vocabulary is read on the driver (its path is a parameter) and
travels with the tasks; it has a fixed size. Pre-tokens' counts are cached up to ``CACHE`` entries.

Null texts count as empty: no tokens, and edits on them insert into nothing. Edits are (start, end, replacement) in
characters of the text before any of them, clipped to the text, applied from the last to the first. An edit that is null,
has a null or negative bound, ends before it starts, or reaches into the one behind it is left out and counted in ``n_rejected``; a null replacement is empty. Repeated rows are documents of their own; extra columns are never read.
"""

from __future__ import annotations

import base64

import pyarrow as pa
import regex
import tiktoken
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

LEAF = 64
MARGIN = 8
CACHE = 400_000
VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"

#: fixed value: the pre-token pattern of the public byte-level vocabulary
PATTERN = r"""'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""


class Counter:
    """Tokens of pre-tokens."""

    def __init__(self, vocabulary: bytes):
        ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in vocabulary.splitlines() if x)}
        self.encoding = tiktoken.Encoding("byte_bpe", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.pattern, self.known = regex.compile(PATTERN), {}

    def count(self, piece: str) -> int:
        n = self.known.get(piece)
        if n is None:
            if len(self.known) >= CACHE:
                self.known.clear()
            n = self.known[piece] = len(self.encoding.encode_ordinary(piece))
        return n

    def whole(self, text: str) -> int:
        return len(self.encoding.encode_ordinary(text))

    def leaves(self, text: str) -> list[tuple[int, int, int]]:
        """(characters, tokens, pre-tokens) of each leaf."""
        pieces = self.pattern.findall(text)
        count = self.count
        return [(sum(map(len, run)), sum(map(count, run)), len(run)) for i in range(0, len(pieces), LEAF) for run in (pieces[i : i + LEAF],)]


class Tree:
    """Sums of characters and tokens over leaves, in arrays: node i has the children 2i and 2i + 1."""

    def __init__(self, leaves: list[tuple[int, int, int]]):
        self.size = 1
        while self.size < max(1, len(leaves)):
            self.size *= 2
        self.n = len(leaves)
        empty = [0] * (2 * self.size)
        self.chars, self.tokens, self.pieces = empty[:], empty[:], [p for _, _, p in leaves]
        for i, (c, t, _) in enumerate(leaves):
            self.chars[self.size + i], self.tokens[self.size + i] = c, t
        for i in range(self.size - 1, 0, -1):
            self.pull(i)

    def pull(self, i: int) -> None:
        self.chars[i] = self.chars[2 * i] + self.chars[2 * i + 1]
        self.tokens[i] = self.tokens[2 * i] + self.tokens[2 * i + 1]

    def find(self, at: int) -> tuple[int, int]:
        """(leaf, its start) of the leaf that holds a character; the last one for a place beyond."""
        i, start = 1, 0
        while i < self.size:
            i *= 2
            if at >= start + self.chars[i] and self.chars[i + 1]:
                start += self.chars[i]
                i += 1
        return min(i - self.size, max(0, self.n - 1)), start

    def leaves(self) -> list[tuple[int, int, int]]:
        return [(self.chars[self.size + i], self.tokens[self.size + i], self.pieces[i]) for i in range(self.n)]

    def refill(self, first: int, end: int, runs: list[tuple[int, int, int]]) -> None:
        """New contents of leaves first..end - 1, as many as there are."""
        touched = set()
        for i, (c, t, p) in zip(range(first, end), runs, strict=True):
            self.chars[self.size + i], self.tokens[self.size + i], self.pieces[i] = c, t, p
            touched.add((self.size + i) // 2)
        while touched:
            for i in touched:
                if i:
                    self.pull(i)
            touched = {i // 2 for i in touched if i > 1}


def edit(counter: Counter, tree: Tree, text: str, start: int, end: int, new: str) -> tuple[Tree, str, int]:
    """The tree and text after text[start:end] has become new, and how many characters were encoded."""
    after = text[:start] + new + text[end:]
    by = len(after) - len(text)
    if not tree.n:
        return Tree(counter.leaves(after)), after, len(after)
    first, at = tree.find(max(0, start - MARGIN))
    last, border = tree.find(max(end, start))  # border: the old start of the first leaf that may stay
    while border < end and last < tree.n:
        border += tree.chars[tree.size + last]
        last += 1
    pieces, place = [], at
    while place < len(after):
        while last < tree.n and border + by < place:
            border += tree.chars[tree.size + last]
            last += 1
        if last < tree.n and last > first and border + by == place and border >= end:
            break
        piece = counter.pattern.match(after, place).group()
        pieces.append(piece)
        place += len(piece)
    else:
        last = tree.n
    k = last - first
    step = -(-len(pieces) // k) if k else 0
    runs = [pieces[i * step : (i + 1) * step] for i in range(k)]
    filled = [(sum(map(len, r)), sum(map(counter.count, r)), len(r)) for r in runs]
    if step > 4 * LEAF:
        own = tree.leaves()
        chunks = [pieces[i : i + LEAF] for i in range(0, len(pieces), LEAF)]
        own[first:last] = [(sum(map(len, r)), sum(map(counter.count, r)), len(r)) for r in chunks]
        tree = Tree(own)
    else:
        tree.refill(first, last, filled)
    return tree, after, place - at


def usable(e: dict | None) -> tuple[int, int, str] | None:
    if e is None or e["start"] is None or e["end"] is None or not 0 <= e["start"] <= e["end"]:
        return None
    return e["start"], e["end"], e["new"] or ""


def load(path: str = VOCABULARY) -> bytes:
    with open(path, "rb") as f:
        return f.read()


def counted(docs: DataFrame, vocabulary: bytes | None = None) -> DataFrame:
    """From (doc_id, text, edits array<struct<start,end,new>>): n_tokens, n_after, n_chars_encoded, n_leaves, n_rejected and the tree's tokens."""
    words = vocabulary or load()

    def run(batches):
        counter = Counter(words)
        for batch in batches:
            out: list[list] = [[], [], [], [], [], []]
            for text, edits in zip(batch.column("text").to_pylist(), batch.column("edits").to_pylist(), strict=True):
                text = text or ""
                tree = Tree(counter.leaves(text))
                before, encoded, low, done = tree.tokens[1], 0, len(text), 0
                for start, end, new in sorted(map(usable, filter(usable, edits or [])), reverse=True):
                    start, end = min(start, len(text)) if not done else start, min(end, len(text)) if not done else end
                    if end > low:
                        continue
                    tree, text, n = edit(counter, tree, text, start, end, new)
                    encoded, low, done = encoded + n, start, done + 1
                for column, value in zip(out, (before, tree.tokens[1], encoded, tree.n, len(edits or []) - done, tree.tokens), strict=True):
                    column.append(value)
            kinds = (*[pa.int64()] * 5, pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *map(pa.array, out, kinds)], ["doc_id", "n_tokens", "n_after", "n_chars_encoded", "n_leaves", "n_rejected", "tree"])

    d = docs.select("doc_id", "text", "edits")
    return d.mapInArrow(run, f"doc_id {dict(d.dtypes)['doc_id']}, n_tokens bigint, n_after bigint, n_chars_encoded bigint, n_leaves bigint, n_rejected bigint, tree array<bigint>")


def sample_edits(text):
    """Three edits for each text: a title in front, a few characters in the middle replaced, the last ones cut."""
    n = F.coalesce(F.length(text), F.lit(0))
    make = lambda a, b, new: F.struct(a.cast("int").alias("start"), b.cast("int").alias("end"), F.lit(new).alias("new"))
    return F.when(
        n >= 60,
        F.array(make(F.lit(0), F.lit(0), "Revised copy.\n"), make(n / 2, n / 2 + 9, " it's   re-edited 2024 "), make(n - 12, n, "")),
    ).otherwise(F.array(make(n, n, " appended.")))


def count_query(docs: DataFrame) -> DataFrame:
    return counted(docs.select("doc_id", "text", sample_edits(F.col("text")).alias("edits"))).drop("tree")
