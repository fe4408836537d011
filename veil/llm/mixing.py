"""Mixing to target weights with soft domain membership.

A softmax classifier over hashed words, trained on at most ``TRAIN_DOCS`` labelled documents of each domain (the bound of
the training sample; whole texts), gives every document a posterior over domains. Rates of
documents are then fitted by projected gradient descent on the least squares between expected domain token totals,
sum of rate * tokens * posterior, and the targets. The gradient is scaled by the curvature (a K x K matrix) and by one over
each document's tokens; neither scaling mixes documents, so the projection onto nonnegative rates stays exact. A round is
one aggregate of K sums; a document's rate follows from the rounds' K-vectors, so no rate is stored or shuffled.

Domains come from the labelled table: toxic, else good or poor by quality. Documents without words have zero tokens and
the classifier's prior. Null texts count as empty. Labels of unknown documents, with null ids or null marks are left
out; of several labels for one document the smallest domain counts. With fewer than two domains learned, all posteriors
are 1 for the one there is (or for ``unlabelled``). Targets of domains that no document belongs to can't be met; the fit
then is the nearest one: it ends where rounds don't get nearer any more, and ``unmet`` (the largest difference of a share,
the same in each row) tells by how much it missed. Repeated rows are documents of their own. Extra columns pass through
unread, but for those of the result's names, which give way to the result.
"""

from __future__ import annotations

import math
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from veil.llm.common import Scratch, first_of_each

#: shares of all tokens that each domain is to have
TARGETS = {"good": 0.85, "poor": 0.12, "toxic": 0.03}
TRAIN_DOCS = 1500
BITS = 18
MADE = ("n_tokens", "posterior", "rate", "unmet")
#: rounds at most; without getting nearer by a share of STALL
ROUNDS, PATIENCE, STALL = 200, 10, 1e-3
CLOSE = 1e-6


def domain(labels: DataFrame) -> DataFrame:
    """(doc_id, domain) from (doc_id, quality, toxic)."""
    name = F.when(F.col("toxic") == 1, "toxic").when(F.col("quality") == 1, "good").when(F.col("quality") == 0, "poor")
    d = labels.select("doc_id", name.alias("domain")).where(F.col("doc_id").isNotNull() & F.col("domain").isNotNull())
    return d.groupBy("doc_id").agg(F.min("domain").alias("domain"))


def features(text: str | None) -> tuple[int, np.ndarray]:
    """Words, and the distinct hashed words."""
    words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
    ids = np.fromiter(map(zlib.crc32, words), np.uint32, len(words)) & np.uint32((1 << BITS) - 1)
    return len(words), np.unique(ids)


def train(docs: DataFrame, labelled: DataFrame) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Domains, weights (2**BITS x K) and biases. labelled: (doc_id, domain)."""
    few = first_of_each(labelled, "domain", TRAIN_DOCS)
    rows = docs.select("doc_id", "text").join(F.broadcast(few), "doc_id")
    rows = rows.groupBy("doc_id", "domain").agg(F.min("text").alias("text"))

    def hashed(batches):
        for batch in batches:
            ids = [features(t)[1].astype(np.int32).tobytes() for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("domain"), pa.array(ids, pa.binary())], ["doc_id", "domain", "ids"])

    rows = rows.mapInArrow(hashed, f"doc_id {dict(docs.dtypes)['doc_id']}, domain string, ids binary")
    xs, ys = [], []
    for r in rows.orderBy("doc_id").toLocalIterator():
        xs.append(np.frombuffer(r.ids, np.int32))
        ys.append(r.domain)
    names = sorted(set(ys)) or ["unlabelled"]
    weights, bias = np.zeros((1 << BITS, len(names)), np.float32), np.zeros(len(names))
    if len(names) < 2:
        return names, weights, bias
    col = np.concatenate(xs).astype(np.int64)
    row = np.repeat(np.arange(len(xs)), [len(x) for x in xs])
    scale = 1 / np.sqrt(np.maximum(1, np.bincount(row, minlength=len(xs))))
    value = scale[row]
    y = np.eye(len(names))[[names.index(v) for v in ys]]
    bias = np.log(y.mean(axis=0))
    known = {r[0]: r[1] for r in labelled.groupBy("domain").count().collect()}
    prior = np.log([known[v] / sum(known.values()) for v in names]) - bias  # the sample has as many of each, the labels haven't
    used, where = np.unique(col, return_inverse=True)
    w, square = np.zeros((len(used), len(names))), np.full((len(used), len(names)), 1e-8)
    for _ in range(60):  # Adagrad on the full gradient
        z = bias + np.stack([np.bincount(row, value * w[where, k], len(xs)) for k in range(len(names))], axis=1)
        p = np.exp(z - z.max(axis=1, keepdims=True))
        p /= p.sum(axis=1, keepdims=True)
        e = p - y
        g = np.stack([np.bincount(where, value * e[row, k], len(used)) for k in range(len(names))], axis=1) + 1e-3 * w
        square += g * g
        w -= 0.5 * g / np.sqrt(square)
    weights[used] = w
    return names, weights, bias + prior


def score(docs: DataFrame, model: tuple[list[str], np.ndarray, np.ndarray], keep: list[str]) -> DataFrame:
    """The kept columns, n_tokens (words) and posterior."""
    names, weights, bias = model
    used = np.flatnonzero(weights.any(axis=1))
    sent = used.astype(np.int32), weights[used]  # bounded by the training sample

    def run(batches):
        w = np.zeros((1 << BITS, len(names)), np.float32)
        w[sent[0]] = sent[1]
        for batch in batches:
            n, p = [], np.empty((batch.num_rows, len(names)))
            for i, text in enumerate(batch.column("text").to_pylist()):
                count, ids = features(text)
                n.append(count)
                z = bias + w[ids].sum(axis=0, dtype=np.float64) / math.sqrt(max(1, len(ids)))
                e = np.exp(z - z.max())
                p[i] = e / e.sum()
            out = batch.select(keep).append_column("n_tokens", pa.array(n, pa.int64()))
            lists = pa.ListArray.from_arrays(np.arange(batch.num_rows + 1, dtype=np.int32) * len(names), pa.array(p.reshape(-1)))
            yield out.append_column("posterior", lists)

    schema = T.StructType([*docs.select(keep).schema.fields, T.StructField("n_tokens", T.LongType()), T.StructField("posterior", T.ArrayType(T.DoubleType()))])
    return docs.select(*{**dict.fromkeys(keep), "text": None}).mapInArrow(run, schema)


def rate(steps: list[np.ndarray]) -> Column:
    """A document's rate after the rounds: from one, a step along its posterior, and back to zero where it fell below.

    Unrolled, so that it is compiled: a round adds K products to the expression.
    """
    r = F.lit(1.0)
    for y in steps:
        for k, v in enumerate(y):
            r = r + F.get("posterior", k) * F.lit(float(v))
        r = F.greatest(F.lit(0.0), r)
    return r


def fit(scored: DataFrame, names: list[str], targets: dict[str, float]) -> tuple[list[np.ndarray], np.ndarray]:
    """The rounds' steps, and the residual shares that are left. scored: a written table."""
    k = len(names)
    part = [F.get("posterior", i) for i in range(k)]
    pairs = [(i, j) for i in range(k) for j in range(i, k)]
    n = F.col("n_tokens").cast("double")
    wanted = np.array([targets.get(x, 0.0) for x in names])
    wanted = wanted / wanted.sum() if wanted.sum() else np.full(k, 1 / k)
    steps: list[np.ndarray] = []
    whole, best, left, mark, since = None, math.inf, np.zeros(k), math.inf, 0
    for _ in range(ROUNDS):
        d = scored.select(n.alias("n"), "posterior", rate(steps).alias("r"))
        free = F.when(F.col("r") > 0, F.col("n")).otherwise(0.0)
        sums = [F.sum("n")] + [F.sum(F.col("n") * F.col("r") * x) for x in part] + [F.sum(free * part[i] * part[j]) for i, j in pairs]
        row = [v or 0.0 for v in d.agg(*sums).first()]
        total = row[0]
        if not total:
            break
        left = wanted - np.array(row[1 : k + 1]) / total
        size = float(np.linalg.norm(left))
        mark, since = (size, 0) if size < mark * (1 - STALL) else (mark, since + 1)
        if np.abs(left).max() <= CLOSE or since >= PATIENCE:
            break
        m = np.zeros((k, k))
        for (i, j), v in zip(pairs, row[k + 1 :], strict=True):
            m[i, j] = m[j, i] = v / total
        whole = m if whole is None else whole
        # the curvature of the documents that aren't at zero is the faster one; where it overshoots, that of all is safe
        steps.append(np.linalg.pinv(m if size <= 1.5 * best else whole, rcond=1e-9) @ left)
        best = min(best, size)
    return steps, left


def mix(docs: DataFrame, labels: DataFrame, scratch: Scratch, targets=None, keep: list[str] | None = None) -> DataFrame:
    """The kept columns (all, if not given), n_tokens, posterior (domains by name), rate and unmet."""
    docs = docs.drop(*MADE)
    keep = keep or docs.columns
    model = train(docs, domain(labels))
    thin = scratch.keep(score(docs, model, [c for c in keep if c != "text"]), "scored")
    steps, left = fit(thin, model[0], targets or TARGETS)
    out = score(docs, model, keep) if "text" in keep else thin
    return out.withColumns({"rate": rate(steps), "unmet": F.lit(float(np.abs(left).max()))})


def mixing_query(docs: DataFrame, labels: DataFrame, scratch: Scratch) -> DataFrame:
    return mix(docs, labels, scratch, keep=["doc_id"])
