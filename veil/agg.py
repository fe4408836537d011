"""Encrypted aggregates: values in codegen, ids folded inside each task before anything is shuffled.

A sum of weighted telescoped ciphertexts by group is two things. The values: a sum modulo 2**64, native, partial and final.
The ids: row r brings +w at id r and -w at id r + 1; within a task NumPy nets them, so consecutive rows of a group leave two
edges, and the edges of all tasks are netted by one native aggregate on (group, id). What is shuffled are edges of runs,
not rows; a group that holds everything is spread by its ids; and the fold being a sum, any order and retry gives one answer.

The product aggregate multiplies residues in each task and then by group; ids are those of the sum with weight one.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from veil import intcodec
from veil.arith import np_product
from veil.compact import Features, fold

#: rows that a task gathers before it folds (operation pipelining); without pipelining
BATCH, UNPIPELINED = 65_536, 64


def _codes(table: pa.Table, keys: list[str]) -> tuple[np.ndarray, int]:
    """A number for each distinct tuple of keys (nulls are a value)."""
    code, n = np.zeros(table.num_rows, np.int64), 1
    for k in keys:
        column = table.column(k).combine_chunks()
        own = pc.fill_null(column.dictionary_encode(null_encoding="encode").indices, -1).to_numpy(zero_copy_only=False).astype(np.int64) + 1
        code = code * (own.max(initial=0) + 1) + own
        _, code = np.unique(code, return_inverse=True)
        n = code.max(initial=0) + 1
    return code, n


def _net(table: pa.Table, keys: list[str], rid: str, weights: list[str]) -> pa.Table:
    """Edges (keys, id, one net cardinality for each weight) of a batch; what cancels is gone."""
    code, _ = _codes(table, keys)
    r = table.column(rid).to_numpy().astype(np.int64)
    w = np.stack([pc.fill_null(table.column(c), 0).to_numpy(zero_copy_only=False).astype(np.int64) for c in weights], axis=1) if weights else np.ones((len(r), 1), np.int64)
    ids, group = np.concatenate([r, r + 1]), np.concatenate([code, code])
    card, row = np.concatenate([w, -w]), np.concatenate([np.arange(len(r))] * 2)
    order = np.lexsort((ids, group))
    ids, group, card, row = ids[order], group[order], card[order], row[order]
    first = np.flatnonzero(np.r_[True, (ids[1:] != ids[:-1]) | (group[1:] != group[:-1])]) if len(ids) else np.empty(0, int)
    total = np.add.reduceat(card, first, axis=0) if len(first) else card
    live = total.any(axis=1)
    first, total = first[live], total[live]
    out = [table.column(k).combine_chunks().take(pa.array(row[first])) for k in keys]
    out += [pa.array(ids[first])] + [pa.array(np.ascontiguousarray(total[:, j])) for j in range(total.shape[1])]
    return pa.Table.from_arrays(out, [*keys, "id", *(weights or ["card"])])


def edges(df: DataFrame, keys: list[str], rid: str, weights: dict[str, Column], features: Features) -> DataFrame:
    """(keys, id, a net cardinality for each weight) over the rows of df. Cancelled and grouped."""
    names = list(weights)
    d = df.select(*keys, F.col(rid).alias("id"), *(w.cast("bigint").alias(n) for n, w in weights.items())).where(F.col("id").isNotNull())
    if features.fold:
        size = BATCH if features.pipeline else UNPIPELINED

        def run(batches):
            held, n = [], 0
            for b in batches:
                pieces = [b] if features.pipeline else [b.slice(i, size) for i in range(0, b.num_rows, size)]
                for p in pieces:
                    held.append(p)
                    n += p.num_rows
                    if n >= size:
                        yield from _net(pa.Table.from_batches(held), keys, "id", names).to_batches()
                        held, n = [], 0
            if held:
                yield from _net(pa.Table.from_batches(held), keys, "id", names).to_batches()

        d = d.mapInArrow(run, d.schema)
    else:  # every row's ids are shuffled
        off = F.struct((F.col("id") + 1).alias("id"), *((-F.col(n)).alias(n) for n in names))
        on = F.struct("id", *names)
        d = d.select(*keys, F.explode(F.array(on, off)).alias("e")).select(*keys, "e.*")
    net = d.groupBy(*keys, "id").agg(*(F.sum(n).alias(n) for n in names))
    alive = F.lit(False)
    for n in names:
        alive = alive | (F.col(n) != 0)
    return net.where(alive)


def folded(combine, most: int = 1 << 18):
    """For mapInArrow: a task's rows combined into one row a group, so that a group's final step has a row for each task at most.

    A task with more than ``most`` groups hands what it has on, and starts anew.
    """

    def run(batches):
        held = None
        for b in batches:
            if b.num_rows:
                t = pa.Table.from_batches([b])
                held = combine(t if held is None else pa.concat_tables([held, t]))
                if held.num_rows > most:
                    yield from held.to_batches()
                    held = None
        if held is not None:
            yield from held.to_batches()

    return run


def product_values(df: DataFrame, keys: list[str], columns: list[str]) -> DataFrame:
    """(keys, columns): products modulo P; null for groups without a value."""
    d = df.select(*keys, *columns)
    schema = d.schema

    def multiply(table: pa.Table) -> pa.Table:
        code, n = _codes(table, keys)
        _, first = np.unique(code, return_index=True)
        out = [table.column(k).combine_chunks().take(pa.array(first)) for k in keys]
        order = np.argsort(code, kind="stable")
        cuts = np.flatnonzero(np.diff(code[order])) + 1
        for c in columns:
            column = table.column(c).combine_chunks()
            valid = column.is_valid().to_numpy(zero_copy_only=False)
            values = pc.fill_null(column, 1).to_numpy()
            parts = np.split(order, cuts) if len(order) else []
            out.append(pa.array([np_product(values[p[valid[p]]]) if valid[p].any() else None for p in parts], pa.int64()))
        return pa.Table.from_arrays(out, [*keys, *columns])

    part = d.mapInArrow(folded(multiply), schema)
    if keys:
        return part.groupBy(*keys).applyInArrow(multiply, schema)
    part = part.withColumn("veil_all", F.lit(1))
    return part.groupBy("veil_all").applyInArrow(lambda t: multiply(t.drop_columns(["veil_all"])), schema)


def islands(df: DataFrame, keys: list[str], rid: str) -> DataFrame:
    """(keys, lo, hi): the runs of consecutive ids, from the net edges: each start is +1, each end -1 at the id after it."""
    net = edges(df.select(*keys, rid).distinct(), keys, rid, {"card": F.lit(1)}, Features())
    rank = lambda sign: net.where(F.col("card") == sign).select(*keys, "id", F.row_number().over(_order(keys)).alias("k"))
    starts, ends = rank(1).withColumnRenamed("id", "lo"), rank(-1).select(*keys, (F.col("id") - 1).alias("hi"), "k")
    return starts.join(ends, [*keys, "k"]).select(*keys, "lo", "hi")


def _order(keys: list[str]):
    from pyspark.sql.window import Window

    return Window.partitionBy(*keys).orderBy("id")


def bitmap_edges(df: DataFrame, keys: list[str], rid: str) -> DataFrame:
    """(keys, bucket, bits): ids of weight one as bitmaps of 32,768; all native, bounded state, for dense scattered ids."""
    d = df.select(*keys, F.bitmap_bucket_number(F.col(rid) + 1).alias("bucket"), F.bitmap_bit_position(F.col(rid) + 1).alias("at"))
    return d.groupBy(*keys, "bucket").agg(F.bitmap_construct_agg("at").alias("bits"))


def packed(net: DataFrame, keys: list[str], card: str, features: Features) -> DataFrame:
    """Net rows to the wire: (keys, part, blob) with runs coded as the features say, a blob for each task's share of a group."""
    d = net.select(*keys, "id", F.col(card).alias("card")).repartition(*keys, F.floor(F.col("id") / (1 << 20))).sortWithinPartitions(*keys, "id")

    def run(batches):
        for b in batches:
            table = pa.Table.from_batches([b])
            code, _ = _codes(table, keys)
            ids, cards = table.column("id").to_numpy(), table.column("card").to_numpy()
            rows: list[tuple[int, int, bytes]] = []
            for g in np.unique(code):
                for sign in (1, -1):
                    own = np.flatnonzero((code == g) & (cards * sign > 0))
                    if len(own):
                        pairs = list(zip(ids[own].tolist(), np.abs(cards[own]).tolist(), strict=True))
                        runs = fold(pairs, None) if features.fold else [(i, i, 1, c) for i, c in pairs]
                        rows.append((int(own[0]), sign, intcodec.encode_runs(runs, "pfor" if features.pfor else "plain")))
            out = [table.column(k).combine_chunks().take(pa.array([r[0] for r in rows], pa.int64())) for k in keys]
            out += [pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2] for r in rows], pa.binary())]
            yield from pa.Table.from_arrays(out, [*keys, "sign", "blob"]).to_batches()

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in net.select(*keys).schema.fields)
    return d.mapInArrow(run, f"{kinds + ', ' if kinds else ''}sign int, blob binary")


