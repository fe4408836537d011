"""Id lists and their compaction, as plain values: what a ciphertext's lists hold and how each technique shortens them.

A run is (lo, hi, step, card): the ids lo, lo + step, ... hi, each card times. The relational forms of the same
techniques (signed net rows, islands) are in ``veil.agg``; these here serve row-level results, the wire format, the
measures and the tests.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

from veil import intcodec

Run = tuple[int, int, int, int]


@dataclass(frozen=True)
class Features:
    """Switches of an ablation. Cancelling, grouping and telescoping are part of the schemes and stay on unless told otherwise."""

    rewrite: bool = True
    pipeline: bool = True
    pfor: bool = True
    fold: bool = True
    group: bool = True
    cancel: bool = True


def net(pos: list[int], neg: list[int]) -> Counter:
    """Signed cardinalities."""
    out = Counter(pos)
    out.subtract(neg)
    return out


def cancel(pos: list[int], neg: list[int]) -> tuple[list[int], list[int]]:
    """Ids on both sides go, once for each time."""
    n = net(pos, neg)
    return sorted(i for i, c in n.items() for _ in range(c)), sorted(i for i, c in n.items() for _ in range(-c))


def group(ids: list[int]) -> list[tuple[int, int]]:
    """(id, cardinality), ascending."""
    return sorted(Counter(ids).items())


def fold(ids: list[int] | list[tuple[int, int]], max_step: int | None = 1) -> list[Run]:
    """Ids, or (id, cardinality) pairs, to runs of one cardinality. max_step None: any step, greedily from the left."""
    pairs = group(ids) if ids and not isinstance(ids[0], tuple) else sorted(ids)
    runs: list[Run] = []
    k = 0
    while k < len(pairs):
        lo, card = pairs[k]
        end, step = k, 1
        if k + 1 < len(pairs) and pairs[k + 1][1] == card:
            gap = pairs[k + 1][0] - lo
            # a step beyond one pays only from three ids on
            worth = gap == 1 or (k + 2 < len(pairs) and pairs[k + 2] == (lo + 2 * gap, card))
            if worth and (max_step is None or gap <= max_step):
                step = gap
                while end + 1 < len(pairs) and pairs[end + 1] == (pairs[end][0] + step, card):
                    end += 1
        runs.append((lo, pairs[end][0], step, card))
        k = end + 1
    return runs


def unfold(runs: list[Run]) -> list[int]:
    return sorted(i for lo, hi, step, card in runs for i in range(lo, hi + 1, step) for _ in range(card))


def lists(signed: Counter | dict, features: Features = Features(), max_step: int | None = None) -> tuple[list[Run], list[Run]]:
    """Both lists of a ciphertext from its net cardinalities."""
    sides = ([(i, c) for i, c in signed.items() if c > 0], [(i, -c) for i, c in signed.items() if c < 0])
    if not features.group:
        sides = tuple([(i, 1) for i, c in side for _ in range(c)] for side in sides)
    if not features.fold:
        return tuple([(i, i, 1, c) for i, c in sorted(side)] for side in sides)
    return tuple(fold(sorted(side), max_step) for side in sides)


def size(value_bytes: int, signed: Counter | dict, features: Features = Features()) -> int:
    """Bytes of a serialised ciphertext."""
    total = value_bytes
    for runs in lists(signed, features):
        total += len(intcodec.encode_runs(runs, "pfor" if features.pfor else "plain"))
    return total


def is_compact(before: int, after: int) -> bool:
    """Whether an operation kept the number of runs."""
    return after <= before
