"""Known answers, codecs, compaction and rewriting: no Spark needed."""

import random
from collections import Counter

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from veil import aes, arith, compact, intcodec, maskprod, metrics, rules
from veil.baselines import elgamal, paillier


def test_aes_known_answer():
    key = bytes(range(16))
    block = np.frombuffer(bytes.fromhex("00112233445566778899aabbccddeeff"), np.uint8).reshape(1, 16)
    assert aes.encrypt_blocks(block, key).tobytes().hex() == "69c4e0d86a7b0430d8cdb78070b4c55a"


def test_masks_look_uniform():
    top = (aes.words(np.arange(100_000), bytes(16)) >> np.uint64(60)).astype(int)
    chi = sum((n - 6250) ** 2 / 6250 for n in np.bincount(top, minlength=16))
    assert chi < 45  # 15 degrees of freedom


def test_mersenne_products():
    rng = np.random.default_rng(0)
    a, b = (rng.integers(0, arith.P, 2000).astype(np.uint64) for _ in range(2))
    assert arith.np_mulmod(a, b).tolist() == [int(x) * int(y) % arith.P for x, y in zip(a, b, strict=True)]
    want = 1
    for x in a.tolist():
        want = want * x % arith.P
    assert arith.np_product(a) == want


def test_worked_examples():
    assert compact.cancel([1, 2, 3], [1, 4]) == ([2, 3], [4])
    assert compact.group([7, 7, 7, 9]) == [(7, 3), (9, 1)]
    assert compact.fold([2, 3, 4, 5]) == [(2, 5, 1, 1)]
    assert compact.fold([1, 2, 3, 4, 5, 6]) == [(1, 6, 1, 1)]
    assert compact.fold([10, 13, 16, 19], None) == [(10, 19, 3, 1)]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 300), max_size=120))
def test_fold_unfolds(ids):
    for step in (1, 5, None):
        assert compact.unfold(compact.fold(sorted(ids), step)) == sorted(ids)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 2**63 - 1), max_size=300))
def test_codecs(ids):
    ids = sorted(ids)
    for codec in ("plain", "delta", "vbyte", "pfor"):
        assert intcodec.decode(intcodec.encode(ids, codec), codec) == ids
    small = sorted({i % 5000 for i in ids})
    assert intcodec.decode(intcodec.encode(small, "bitmap"), "bitmap") == small
    runs = compact.fold(ids, None)
    assert intcodec.decode_runs(intcodec.encode_runs(runs)) == runs


def test_compression_pays():
    ids = sorted(random.Random(1).sample(range(10**6), 20_000))
    assert len(intcodec.encode(ids, "pfor")) < len(intcodec.encode(ids, "vbyte")) * 1.05 < len(intcodec.encode(ids, "plain"))


def evaluate(e, env):
    op, *a = e
    if op == "c":
        return env[a[0]]
    if op == "null":
        return 0
    x = evaluate(a[0], env)
    y = evaluate(a[1], env) if isinstance(a[-1], tuple) and len(a) == 2 else a[-1]
    return {"add": lambda: x + y, "addk": lambda: x + y, "scale": lambda: x * y, "neg": lambda: -x, "sub": lambda: x - y}[op]()


atoms = st.sampled_from([("c", "a"), ("c", "b"), ("c", "d")])
trees = st.recursive(atoms, lambda t: st.one_of(st.tuples(st.sampled_from(["add", "sub"]), t, t), st.tuples(st.sampled_from(["addk", "scale"]), t, st.integers(1, 4)), st.tuples(st.just("neg"), t)), max_leaves=8)


@settings(max_examples=80, deadline=None)
@given(trees)
def test_rewriting_keeps_values(e):
    terms, k = rules.linear(e)
    env = {"a": 3, "b": 1000, "d": 1_000_000}
    want = evaluate(e, env)
    assert sum(n * evaluate(a, env) for a, n in terms.items()) + k == want
    new = rules.rewrite(e, rules=("identity", "normalise", "constants", "merge", "reorder"))
    # scaling to nothing drops public constants (the null rule); the affine form above doesn't
    assert rules.linear(new)[0] == terms


def test_rules():
    a, b = ("c", "a"), ("c", "b")
    assert rules.rewrite(("add", a, a)) == ("scale", a, 2)
    assert rules.rewrite(("mul", a, ("pow", a, 2))) == ("pow", a, 3)
    assert rules.rewrite(("scale", a, 0)) == ("null",)
    assert rules.rewrite(("sub", a, a)) == ("null",)
    assert rules.rewrite(("add", ("scale", a, 3), ("scale", b, 3))) == ("scale", ("add", a, b), 3)
    assert rules.rewrite(("addk", ("null",), 5)) == ("null",)
    assert rules.linear(("addk", ("sub", a, a), 5)) == (Counter(), 5)
    assert rules.scale_scheme(("times", 2, ("+", a, b))) == "sum"
    assert rules.scale_scheme(("times", 2, ("*", a, b))) == "prod"
    assert rules.scale_scheme(("times", 2, a)) == "prod"


def test_rational():
    p = arith.P
    assert maskprod.rational(3 * pow(7, -1, p) % p, 1000) == (3, 7)
    assert maskprod.rational(-3 * pow(7, -1, p) % p, 1000) == (-3, 7)


def test_paillier_and_packed():
    k = paillier.generate(256)
    pub = k.public
    a, b = pub.enc(41), pub.enc(-7)
    assert k.dec(pub.add(a, b)) == 34 and k.dec(pub.add_plain(a, 5)) == 46 and k.dec(pub.scale(b, -3)) == 21 and k.dec(pub.neg(a)) == -41 and k.dec(pub.sub(a, b)) == 48
    packed = paillier.Packed(k, slots=2)
    assert packed.dec(packed.add(packed.enc([5, -6]), packed.enc([1, 2])), 2, 2) == [6, -4]
    for f in (packed.scale, packed.sub):
        with pytest.raises(NotImplementedError):
            f(1, 2)


def test_elgamal():
    k = elgamal.generate(128)
    a, b = k.enc(12), k.enc(3)
    assert k.dec(k.mul(a, b)) == 36 and k.dec(k.mul_plain(a, 5)) == 60 and k.dec(k.power(b, 3)) == 27 and k.dec(k.div(a, b)) == 4
    with pytest.raises(ValueError):
        k.enc(0)


def test_sizes_under_sampling():
    got = metrics.size_vs_rate(20_000, (5, 50, 95, 100))
    sizes = [s for _, _, s, _ in got]
    assert max(sizes) == sizes[1] and sizes[3] <= 50
    for rate, islands, _, _ in got:
        assert abs(islands - metrics.expected_islands(20_000, rate / 100)) <= 0.1 * islands + 2
    assert all(r[4] for r in metrics.compactness())
