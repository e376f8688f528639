"""Kernel, entropy coder and codecs: worked examples, exactness, the error bound."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from gridsqueeze.functions import entropy, kernel, tilecodec
from gridsqueeze.model import Plan, compositions, parse_fusion


def test_weights_table():
    t = kernel.WEIGHTS
    assert t[0b1111].tolist() == [-1 / 16, 9 / 16, 9 / 16, -1 / 16]
    assert t[0b0111].tolist() == [0, 3 / 8, 3 / 4, -1 / 8]
    assert t[0b1011].tolist() == [1 / 8, 0, 9 / 8, -1 / 4]
    assert t[0b1101].tolist() == [-1 / 4, 9 / 8, 0, 1 / 8]
    assert t[0b1110].tolist() == [-1 / 8, 3 / 4, 3 / 8, 0]
    assert t.sum(axis=1).tolist() == [0.0] + [1.0] * 15
    for nibble in range(1, 16):
        valid = [i for i in range(4) if nibble >> (3 - i) & 1]
        for power in range(len(valid)):  # exact on polynomials of lower degree than points
            assert abs(sum(t[nibble, i] * kernel.NODES[i] ** power for i in valid) - (power == 0)) < 1e-12


def test_worked_line():
    x = np.array([10, 10.4, 11.1, 12.0, 0, 13.8, 15.1, 15.9], np.float32)
    v = np.array([1, 1, 1, 1, 0, 1, 1, 1], bool)
    c = kernel.encode(x, v, 0.25, (0,), (1,), "cubic")
    assert c.bins.tolist() == [20, 2, 10, 0, 1, 0, 2]
    assert c.recon[v].tolist() == [10, 10.5, 11, 12.25, 14, 15, 16]


def test_axis_share():
    n = np.zeros(3)
    for s, axis in kernel.passes((16, 16, 16)):
        n[axis] += np.empty((16, 16, 16))[kernel.targets((16, 16, 16), s, axis)].size
    assert n.sum() + 1 == 16**3
    assert (n / n.sum()).round(6).tolist() == [round(2**i / 7, 6) for i in range(3)]


def test_labels():
    assert parse_fusion("0&1", 3) == (2, 1) and parse_fusion("none", 3) == (1, 1, 1) and parse_fusion("0&1&2", 3) == (3,)
    assert len(list(compositions(4))) == 8
    p = Plan((0, 2, 1), (2, 1), period=12, classify=True, template=Plan.natural(3))
    assert (p.sequence, p.fusion) == ("021", "0&1") and Plan.from_json(p.to_json()) == p
    a = np.arange(24).reshape(2, 3, 4)
    assert kernel.arranged(a, p.perm, p.fuse).shape == (8, 3)
    assert (kernel.restored(kernel.arranged(a, p.perm, p.fuse), a.shape, p.perm) == a).all()


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(-40000, 40000), max_size=9000).map(lambda x: np.array(x, np.int32)))
def test_pack_round_trip(x):
    assert (entropy.unpack(entropy.pack(x)) == x).all()


def test_pack_long_and_skewed():
    rng = np.random.default_rng(1)
    for x in (rng.geometric(0.3, 50_000).astype(np.int32), np.zeros(10_000, np.int32), rng.integers(-30000, 30000, 20_000).astype(np.int32)):
        assert (entropy.unpack(entropy.pack(x)) == x).all()
        n = np.unique(x, return_counts=True)[1]
        assert entropy.shannon_bits(n) <= entropy.huffman_bits(n) + 1e-6 and (len(n) < 2 or entropy.huffman_bits(n) < entropy.shannon_bits(n) + n.sum())


grids = st.tuples(st.lists(st.integers(1, 9), min_size=1, max_size=4).map(tuple), st.integers(0, 2**31), st.sampled_from([0.0, 1e-6, 0.01, 1.0, 1e6]), st.floats(0, 1))


@settings(max_examples=120, deadline=None)
@given(grids, st.data())
def test_bound_and_round_trip(g, data):
    shape, seed, eb, share = g
    rng = np.random.default_rng(seed)
    x = (rng.standard_normal(shape) * 10.0 ** rng.integers(-3, 5)).astype(np.float32)
    valid = rng.random(shape) < share if share < 0.9 else None
    n = len(shape)
    perm = tuple(rng.permutation(n).tolist())
    fuse = data.draw(st.sampled_from(list(compositions(n))))
    axis = int(rng.integers(0, n))
    plan = Plan(perm, fuse, data.draw(st.sampled_from(["linear", "cubic"])), int(rng.integers(0, 5)), bool(rng.integers(0, 2)), bool(rng.integers(0, 2)), j=int(rng.integers(0, 3)), k=int(rng.integers(0, 3)))
    horizontal = tuple(i for i in range(n) if i != axis)
    e = tilecodec.encode_tile(x, valid, eb, plan, horizontal, axis)
    back = tilecodec.decode_tile(e.payload, shape, valid, eb, plan, horizontal, axis)
    ok = np.ones(shape, bool) if valid is None else valid
    assert (np.abs(back.astype(np.float64) - x)[ok] <= eb).all()
    assert (back[~ok] == np.float32(tilecodec.SENTINEL)).all()
    assert tilecodec.encode_tile(x, valid, eb, plan, horizontal, axis, size_only=True).bits == e.bits


@pytest.mark.parametrize("name", tilecodec.BASELINES)
@settings(max_examples=25, deadline=None)
@given(grids)
def test_baselines_keep_the_bound(name, g):
    shape, seed, eb, share = g
    rng = np.random.default_rng(seed)
    x = np.cumsum(rng.standard_normal(shape), axis=-1).astype(np.float32)
    x[rng.random(shape) < share / 4] = tilecodec.SENTINEL
    data, out = tilecodec.encode_baseline(name, x, eb)
    back = tilecodec.decode_baseline(name, data, shape, eb)
    assert (back == out).all() and (np.abs(back.astype(np.float64) - x.astype(np.float64)) <= eb).all()


def test_classification_helps_where_positions_differ():
    rng = np.random.default_rng(3)
    drift = rng.integers(-1, 2, (20, 20))
    x = (0.02 * np.cumsum(np.ones((20, 20, 64)), axis=2) * drift[:, :, None]).astype(np.float32)
    x += (rng.standard_normal((20, 20, 64)) * np.where(rng.random((20, 20)) < 0.5, 0.2, 0.0005)[:, :, None]).astype(np.float32)
    plain, cls = (tilecodec.encode_tile(x, None, 0.01, Plan.natural(3, fitting="linear", classify=c), (0, 1)).bits for c in (False, True))
    assert cls < plain
