"""Closed-loop interpolation of one tile in numpy: the only inner loop outside Spark's own operators.

A tile is permuted and fused as views. Its origin is predicted as zero; then strides halve,
and for every stride each axis in turn predicts the cells half-way between known ones from
up to four known neighbours on the axis, with weights that depend on which of them are valid.
All cells of a pass are independent, so a pass is a few array operations.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np

#: Largest quantisation bin; values beyond are stored as literals.
RADIUS = 32768
#: The symbol of a literal.
ESCAPE = RADIUS + 1
NODES = (-3.0, -1.0, 1.0, 3.0)


def lagrange_weights(valid: tuple[int, int, int, int]) -> list[float]:
    """Weights at 0 of the polynomial through the valid nodes; all zero without any."""
    out = []
    for i, x in enumerate(NODES):
        w = float(valid[i])
        for j, y in enumerate(NODES):
            if i != j and valid[j]:
                w *= y / (y - x)
        out.append(w)
    return out


#: Weights by validity nibble v0 v1 v2 v3 (v0 the high bit).
WEIGHTS = np.array([lagrange_weights(((n >> 3) & 1, (n >> 2) & 1, (n >> 1) & 1, n & 1)) for n in range(16)])


def passes(shape: tuple[int, ...]) -> Iterator[tuple[int, int]]:
    """(stride, axis) in the order of the traversal."""
    top = max(shape)
    s = 1
    while s < top:
        s *= 2
    s //= 2
    while s >= 1:
        for axis in range(len(shape)):
            if s < shape[axis]:
                yield s, axis
        s //= 2


def targets(shape: tuple[int, ...], s: int, axis: int) -> tuple[slice, ...]:
    """The cells that a pass predicts."""
    return tuple(slice(s, None, 2 * s) if j == axis else slice(0, None, s if j < axis else 2 * s) for j in range(len(shape)))


def knowns(shape: tuple[int, ...], s: int, axis: int) -> tuple[slice, ...]:
    """The known cells on the lines of a pass."""
    return tuple(slice(0, None, 2 * s) if j == axis else slice(0, None, s if j < axis else 2 * s) for j in range(len(shape)))


def _neighbours(known: np.ndarray, axis: int, m: int, fill) -> list[np.ndarray]:
    """The four arrays of neighbours of m targets; outside the grid is fill."""
    k = np.moveaxis(known, axis, -1)
    pad = np.full((*k.shape[:-1], 1), fill, k.dtype)
    wide = np.concatenate([pad, k, pad, pad], axis=-1)
    return [np.moveaxis(wide[..., i : i + m], -1, axis) for i in range(4)]


def predict(known: np.ndarray, valid: np.ndarray | None, axis: int, m: int, fitting: str) -> np.ndarray:
    """Predictions of a pass. valid None: every known cell is."""
    d = _neighbours(known, axis, m, 0.0)
    v = _neighbours(np.ones(known.shape, np.uint8) if valid is None else valid.astype(np.uint8), axis, m, 0)
    nibble = (v[1] << 2) | (v[2] << 1)
    if fitting == "cubic":
        nibble |= (v[0] << 3) | v[3]
        return sum(WEIGHTS[:, i][nibble] * d[i] for i in range(4))
    return WEIGHTS[:, 1][nibble] * d[1] + WEIGHTS[:, 2][nibble] * d[2]


def arranged(a: np.ndarray, perm: tuple[int, ...], fuse: tuple[int, ...]) -> np.ndarray:
    """a with its axes permuted and adjacent ones fused."""
    b = a.transpose(perm)
    shape, at = [], 0
    for size in fuse:
        shape.append(int(np.prod(b.shape[at : at + size])))
        at += size
    return np.ascontiguousarray(b).reshape(shape)


def restored(b: np.ndarray, shape: tuple[int, ...], perm: tuple[int, ...]) -> np.ndarray:
    """The inverse of arranged."""
    return b.reshape([shape[p] for p in perm]).transpose(np.argsort(perm))


@dataclass
class Coded:
    bins: np.ndarray  # int32 in traversal order, valid cells only
    literals: np.ndarray  # float32
    pos: np.ndarray | None  # horizontal position of each bin
    recon: np.ndarray  # float32, in the shape of the input
    fits: list[int]  # 1 cubic, 0 linear: per pass, where the pass chose


def level_bound(eb: float, s: int, alpha: float, beta: float) -> float:
    """The bound at stride s: tighter where many other cells depend on it (alpha > 1), never below eb / beta."""
    return eb / min(alpha ** int(np.log2(s)), beta) if alpha > 1 else eb


def _quantise(x: np.ndarray, p: np.ndarray, eb: float, bound: float) -> tuple[np.ndarray, np.ndarray]:
    """(bins with ESCAPE where none will do, decoded values)."""
    if eb <= 0:
        return np.full(x.shape, ESCAPE, np.int32), x.astype(np.float64)
    q = np.floor((x - p) / (2 * eb) + 0.5)
    with np.errstate(over="ignore", invalid="ignore"):
        r = (p + 2 * eb * q).astype(np.float32).astype(np.float64)
    bad = ~(np.abs(q) <= RADIUS) | ~(np.abs(r - x) <= bound)
    q[bad] = ESCAPE
    return q.astype(np.int32), np.where(bad, x, r)


def encode(x: np.ndarray, valid: np.ndarray | None, eb: float, perm: tuple[int, ...], fuse: tuple[int, ...], fitting: str = "cubic", pos: np.ndarray | None = None, alpha: float = 1.0, beta: float = 1.0) -> Coded:
    """Bins of a float32 tile. fitting "dynamic" picks linear or cubic per pass by total error."""
    shape = x.shape
    a = arranged(x.astype(np.float32).astype(np.float64), perm, fuse)
    v = None if valid is None else arranged(valid, perm, fuse)
    if v is not None:
        a = np.where(v, a, 0.0)
    place = None if pos is None else arranged(pos, perm, fuse)
    r = np.zeros_like(a)
    bins, where, literals, fits = [], [], [], []

    def settle(cells: tuple, p: np.ndarray, bound: float) -> None:
        ok = None if v is None else v[cells]
        q, back = _quantise(a[cells], p, min(bound, eb), eb)
        if ok is not None:
            back = np.where(ok, back, 0.0)
        r[cells] = back
        own = a[cells]
        flat = q.ravel() if ok is None else q[ok]
        bins.append(flat)
        literals.append((own.ravel() if ok is None else own[ok])[flat == ESCAPE])
        if place is not None:
            where.append(place[cells].ravel() if ok is None else place[cells][ok])

    settle((slice(0, 1),) * a.ndim, np.zeros((1,) * a.ndim), level_bound(eb, max(1, max(a.shape)), alpha, beta))
    for s, axis in passes(a.shape):
        t, k = targets(a.shape, s, axis), knowns(a.shape, s, axis)
        m = a[t].shape[axis]
        vk = None if v is None else v[k]
        if fitting == "dynamic":
            both = [predict(r[k], vk, axis, m, f) for f in ("linear", "cubic")]
            err = [float(np.abs(np.where(True if v is None else v[t], a[t] - p, 0)).sum()) for p in both]
            fits.append(int(err[1] <= err[0]))
            p = both[fits[-1]]
        else:
            p = predict(r[k], vk, axis, m, fitting)
        settle(t, p, level_bound(eb, s, alpha, beta))
    cat = lambda parts, kind: np.concatenate(parts).astype(kind) if parts else np.zeros(0, kind)
    return Coded(cat(bins, np.int32), cat(literals, np.float32), cat(where, np.int64) if place is not None else None, restored(r, shape, perm).astype(np.float32), fits)


def decode(next_bins: Callable[[int, np.ndarray | None], np.ndarray], literals: np.ndarray, shape: tuple[int, ...], valid: np.ndarray | None, eb: float, perm: tuple[int, ...], fuse: tuple[int, ...], fitting: str = "cubic", pos: np.ndarray | None = None, alpha: float = 1.0, beta: float = 1.0, fits: list[int] | None = None) -> np.ndarray:
    """The decoded tile, zero at masked cells. next_bins(n, positions) hands out the next n bins."""
    v = None if valid is None else arranged(valid, perm, fuse)
    place = None if pos is None else arranged(pos, perm, fuse)
    r = np.zeros(arranged(np.empty(shape, np.bool_), perm, fuse).shape)
    used, turn = 0, iter(fits or [])

    def settle(cells: tuple, p: np.ndarray, bound: float) -> None:
        nonlocal used
        ok = np.ones(p.shape, bool) if v is None else v[cells]
        q = next_bins(int(ok.sum()), None if place is None else place[cells][ok])
        with np.errstate(over="ignore", invalid="ignore"):
            got = (p[ok] + 2 * min(bound, eb) * q).astype(np.float32).astype(np.float64)
        esc = q == ESCAPE
        n = int(esc.sum())
        got[esc] = literals[used : used + n]
        used += n
        out = np.zeros(p.shape)
        out[ok] = got
        r[cells] = out

    settle((slice(0, 1),) * r.ndim, np.zeros((1,) * r.ndim), level_bound(eb, max(1, max(r.shape)), alpha, beta))
    for s, axis in passes(r.shape):
        t, k = targets(r.shape, s, axis), knowns(r.shape, s, axis)
        how = ("linear", "cubic")[next(turn)] if fitting == "dynamic" else fitting
        settle(t, predict(r[k], None if v is None else v[k], axis, r[t].shape[axis], how), level_bound(eb, s, alpha, beta))
    return restored(r, shape, perm).astype(np.float32)
