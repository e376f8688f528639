"""A tile to bytes and back: template and residual, classified bins, entropy coding, baselines."""

from __future__ import annotations

import json
import struct
import zlib
from dataclasses import dataclass

import numpy as np

from gridsqueeze.functions import entropy, kernel
from gridsqueeze.functions.kernel import ESCAPE
from gridsqueeze.model import Plan

SENTINEL = float(2.0**122)
Marks = tuple[np.ndarray, np.ndarray]  # shift and dispersion class by position


@dataclass
class Encoded:
    payload: bytes
    bits: int  # of all parts before the byte-wise post-pass, tables and marks included
    n_escape: int
    recon: np.ndarray
    marks: Marks | None = None  # of the data or residual, where positions have classes


@dataclass(frozen=True)
class ClassMap:
    """Marks of every horizontal position of a grid, kept once for all the tiles and fields that are coded with them."""

    shape: tuple[int, ...]  # of the horizontal axes
    shift: np.ndarray
    disp: np.ndarray

    def at(self, origin: tuple[int, ...], extent: tuple[int, ...], horizontal: tuple[int, ...]) -> Marks:
        """The marks of one tile's positions."""
        cut = tuple(slice(origin[a], origin[a] + extent[a]) for a in horizontal)
        return self.shift.reshape(self.shape)[cut].ravel(), self.disp.reshape(self.shape)[cut].ravel()


def position_ids(shape: tuple[int, ...], horizontal: tuple[int, ...]) -> np.ndarray:
    """For every cell the number of its horizontal position."""
    ids = np.zeros(shape, np.int64)
    for a in horizontal:
        ids = ids * shape[a] + np.arange(shape[a]).reshape([-1 if i == a else 1 for i in range(len(shape))])
    return ids


def modes(pos: np.ndarray, bins: np.ndarray, n_pos: int) -> tuple[np.ndarray, np.ndarray]:
    """(most frequent bin, its share) of each position. Ties: the smaller magnitude, then the smaller bin. Literals don't count."""
    ok = bins != ESCAPE
    span = 2 * ESCAPE + 2
    code, n = np.unique(pos[ok] * span + (bins[ok].astype(np.int64) + ESCAPE), return_counts=True)
    p, b = code // span, code % span - ESCAPE
    order = np.lexsort((b, np.abs(b), -n, p))
    first = order[np.unique(p[order], return_index=True)[1]] if len(order) else order
    mode, share = np.zeros(n_pos, np.int64), np.zeros(n_pos)
    total = np.bincount(pos, minlength=n_pos)
    mode[p[first]] = b[first]
    share[p[first]] = n[first] / np.maximum(1, total[p[first]])
    return mode, share


def classes(pos: np.ndarray, bins: np.ndarray, n_pos: int, lam: float, j: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(shift, dispersion class) of each position: class i holds modal shares above lam / 2**i, the last one the rest."""
    mode, share = modes(pos, bins, n_pos)
    shift = np.where(np.abs(mode) <= j, mode, 0)
    disp = np.full(n_pos, k, np.int64)
    for i in range(k - 1, -1, -1):
        disp[share > lam / 2**i] = i
    return shift, disp


def marking_bits(n_pos: int, j: int, k: int) -> float:
    return n_pos * float(np.log2((2 * j + 1) * (k + 1)))


def _pack_marks(shift: np.ndarray, disp: np.ndarray, j: int, k: int) -> bytes:
    """Positions as digits of base (2j + 1)(k + 1), as many to a byte as fit."""
    base = (2 * j + 1) * (k + 1)
    digit = (shift + j) * (k + 1) + disp
    per = max(1, int(np.floor(np.log(256) / np.log(base)))) if base > 1 else 8
    digit = np.concatenate([digit, np.zeros(-len(digit) % per, np.int64)]).reshape(-1, per)
    return entropy.squeeze((digit * base ** np.arange(per)).sum(axis=1).astype(np.uint16 if base > 256 else np.uint8).tobytes())


def _unpack_marks(data: bytes, n: int, j: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    base = (2 * j + 1) * (k + 1)
    per = max(1, int(np.floor(np.log(256) / np.log(base)))) if base > 1 else 8
    raw = np.frombuffer(entropy.expand(data), np.uint16 if base > 256 else np.uint8).astype(np.int64)
    digit = ((raw[:, None] // base ** np.arange(per)) % base).ravel()[:n]
    return digit // (k + 1) - j, digit % (k + 1)


def _join(parts: list[bytes]) -> bytes:
    return struct.pack("<I", len(parts)) + b"".join(struct.pack("<I", len(p)) for p in parts) + b"".join(parts)


def _split(data: bytes) -> list[bytes]:
    n = struct.unpack_from("<I", data)[0]
    sizes = struct.unpack_from(f"<{n}I", data, 4)
    out, at = [], 4 + 4 * n
    for s in sizes:
        out.append(data[at : at + s])
        at += s
    return out


def encode_part(x: np.ndarray, valid: np.ndarray | None, eb: float, plan: Plan, horizontal: tuple[int, ...], size_only: bool = False, alpha: float = 1.0, beta: float = 1.0, shared: Marks | None = None) -> Encoded:
    """One field part (the data, a template or a residual) under a plan. Shared marks aren't stored with it."""
    pos = position_ids(x.shape, horizontal) if plan.classify else None
    c = kernel.encode(x, valid, eb, plan.perm, plan.fuse, plan.fitting, pos, alpha, beta)
    marks, bits, used = b"", 32 * len(c.literals), None
    groups = [c.bins]
    if plan.classify:
        n_pos = int(np.prod([x.shape[a] for a in horizontal]))
        shift, disp = used = shared or classes(c.pos, c.bins, n_pos, plan.lam, plan.j, plan.k)
        moved = np.where(c.bins == ESCAPE, ESCAPE, c.bins - shift[c.pos]).astype(np.int32)
        cls = disp[c.pos]
        groups = [moved[cls == i] for i in range(plan.k + 1)]
        bits += 0 if shared else int(np.ceil(marking_bits(n_pos, plan.j, plan.k)))
        marks = b"" if size_only or shared else _pack_marks(shift, disp, plan.j, plan.k)
    for g in groups:
        n = np.unique(g, return_counts=True)[1]
        bits += entropy.huffman_bits(n) + 24 * len(n)
    if size_only:
        return Encoded(b"", bits, len(c.literals), c.recon, used)
    head = json.dumps({"alpha": alpha, "beta": beta, "fits": c.fits}).encode()
    return Encoded(_join([head, marks, entropy.squeeze(c.literals.tobytes()), *map(entropy.pack, groups)]), bits, len(c.literals), c.recon, used)


def decode_part(data: bytes, shape: tuple[int, ...], valid: np.ndarray | None, eb: float, plan: Plan, horizontal: tuple[int, ...], shared: Marks | None = None) -> np.ndarray:
    head, marks, literals, *streams = _split(data)
    info = json.loads(head)
    groups = [entropy.unpack(s) for s in streams]
    used = [0] * len(groups)
    pos = None
    if plan.classify:
        pos = position_ids(shape, horizontal)
        if not marks and shared is None:
            raise ValueError("coded with a shared class map, which wasn't given")
        shift, disp = shared if not marks else _unpack_marks(marks, int(np.prod([shape[a] for a in horizontal])), plan.j, plan.k)

    def take(n: int, place: np.ndarray | None) -> np.ndarray:
        if place is None:
            used[0] += n
            return groups[0][used[0] - n : used[0]]
        out = np.zeros(n, np.int32)
        cls = disp[place]
        for i in range(len(groups)):
            at = np.flatnonzero(cls == i)
            out[at] = groups[i][used[i] : used[i] + len(at)]
            used[i] += len(at)
        return np.where(out == ESCAPE, ESCAPE, out + shift[place])

    return kernel.decode(take, np.frombuffer(entropy.expand(literals), np.float32), shape, valid, eb, plan.perm, plan.fuse, plan.fitting, pos, info["alpha"], info["beta"], info["fits"])


def template_of(x: np.ndarray, valid: np.ndarray | None, axis: int, period: int) -> tuple[np.ndarray, np.ndarray]:
    """(mean over periods of valid cells, where there was any) with the axis cut to one period."""
    a = np.moveaxis(x.astype(np.float64), axis, 0)
    v = np.ones(a.shape, bool) if valid is None else np.moveaxis(valid, axis, 0)
    total, n = np.zeros((period, *a.shape[1:])), np.zeros((period, *a.shape[1:]))
    for t in range(len(a)):
        total[t % period] += np.where(v[t], a[t], 0)
        n[t % period] += v[t]
    return np.moveaxis(total / np.maximum(1, n), 0, axis).astype(np.float32), np.moveaxis(n > 0, 0, axis)


def tiled_template(t: np.ndarray, axis: int, length: int) -> np.ndarray:
    return np.take(t, np.arange(length) % t.shape[axis], axis=axis)


def encode_tile(x: np.ndarray, valid: np.ndarray | None, eb: float, plan: Plan, horizontal: tuple[int, ...], time_axis: int | None = None, size_only: bool = False, shared: Marks | None = None) -> Encoded:
    """A whole tile. Without use_mask masked cells are filled with the sentinel and coded as data.

    With a period the template is coded first; the residual is taken from the decoded template,
    and the bound is checked on their float32 sum: cells that miss it are stored as patches.
    Shared marks serve the data or the residual; a template has its own.
    """
    if not plan.use_mask and valid is not None:
        x, valid = np.where(valid, x, np.float32(SENTINEL)), None
    if valid is not None and valid.all():
        valid = None
    if not plan.period or time_axis is None or plan.period >= x.shape[time_axis]:
        e = encode_part(x, valid, eb, plan.with_(period=0, template=None), horizontal, size_only, shared=shared)
        return Encoded(_join([b"plain", e.payload]) if not size_only else b"", e.bits, e.n_escape, e.recon, e.marks)
    t, tv = template_of(x, valid, time_axis, plan.period)
    tv = None if tv.all() else tv
    first = encode_part(t, tv, eb, plan.template or plan.with_(period=0), horizontal, size_only)
    base = tiled_template(first.recon, time_axis, x.shape[time_axis])
    with np.errstate(over="ignore", invalid="ignore"):
        rest = (x.astype(np.float64) - base).astype(np.float32)
    second = encode_part(np.where(True if valid is None else valid, rest, 0).astype(np.float32), valid, eb, plan.with_(period=0, template=None), horizontal, size_only, shared=shared)
    out = (base.astype(np.float64) + second.recon).astype(np.float32)
    with np.errstate(over="ignore", invalid="ignore"):
        miss = ~(np.abs(out.astype(np.float64) - x) <= eb)
    miss &= True if valid is None else valid
    at = np.flatnonzero(miss.ravel())
    out.ravel()[at] = x.ravel()[at]
    patch = entropy.squeeze(at.astype(np.int64).tobytes()) + b"" if size_only else _join([entropy.squeeze(at.astype(np.int64).tobytes()), entropy.squeeze(x.ravel()[at].astype(np.float32).tobytes())])
    payload = b"" if size_only else _join([b"period", first.payload, second.payload, patch])
    return Encoded(payload, first.bits + second.bits + 96 * len(at), first.n_escape + second.n_escape + len(at), out, second.marks)


def decode_tile(data: bytes, shape: tuple[int, ...], valid: np.ndarray | None, eb: float, plan: Plan, horizontal: tuple[int, ...], time_axis: int | None = None, shared: Marks | None = None) -> np.ndarray:
    """The decoded tile; masked cells hold the sentinel."""
    given = valid
    if not plan.use_mask:
        valid = None
    if valid is not None and valid.all():
        valid = None
    kind, *parts = _split(data)
    if kind == b"plain":
        out = decode_part(parts[0], shape, valid, eb, plan.with_(period=0, template=None), horizontal, shared)
    else:
        small = tuple(plan.period if i == time_axis else n for i, n in enumerate(shape))
        tv = None
        if valid is not None:
            tv = template_of(np.zeros(shape, np.float32), valid, time_axis, plan.period)[1]
            tv = None if tv.all() else tv
        t = decode_part(parts[0], small, tv, eb, plan.template or plan.with_(period=0), horizontal)
        rest = decode_part(parts[1], shape, valid, eb, plan.with_(period=0, template=None), horizontal, shared)
        out = (tiled_template(t, time_axis, shape[time_axis]).astype(np.float64) + rest).astype(np.float32)
        at, literal = _split(parts[2])
        out.ravel()[np.frombuffer(entropy.expand(at), np.int64)] = np.frombuffer(entropy.expand(literal), np.float32)
    return out if given is None else np.where(given, out, np.float32(SENTINEL)).astype(np.float32)


# ---- comparison codecs: encode(values, eb) -> bytes, decode(bytes, shape, eb) -> values; none knows the mask ----


def _corrected(x: np.ndarray, approx: np.ndarray, eb: float) -> tuple[np.ndarray, bytes]:
    """approx with the cells outside the bound replaced, and the list of those."""
    with np.errstate(over="ignore", invalid="ignore"):
        at = np.flatnonzero(~(np.abs(approx.astype(np.float64) - x).ravel() <= eb))
    out = approx.astype(np.float32).copy()
    out.ravel()[at] = x.ravel()[at]
    return out, _join([entropy.squeeze(np.diff(at, prepend=0).astype(np.int64).tobytes()), entropy.squeeze(x.ravel()[at].astype(np.float32).tobytes())])


def _apply(approx: np.ndarray, fixes: bytes) -> np.ndarray:
    at, values = _split(fixes)
    out = approx.astype(np.float32).copy()
    out.ravel()[np.cumsum(np.frombuffer(entropy.expand(at), np.int64))] = np.frombuffer(entropy.expand(values), np.float32)
    return out


def _pack_ints(q: np.ndarray) -> bytes:
    """Integers as symbols, those out of range as escapes with literals."""
    big = np.abs(q) > kernel.RADIUS
    return _join([entropy.pack(np.where(big, ESCAPE, q).astype(np.int32).ravel()), entropy.squeeze(q[big].astype(np.int64).tobytes())])


def _unpack_ints(data: bytes, shape: tuple[int, ...]) -> np.ndarray:
    symbols, big = _split(data)
    q = entropy.unpack(symbols).astype(np.int64)
    q[q == ESCAPE] = np.frombuffer(entropy.expand(big), np.int64)
    return q.reshape(shape)


def _clip_int(y: np.ndarray) -> np.ndarray:
    return np.clip(np.nan_to_num(y), -(2.0**60), 2.0**60).astype(np.int64)


def _dct(n: int) -> np.ndarray:
    k, i = np.arange(n)[:, None], np.arange(n)[None, :]
    m = np.cos(np.pi * (2 * i + 1) * k / (2 * n)) * np.sqrt(2 / n)
    m[0] /= np.sqrt(2)
    return m


def _blocked(x: np.ndarray, inverse: bool = False) -> np.ndarray:
    """The orthonormal cosine transform of every block of four along each axis (shorter at the ends)."""
    y = x
    for a in range(x.ndim):
        y = np.moveaxis(y, a, -1).copy()
        n = y.shape[-1]
        whole = n - n % 4
        for lo, hi, size in ((0, whole, 4), (whole, n, n - whole)):
            if hi > lo:
                m = _dct(size)
                y[..., lo:hi] = (y[..., lo:hi].reshape(*y.shape[:-1], -1, size) @ (m if inverse else m.T)).reshape(*y.shape[:-1], hi - lo)
        y = np.moveaxis(y, -1, a)
    return y


def _lift(x: np.ndarray, levels: int) -> np.ndarray:
    """Haar lifting along every axis: averages first, then details, for each level on the averages."""
    y = x.copy()
    size = list(x.shape)
    for _ in range(levels):
        for a in range(x.ndim):
            if size[a] < 2:
                continue
            part = tuple(slice(0, s) for s in size)
            z = np.moveaxis(y[part], a, -1)
            even, odd = z[..., 0::2].copy(), z[..., 1::2].copy()
            d = odd - even[..., : odd.shape[-1]]
            even[..., : odd.shape[-1]] += d / 2
            y[part] = np.moveaxis(np.concatenate([even, d], axis=-1), -1, a)
            size[a] = even.shape[-1]
    return y


def _drop(y: np.ndarray, levels: int) -> np.ndarray:
    sizes = [list(y.shape)]
    steps = []
    for _ in range(levels):
        size = list(sizes[-1])
        for a in range(y.ndim):
            if size[a] >= 2:
                steps.append((a, list(size)))
                size[a] = (size[a] + 1) // 2
        sizes.append(size)
    x = y.copy()
    for a, size in reversed(steps):
        part = tuple(slice(0, s) for s in size)
        z = np.moveaxis(x[part], a, -1)
        half = (z.shape[-1] + 1) // 2
        even, d = z[..., :half].copy(), z[..., half:]
        even[..., : d.shape[-1]] -= d / 2
        out = np.empty_like(z)
        out[..., 0::2] = even
        out[..., 1::2] = d + even[..., : d.shape[-1]]
        x[part] = np.moveaxis(out, -1, a)
    return x


def _corner(q: np.ndarray) -> np.ndarray:
    for a in range(q.ndim):
        q = np.diff(q, axis=a, prepend=0)
    return q


def encode_baseline(name: str, x: np.ndarray, eb: float) -> tuple[bytes, np.ndarray]:
    """(bytes, decoded values) of a comparison codec on a filled grid. The bound holds for each."""
    n, x64 = x.ndim, x.astype(np.float64)
    plan = Plan.natural(n, fitting="cubic")
    step = 2 * eb if eb > 0 else 1.0
    if name == "interp_base":
        tries = {f: encode_part(x, None, eb, plan.with_(fitting=f), tuple(range(max(1, n - 1)))) for f in ("linear", "cubic")}
        best = min(tries, key=lambda f: len(tries[f].payload))
        return tries[best].payload + best[0].upper().encode(), tries[best].recon
    if name == "interp_tuned":
        tries = [(encode_part(x, None, eb, plan.with_(fitting="dynamic"), (0,), alpha=a, beta=b)) for a, b in ((1.0, 1.0), (1.25, 2.0), (1.5, 3.0), (2.0, 4.0))]
        best = min(tries, key=lambda e: len(e.payload))
        return best.payload, best.recon
    if name in ("block_transform", "wavelet"):
        levels = max(1, int(np.log2(max(x.shape)))) if name == "wavelet" else 0
        c = _blocked(x64) if name == "block_transform" else _lift(x64, levels)
        s = step * (0.75 if name == "block_transform" else 0.5)
        q = _clip_int(np.floor(c / s + 0.5))
        back = _blocked(q * s, inverse=True) if name == "block_transform" else _drop(q * s, levels)
        out, fixes = _corrected(x, back.astype(np.float32), eb)
        return _join([_pack_ints(q), fixes]), out
    if name in ("neighbour", "temporal"):
        q = _clip_int(np.floor(x64 / step + 0.5))
        out, fixes = _corrected(x, (q * step).astype(np.float32), eb)
        d = _corner(q) if name == "neighbour" else np.diff(q, axis=0, prepend=0)
        return _join([_pack_ints(d), fixes]), out
    if name == "lossless":
        return entropy.squeeze(np.ascontiguousarray(x.astype(np.float32).ravel().view(np.uint8).reshape(-1, 4).T).tobytes(), 9), x.astype(np.float32)
    if name == "groom":
        bits = x.astype(np.float32).ravel().view(np.uint32)
        with np.errstate(divide="ignore", over="ignore"):
            keep = np.clip(np.ceil(np.log2(np.maximum(np.abs(x64.ravel()), 1e-45) / max(eb, 1e-45))) + 1, 0, 23).astype(np.int64)
        mask = (np.uint32(0xFFFFFFFF) << (23 - keep).astype(np.uint32)).astype(np.uint32)
        cut = (bits & mask).view(np.float32).reshape(x.shape)
        out, fixes = _corrected(x, cut, eb)
        return _join([entropy.squeeze(np.ascontiguousarray(cut.ravel().view(np.uint8).reshape(-1, 4).T).tobytes(), 9), fixes]), out
    if name == "digits":
        unit = 10.0 ** np.floor(np.log10(step)) if eb > 0 else 1e-6
        out, fixes = _corrected(x, (np.floor(x64 / unit + 0.5) * unit).astype(np.float32), eb)
        return _join([entropy.squeeze(np.ascontiguousarray((np.floor(x64 / unit + 0.5) * unit).astype(np.float32).ravel().view(np.uint8).reshape(-1, 4).T).tobytes(), 9), fixes]), out
    if name == "lowrank":
        m = x64.reshape(x.shape[0], -1)
        u, s, vt = np.linalg.svd(np.where(np.abs(m) > 1e30, 0, m), full_matrices=False)
        r = max(1, int((np.cumsum(s**2) < 0.9999 * (s**2).sum()).sum()))
        a, b = (u[:, :r] * s[:r]).astype(np.float32), vt[:r].astype(np.float32)
        base = (a @ b).reshape(x.shape).astype(np.float32)
        with np.errstate(over="ignore"):
            q = _clip_int(np.floor((x64 - base) / step + 0.5))
        out, fixes = _corrected(x, (base.astype(np.float64) + q * step).astype(np.float32), eb)
        return _join([entropy.squeeze(a.tobytes()), entropy.squeeze(b.tobytes()), _pack_ints(q), fixes]), out
    if name == "raw":
        return x.astype(np.float32).tobytes(), x.astype(np.float32)
    raise ValueError(f"no codec is called {name}")


def decode_baseline(name: str, data: bytes, shape: tuple[int, ...], eb: float) -> np.ndarray:
    n = len(shape)
    step = 2 * eb if eb > 0 else 1.0
    planes = lambda z: np.ascontiguousarray(np.frombuffer(z, np.uint8).reshape(4, -1).T).view(np.float32).reshape(shape)
    if name == "interp_base":
        return decode_part(data[:-1], shape, None, eb, Plan.natural(n, fitting="linear" if data[-1:] == b"L" else "cubic"), tuple(range(max(1, n - 1))))
    if name == "interp_tuned":
        return decode_part(data, shape, None, eb, Plan.natural(n, fitting="dynamic"), (0,))
    if name in ("block_transform", "wavelet"):
        ints, fixes = _split(data)
        q = _unpack_ints(ints, shape) * (step * (0.75 if name == "block_transform" else 0.5))
        back = _blocked(q, inverse=True) if name == "block_transform" else _drop(q, max(1, int(np.log2(max(shape)))))
        return _apply(back.astype(np.float32), fixes)
    if name in ("neighbour", "temporal"):
        ints, fixes = _split(data)
        q = _unpack_ints(ints, shape)
        for a in range(n if name == "neighbour" else 1):
            q = np.cumsum(q, axis=a)
        return _apply((q * step).astype(np.float32), fixes)
    if name == "lossless":
        return planes(entropy.expand(data))
    if name in ("groom", "digits"):
        body, fixes = _split(data)
        return _apply(planes(entropy.expand(body)), fixes)
    if name == "lowrank":
        a, b, ints, fixes = _split(data)
        a = np.frombuffer(entropy.expand(a), np.float32).reshape(shape[0], -1)
        b = np.frombuffer(entropy.expand(b), np.float32).reshape(a.shape[1], -1)
        base = (a @ b).reshape(shape).astype(np.float32)
        return _apply((base.astype(np.float64) + _unpack_ints(ints, shape) * step).astype(np.float32), fixes)
    if name == "raw":
        return np.frombuffer(data, np.float32).reshape(shape)
    raise ValueError(f"no codec is called {name}")


BASELINES = ("interp_base", "interp_tuned", "block_transform", "wavelet", "neighbour", "temporal", "lowrank", "lossless", "groom", "digits", "raw")


def checksum(data: bytes) -> int:
    return zlib.crc32(data)
