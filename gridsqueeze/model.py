"""Grids, plans and schemas."""

from __future__ import annotations

import json
from collections.abc import Iterable
from dataclasses import asdict, dataclass, field, replace

CELL = "field_id string, i0 int, i1 int, i2 int, i3 int, value double, mask int"
TILE = "field_id string, tile int, shape array<int>, vals array<float>, valid array<boolean>"
BLOCK = (
    "field_id string, tile int, codec string, plan string, shape array<int>, eb double, n_cells long, n_valid long, "
    "vmin double, vmax double, n_escape long, bytes_payload long, bytes_mask long, payload binary, mask binary, crc long"
)
QUALITY = (
    "field_id string, codec string, eb double, n long, bytes_in long, bytes_out long, ratio double, bit_rate double, "
    "rmse double, psnr double, max_abs_err double, within_bound boolean, secs double"
)
AXES = ("i0", "i1", "i2", "i3")


@dataclass(frozen=True)
class GridSpec:
    """Names, roles and lengths of a grid's axes, in storage order (slowest first)."""

    names: tuple[str, ...]
    shape: tuple[int, ...]
    roles: tuple[str, ...] = ()

    @property
    def n(self) -> int:
        return len(self.shape)

    @property
    def time_axis(self) -> int | None:
        """The axis that is time by role, or by name where no roles are given."""
        for i in range(self.n):
            if (self.roles and self.roles[i] == "time") or (not self.roles and is_time_name(self.names[i])):
                return i
        return None

    @property
    def horizontal(self) -> tuple[int, ...]:
        """The axes that make a position: lat and lon by role, else all but time and height, else all but the last."""
        if self.roles:
            return tuple(i for i, r in enumerate(self.roles) if r in ("lat", "lon")) or tuple(range(self.n - 1))
        return tuple(i for i in range(self.n) if i != self.time_axis)


def is_time_name(name: str) -> bool:
    """Whether an axis name means time."""
    low = name.lower()
    return low in ("t", "time") or any(w in low for w in ("time", "month", "hour", "quarter", "day", "year"))


@dataclass(frozen=True)
class Plan:
    """A compression pipeline. perm and fuse are the axis order and the sizes of fused groups of it."""

    perm: tuple[int, ...]
    fuse: tuple[int, ...]
    fitting: str = "cubic"
    period: int = 0
    classify: bool = False
    use_mask: bool = True
    lam: float = 0.4
    j: int = 1
    k: int = 1
    template: Plan | None = field(default=None)

    @classmethod
    def natural(cls, n: int, **kw) -> Plan:
        return cls(tuple(range(n)), (1,) * n, **kw)

    def with_(self, **kw) -> Plan:
        return replace(self, **kw)

    @property
    def sequence(self) -> str:
        """Axis order as a label, such as 201."""
        return "".join(map(str, self.perm))

    @property
    def fusion(self) -> str:
        """Fused groups as a label, such as 1&2; "none" without any."""
        out, at = [], 0
        for size in self.fuse:
            if size > 1:
                out.append("&".join(str(at + i) for i in range(size)))
            at += size
        return "+".join(out) or "none"

    def label(self) -> str:
        return f"{self.sequence}/{self.fusion}/{self.fitting}/p{self.period}/{'class' if self.classify else 'plain'}"

    def to_json(self) -> str:
        return json.dumps(asdict(self), sort_keys=True)

    @classmethod
    def from_json(cls, text: str) -> Plan:
        d = json.loads(text)
        return cls._of(d)

    @classmethod
    def _of(cls, d: dict) -> Plan:
        d = dict(d)
        d["perm"], d["fuse"] = tuple(d["perm"]), tuple(d["fuse"])
        d["template"] = cls._of(d["template"]) if d.get("template") else None
        return cls(**d)


def parse_fusion(label: str, n: int) -> tuple[int, ...]:
    """Group sizes of a fusion label over n axes."""
    joined = {int(a) for part in label.split("+") if "&" in part for a in part.split("&")[1:]}
    sizes: list[int] = []
    for i in range(n):
        if i in joined:
            sizes[-1] += 1
        else:
            sizes.append(1)
    return tuple(sizes)


def compositions(n: int) -> Iterable[tuple[int, ...]]:
    """All ways to cut n axes into adjacent groups: 2 ** (n - 1)."""
    for bits in range(1 << (n - 1)):
        sizes = [1]
        for i in range(n - 1):
            if bits >> i & 1:
                sizes[-1] += 1
            else:
                sizes.append(1)
        yield tuple(sizes)
