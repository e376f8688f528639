"""The fixtures in DuckDB SQL, for the oracles."""

from __future__ import annotations


def r6(e: str) -> str:
    return f"floor(({e})*1e6+0.5)/1e6"


_MONTH = "((year(l_shipdate)-1995)*12+month(l_shipdate)-1)"
_QUARTER = "((year(l_shipdate)-1995)*4+quarter(l_shipdate)-1)"
_LOCS = "lineitem JOIN orders ON l_orderkey=o_orderkey JOIN customer ON o_custkey=c_custkey JOIN supplier ON l_suppkey=s_suppkey"
_SUMS = "count(*) AS n, CAST(sum(CAST(round(l_extendedprice*100) AS BIGINT)) AS BIGINT) AS cents, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS units"
_A, _B, _Q = "CAST(round(100*l_discount) AS INT)", "CAST(round(100*l_tax) AS INT)", "(CAST(l_quantity AS INT)-1)"
_NET = "CAST(sum(CAST(l_quantity AS BIGINT)*(100-CAST(round(100*l_discount) AS BIGINT))*(100+CAST(round(100*l_tax) AS BIGINT))) AS BIGINT) AS net"


def _dense(groups: list[str], source: str, shape: tuple[int, ...], extra: str = "") -> str:
    keys = ", ".join(f"{g} AS i{k}" for k, g in enumerate(groups))
    axes = " CROSS JOIN ".join(f"(SELECT range AS i{k} FROM range({n})) a{k}" for k, n in enumerate(shape))
    names = [f"i{k}" for k in range(len(shape))]
    return f"SELECT {', '.join('a%d.i%d' % (k, k) for k in range(len(shape)))}{''.join(f', 0 AS i{k}' for k in range(len(shape), 4))}, g.* EXCLUDE ({', '.join(names)}) FROM {axes} LEFT JOIN (SELECT {keys}, {_SUMS}{extra} FROM {source} GROUP BY {', '.join(groups)}) g ON {' AND '.join('a%d.i%d=g.i%d' % (k, k, k) for k in range(len(shape)))}"


_P = "(cents/n/100.0)"
_DEF = {
    "trade_ssh": (_dense(["c_nationkey", "s_nationkey", _MONTH], _LOCS, (25, 25, 72)), "CASE WHEN i0%5=i1%5 OR n IS NULL THEN 0 WHEN abs(i0-i1)=1 THEN -1 ELSE i0%5+1 END", f"10*sin(2*pi()*i2/12+0.2*i0)+3*cos(0.25*i1)+({_P}-53000)/100000"),
    "soil4d": (_dense(["c_nationkey", "s_nationkey", _QUARTER, "(l_linenumber-1)"], _LOCS, (25, 25, 24, 7)), "CASE WHEN n IS NULL OR (i0+i1)%10<7 THEN 0 ELSE 1 END", "5*sin(2*pi()*i2/4+0.1*i0)+0.5*i3+0.2*cos(0.3*i1)+units/n/500"),
    "brand_tsfc": (_dense(["(CAST(regexp_extract(p_brand, '(\\d+)', 1) AS INT)-1)", "(p_size-1)", _MONTH], "lineitem JOIN part ON l_partkey=p_partkey", (25, 50, 72)), "CASE WHEN n IS NULL OR (2*i0+i1)%9=0 THEN 0 ELSE 1 END", f"8*sin(2*pi()*i2/12+0.15*i0)+0.05*i1+({_P}-53000)/200000"),
    "qdt_atm": (_dense([_Q, _A, _B], "lineitem", (50, 11, 9), f", {_NET}"), "CASE WHEN n IS NULL THEN 0 ELSE 1 END", "net/n/10000.0"),
    "qdt_price": (_dense([_Q, _A, _B], "lineitem", (50, 11, 9), f", {_NET}"), "CASE WHEN n IS NULL THEN 0 ELSE 1 END", _P),
    "topo_qdt": (_dense([_A, _B, _Q], "lineitem", (11, 9, 50), f", {_NET}"), "CASE WHEN n IS NULL THEN 0 ELSE 1 END", f"0.02*i2*((i0+i1)%3-1) + CASE WHEN i0%2=1 THEN 0.0137*(((7*i2+3*i0+5*i1)*(i2+13))%11-5) ELSE 0.0011*((7*i2+3*i0+5*i1)%3) END + ({_P}-53000)/53000*0.0003"),
}


def cells(name: str) -> str:
    """A SELECT of the fixture's cells: field_id, i0..i3, value, mask."""
    rows, mask, value = _DEF[name]
    return f"SELECT '{name}' AS field_id, i0, i1, i2, i3, CASE WHEN mask<>0 THEN {r6(value)} END AS value, mask FROM (SELECT *, {mask} AS mask FROM ({rows}))"


WEIGHTS = "VALUES " + ", ".join(
    f"({n}, " + ", ".join(
        "0.0" if not (n >> (3 - i)) & 1 else "*".join(["1.0", *(f"({y}.0/({y}.0-({x}.0)))" for j, y in enumerate((-3, -1, 1, 3)) if j != i and (n >> (3 - j)) & 1)])
        for i, x in enumerate((-3, -1, 1, 3))
    ) + ")"
    for n in range(16)
)
