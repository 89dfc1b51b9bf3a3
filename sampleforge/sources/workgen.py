"""Random workloads by class: selections, groups, or both, with control over how far two halves resemble each other."""

from __future__ import annotations

import random
from dataclasses import dataclass

from sampleforge.plans.workload import Agg, AggQuery, Join, Workload

# Selection columns: low, high, decimals (None: a day after 1995-01-01), table.
SELECTIONS = {
    "l_discount": (0.0, 0.10, 2, "lineitem"),
    "l_tax": (0.0, 0.08, 2, "lineitem"),
    "l_orderkey": (1, 15000, 0, "lineitem"),
    "l_shipdate": (0, 2500, None, "lineitem"),
    "p_retailprice": (900, 2000, 0, "part"),
    "p_size": (1, 50, 0, "part"),
    "p_partkey": (1, 2000, 0, "part"),
    "s_suppkey": (1, 100, 0, "supplier"),
    "s_acctbal": (-999, 9999, 0, "supplier"),
}
GROUPS = ("l_returnflag", "l_linestatus", "l_shipyear")
WIDE_SELECTIONS = ("l_discount", "l_tax", "l_shipdate", "o_totalprice", "c_acctbal")
WIDE_GROUPS = ("l_returnflag", "l_linestatus", "o_orderstatus", "o_orderpriority", "c_mktsegment", "r_name")
WIDE_RANGES = {"o_totalprice": (1000, 400000, 0, "orders"), "c_acctbal": (-999, 9999, 0, "customer")}
JOINS = {"part": Join("part", "l_partkey", "p_partkey"), "supplier": Join("supplier", "l_suppkey", "s_suppkey")}


@dataclass(frozen=True)
class Shape:
    selections: bool = True
    groups: bool = False
    columns: tuple[str, ...] = ("l_discount", "l_tax", "l_shipdate")
    group_columns: tuple[str, ...] = ("l_returnflag", "l_linestatus")
    per_query: int = 2  # selections a query has at most
    snap: int | None = 8  # bounds lie on this many even steps of the range; None: anywhere
    agg: Agg = Agg()
    least_selections: int = 1
    least_groups: int = 1


def _literal(column: str, share: float, bounds: dict[str, tuple[float, float]] | None = None) -> str:
    low, high, digits, _ = (SELECTIONS | WIDE_RANGES)[column]
    low, high = (bounds or {}).get(column, (low, high))
    x = low + (high - low) * share
    if digits is None:
        days = int(x)
        y, m = divmod(days // 30, 12)
        return f"DATE '{1995 + y}-{m + 1:02d}-{days % 28 + 1:02d}'"
    return f"{x:.{digits}f}"


def _selection(rnd: random.Random, column: str, snap: int | None, window: tuple[float, float], bounds=None) -> str:
    lo, hi = sorted((rnd.random(), rnd.random()))
    if snap:
        a = rnd.randrange(snap)
        lo, hi = a / snap, rnd.randrange(a + 1, snap + 1) / snap
    w = window[1] - window[0]
    lo, hi = window[0] + lo * w, window[0] + hi * w
    name = f"cast({column} as date)" if column == "l_shipdate" else column
    return f"{name} BETWEEN {_literal(column, lo, bounds)} AND {_literal(column, hi, bounds)}"


def generate(shape: Shape, q: int, seed: int = 42, overlap: float = 1.0, measures: dict[str, str] | None = None, bounds: dict[str, tuple[float, float]] | None = None) -> Workload:
    """q queries; the first half ranges over one window of every column's range, the second over one that shares `overlap` of it.
    `bounds` replaces the ranges of columns, which otherwise are those of the smallest tables."""
    rnd, out = random.Random(seed), []
    for k in range(q):
        shift = 0.0 if k < q // 2 or overlap >= 1 else (1 - overlap) / (2 - overlap)
        width = 1.0 if overlap >= 1 else 1 / (2 - overlap)
        window = (shift, shift + width)
        picked = rnd.sample(shape.columns, rnd.randint(shape.least_selections, min(shape.per_query, len(shape.columns)))) if shape.selections else []
        where = " AND ".join(_selection(rnd, c, shape.snap, window, bounds) for c in picked) or "true"
        group = tuple(sorted(rnd.sample(shape.group_columns, rnd.randint(shape.least_groups, len(shape.group_columns))))) if shape.groups else ()
        joins = tuple(JOINS[t] for t in dict.fromkeys((SELECTIONS | WIDE_RANGES)[c][3] for c in picked) if t in JOINS)
        out.append(AggQuery(k, where, group, shape.agg, joins))
    return Workload(tuple(out), measures or {}).normalised()
