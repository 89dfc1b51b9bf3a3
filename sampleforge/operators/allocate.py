"""Allocations: how many sample rows each stratum gets.

The closed form is k sqrt(alpha) / sum of sqrt(alpha). What is capped by a stratum's size is spread again over the others; the
integer form floors and gives the rest where one more row lowers the modelled error most.

The u-th row of a stratum is worth alpha / (u (u - 1)), the first one without limit. Giving rows out greedily takes the rows
of greatest worth that are not held yet, and taking rows back drops the held ones of least worth; either is a threshold on worth.
Up to ``driver_strata`` strata (24 bytes each) are solved in arrays on the driver; of more, single totals reach the driver and the
threshold is found by bisection. Both give the same sizes.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.functions.tables import held, settle

DRIVER_STRATA = 500_000


def closed_form(strata: DataFrame, k: int) -> DataFrame:
    """strata with k_raw; without any positive alpha, in proportion to size."""
    s, n = strata.agg(F.sum(F.sqrt("alpha")), F.sum("n")).first()
    if not s:
        return strata.withColumn("k_raw", k * F.col("n") / F.lit(float(n or 1)))
    return strata.withColumn("k_raw", k * F.sqrt("alpha") / F.lit(float(s)))


def capped(strata: DataFrame, k: int) -> DataFrame:
    """closed_form with k_raw <= n: strata that would exceed their size are filled, the rest of k goes to the others in turn.

    A stratum is full when n / sqrt(alpha) is under one threshold, which only grows; the loop ends when it stays, and each
    round but the last fills a stratum.
    """
    total = strata.agg(F.sum("n")).first()[0] or 0
    if k >= total:
        return strata.withColumn("k_raw", F.col("n").cast("double"))
    out, limit = closed_form(strata, k), 0.0
    while True:
        full = (F.col("alpha") > 0) & (F.col("n") <= F.sqrt("alpha") * limit)
        filled, rest = strata.agg(F.sum(F.when(full, F.col("n"))), F.sum(F.when(~full, F.sqrt("alpha")))).first()
        left = k - (filled or 0)
        if not rest:  # all strata with any weight are full: what is left goes to the others by size
            others = strata.where("alpha <= 0").agg(F.sum("n")).first()[0] or 0
            share = F.lit(left / others if others else 0.0) * F.col("n")
            return strata.withColumn("k_raw", F.when(F.col("alpha") > 0, F.col("n").cast("double")).otherwise(share))
        if left / rest <= limit:
            return out
        limit = left / rest
        out = strata.withColumn("k_raw", F.least(F.col("n").cast("double"), F.sqrt("alpha") * limit))


def _capped(n: np.ndarray, alpha: np.ndarray, k: int) -> np.ndarray:
    """capped, over arrays."""
    if k >= n.sum():
        return n.astype(float)
    root = np.sqrt(alpha)
    if not root.sum():
        return k * n / max(1.0, float(n.sum()))
    limit, out = 0.0, None
    while True:
        full = (alpha > 0) & (n <= root * limit)
        rest, left = root[~full].sum(), k - n[full].sum()
        if not rest:
            others = n[alpha <= 0].sum()
            return np.where(alpha > 0, n, (left / others if others else 0.0) * n).astype(float)
        if left / rest <= limit:
            return out
        limit = left / rest
        out = np.minimum(n, root * limit)


def _greedy(n: np.ndarray, alpha: np.ndarray, held: np.ndarray, k: int, least: int) -> np.ndarray:
    """held, moved row by row to a sum of k; ties go to the stratum that comes first."""
    out, gap = held.copy(), int(min(k, n.sum()) - held.sum())
    step = 1 if gap > 0 else -1
    if step > 0:
        order = [((-(alpha[i] / (out[i] * (out[i] + 1))) if out[i] else (-np.inf if alpha[i] > 0 else 0.0)), i) for i in np.flatnonzero(out < n).tolist()]
    else:
        order = [((alpha[i] / (out[i] * (out[i] - 1)) if out[i] > 1 else np.inf), i) for i in np.flatnonzero(out > least).tolist()]
    heapq.heapify(order)
    for _ in range(abs(gap)):
        if not order:
            break
        _, i = heapq.heappop(order)
        out[i] += step
        if step > 0 and out[i] < n[i]:
            heapq.heappush(order, (-(alpha[i] / (out[i] * (out[i] + 1))), i))
        elif step < 0 and out[i] > least:
            heapq.heappush(order, (alpha[i] / (out[i] * (out[i] - 1)) if out[i] > 1 else np.inf, i))
    return out


def _systematic(raw: np.ndarray, n: np.ndarray, seed: int) -> np.ndarray:
    whole = np.floor(np.round(raw, 9)).astype(np.int64)
    parts = np.round((raw - whole) * 1e9).astype(np.int64)
    run, offset = np.cumsum(parts), (seed * 2654435761 % 2**32) / 2**32
    extra = np.floor(run / 1e9 + offset) - np.floor((run - parts) / 1e9 + offset)
    return np.minimum(n, whole + extra.astype(np.int64))


def _units(worth: float):
    """How many rows of a stratum are worth at least so much; the first always is."""
    return F.greatest(F.lit(1), F.floor((1 + F.sqrt(1 + 4 * F.col("alpha") / F.lit(worth))) / 2)).cast("long")


def _spread(strata: DataFrame, k: int, least: int) -> DataFrame:
    """_greedy for strata(k_raw, n, alpha) of any number: the threshold on worth by bisection, then what ties at it in order."""
    start = F.least(F.col("n"), F.greatest(F.floor(F.round("k_raw", 9)).cast("long"), F.lit(least)))
    now = settle(strata.withColumn("k", start))
    have, rows, top = now.agg(F.sum("k"), F.sum("n"), F.max("alpha")).first()
    want = min(k, rows or 0)
    if not have or have == want or not top:
        return now
    up = have < want

    def at(worth: float):
        own = _units(worth)
        grown = F.least(F.col("n"), F.greatest(F.col("k"), own)) if up else F.greatest(F.lit(least), F.least(F.col("k"), own))
        return F.when(F.col("alpha") > 0, grown).otherwise(F.col("k") if up else F.lit(least))

    few, many = float(top), float(top) * 1e-40  # at worth `few` too few rows are held, at `many` too many
    for _ in range(200):
        mid = (few * many) ** 0.5
        if not many < mid < few or few / many < 1 + 1e-15:
            break
        if (now.agg(F.sum(at(mid))).first()[0] or 0) <= want:
            few = mid
        else:
            many = mid
    none = F.col("alpha") <= 0  # these come last
    near = settle(now.withColumn("__lo", at(few)).withColumn("__hi", F.when(none & F.lit(up), F.col("n")).otherwise(at(many))).withColumn("__none", none))
    left = want - (near.agg(F.sum("__lo")).first()[0] or 0)
    from sampleforge.operators.merge import prefix_sum

    spare = prefix_sum(near.withColumn("__room", F.greatest(F.lit(0).cast("long"), F.col("__hi") - F.col("__lo"))), ["__none", "region_id"], "__room", "__run")
    extra = F.greatest(F.lit(0).cast("long"), F.least("__room", F.lit(left) - (F.col("__run") - F.col("__room"))))
    return spare.withColumn("k", F.col("__lo") + extra).drop("__lo", "__hi", "__none", "__room", "__run")


def integers(strata: DataFrame, k: int, min_one: bool = True, method: str = "greedy", seed: int = 1, driver_strata: int = DRIVER_STRATA) -> DataFrame:
    """strata(k_raw, n, alpha) with whole k, 0 <= k <= n, that sum to the budget where sizes allow.

    "greedy" gives leftover rows by worth (ties by id). "systematic" rounds running fractions in the order of ids, offset by a
    seed, so that every stratum's expectation is its fraction; its sum is the budget or one off. With `min_one` each stratum
    has a row first (where the budget has so many), taken back from those where it hurts least.
    """
    rows = _read(strata, ["region_id", "n", "alpha", "k_raw"], driver_strata)
    if len(rows) > driver_strata:
        if method == "systematic":
            from sampleforge.operators.merge import prefix_sum

            offset = (seed * 2654435761 % 2**32) / 2**32
            whole = F.floor(F.round("k_raw", 9)).cast("long")
            out = prefix_sum(strata.withColumn("__f", F.round((F.col("k_raw") - whole) * 1e9).cast("long")), ["region_id"], "__f", "__c")
            extra = F.floor(F.col("__c") / 1e9 + offset) - F.floor((F.col("__c") - F.col("__f")) / 1e9 + offset)
            return out.withColumn("k", F.least(F.col("n"), whole + extra.cast("long"))).drop("__f", "__c")
        return _spread(strata, k, int(min_one and strata.count() <= k))
    n, alpha, raw = (rows[c].to_numpy() for c in ("n", "alpha", "k_raw"))
    if method == "systematic":
        got = _systematic(raw, n, seed)
    else:
        first = np.minimum(n, np.maximum(np.floor(np.round(raw, 9)).astype(np.int64), int(min_one)))
        got = _greedy(n, alpha, first, k, int(min_one and len(n) <= k)) if len(n) else first
    return _with(strata, rows["region_id"], k=got.astype(np.int64))


def _read(strata: DataFrame, columns: list[str], most: int):
    """Up to `most` + 1 strata, in the order of their ids."""
    own = getattr(strata, "_held", None)
    rows = own.select(columns).to_pandas() if own is not None else strata.select(*columns).limit(most + 1).toPandas()
    return rows.sort_values("region_id", ignore_index=True)


def _with(strata: DataFrame, names, **columns: np.ndarray) -> DataFrame:
    """strata with the columns; tables that the driver holds stay so."""
    kinds = {c: "long" if x.dtype.kind == "i" else "double" for c, x in columns.items()}
    spark, own = strata.sparkSession, getattr(strata, "_held", None)
    if own is not None:
        kept = [c for c in own.column_names if c not in columns]
        place = {x: i for i, x in enumerate(names.tolist())}
        at = [place[x] for x in own.column("region_id").to_pylist()]
        table, schema = own.select(kept), strata.select(*kept).schema
        for c, x in columns.items():
            table, schema = table.append_column(c, pa.array(x[at])), schema.add(c, kinds[c])
        return held(spark, table, schema)
    local = spark.createDataFrame(pa.table({"region_id": pa.array(names.tolist(), pa.string()), **{c: pa.array(x) for c, x in columns.items()}}))
    return strata.drop(*columns).join(F.broadcast(local), "region_id")  # at most driver_strata rows


def allocate(strata: DataFrame, k: int, min_one: bool = True, method: str = "greedy", seed: int = 1, driver_strata: int = DRIVER_STRATA) -> DataFrame:
    """capped, then integers."""
    rows = _read(strata, ["region_id", "n", "alpha"], driver_strata)
    if len(rows) > driver_strata:
        return integers(settle(capped(settle(strata), k)), k, min_one, method, seed, driver_strata)
    n, alpha = rows["n"].to_numpy().astype(np.int64), rows["alpha"].to_numpy().astype(float)
    if not len(n):
        return strata.withColumn("k_raw", F.lit(0.0)).withColumn("k", F.lit(0).cast("long"))
    raw = _capped(n, alpha, k)
    if method == "systematic":
        got = _systematic(raw, n, seed)
    else:
        got = _greedy(n, alpha, np.minimum(n, np.maximum(np.floor(np.round(raw, 9)).astype(np.int64), int(min_one))), k, int(min_one and len(n) <= k))
    return _with(strata, rows["region_id"], k_raw=raw.astype(float), k=got.astype(np.int64))


def allocate_exact(strata: list[tuple[str, int, float]], k: int, min_one: bool = True) -> dict[str, int]:
    """The integer optimum for (id, n, alpha) rows, one row at a time by gain; for tests and small inputs."""
    out = {i: int(min_one and n > 0) for i, n, _ in strata}
    size = {i: n for i, n, _ in strata}
    alpha = {i: a for i, _, a in strata}
    heap = []
    for i, n, a in strata:
        if out[i] < n:
            heap.append((-(a / (out[i] * (out[i] + 1)) if out[i] else (float("inf") if a > 0 else 0.0)), i))
    heapq.heapify(heap)
    while sum(out.values()) < k and heap:
        _, i = heapq.heappop(heap)
        out[i] += 1
        if out[i] < size[i]:
            heapq.heappush(heap, (-alpha[i] / (out[i] * (out[i] + 1)), i))
    return out
