"""The region summary for a workload that never changes: one row a region, with values that answer the workload's queries.

With room for every region the answers are exact. With less, the most important regions are kept and their values are those of
least squared relative error, the solution of a sparse system of normal equations. The system is never formed: a value's
equation needs only the residuals of the elements that its region is part of, so a sweep costs the number of incidences.
"""

from __future__ import annotations

import warnings
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.functions.tables import release, settle, settle_small
from sampleforge.operators.estimate import exact_from_regions
from sampleforge.operators.lifted import with_hash
from sampleforge.operators.regions import element_weights, elements, find_regions, prune_regions, with_frequency
from sampleforge.operators.tagging import tag_records
from sampleforge.plans.workload import AggQuery, Workload

DRIVER_INCIDENCES = 2_000_000  # (region, element) pairs that the driver solves (about 24 bytes each)


@dataclass
class Summary:
    rows: DataFrame  # region_id, tag, rep (a source row), and of rep_count, rep_<measure> those that the workload needs
    case: str
    meta: dict
    workload: Workload | None = None

    guarantee = None  # no per-query bound; queries outside the workload may be far off


def gauss_seidel(region: np.ndarray, element: np.ndarray, w: np.ndarray, t: np.ndarray, x0: np.ndarray, tol: float = 1e-12, most: int = 10_000) -> tuple[np.ndarray, bool]:
    """Least sum of w ((sum of x over an element's regions) / t - 1)**2, value by value in turn, and whether it has converged.

    region and element are the incidences; w and t belong to elements. Values without incidences keep their start.
    """
    order = np.argsort(region, kind="stable")
    own, at = element[order], np.searchsorted(region[order], np.arange(len(x0) + 1))
    x, weight = x0.astype(float).copy(), w / t**2
    gap = np.bincount(element, x[region], len(t)) - t if len(t) else t.copy()
    places = [own[a:b] for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
    scale = [weight[p].sum() for p in places]
    for _ in range(most):
        change = 0.0
        for i, p in enumerate(places):
            if scale[i] <= 0:
                continue
            step = -(weight[p] * gap[p]).sum() / scale[i]
            x[i] += step
            gap[p] += step
            change = max(change, abs(step) / max(1.0, abs(x[i])))
        if change < tol:
            return x, True
    return x, False


def _system(kept: DataFrame, regions: DataFrame, workload: Workload, measure: str | None) -> DataFrame:
    """(e, region_id, w, t): the incidences of kept regions, with each element's weight and true answer."""
    terms = element_weights(regions, workload.terms(measure))
    value = "n" if measure is None else f"y_{measure}"
    truth = elements(regions, value).groupBy("e").agg(F.sum(value).cast("double").alias("t")).where("t <> 0")
    return elements(kept, "region_id").join(terms, "e").join(truth, "e").select("e", "region_id", "w", "t")


def fit_values(kept: DataFrame, regions: DataFrame, workload: Workload, measure: str | None, most: int = DRIVER_INCIDENCES) -> DataFrame:
    """(region_id, x): the fitted value of one kind for each kept region. Up to `most` incidences are solved on the driver by
    Gauss-Seidel, more in the cluster."""
    system = settle(_system(kept, regions, workload, measure))
    if system.count() > most:
        return fit_values_distributed(kept, regions, workload, measure)
    value = "n" if measure is None else f"y_{measure}"
    start = kept.select("region_id", F.col(value).cast("double").alias("v")).toPandas().sort_values("region_id", ignore_index=True)
    own = system.toPandas().sort_values(["e", "region_id"], ignore_index=True)
    place = {r: i for i, r in enumerate(start["region_id"])}
    names = own["e"].drop_duplicates()
    number = {e: i for i, e in enumerate(names)}
    first = own.loc[names.index]
    x, done = gauss_seidel(own["region_id"].map(place).to_numpy(np.int64), own["e"].map(number).to_numpy(np.int64), first["w"].to_numpy(float), first["t"].to_numpy(float), start["v"].to_numpy(float))
    if not done:
        warnings.warn("the fitted values have not converged", stacklevel=2)
    return kept.sparkSession.createDataFrame(list(zip(start["region_id"].tolist(), x.tolist(), strict=True)), "region_id string, x double")


def fit_values_distributed(kept: DataFrame, regions: DataFrame, workload: Workload, measure: str | None, rounds: int = 1000, tol: float = 1e-7, every: int = 5) -> DataFrame:
    """(region_id, x): the same least squares by damped Jacobi sweeps, each one join and two aggregations; nothing goes to the driver.

    A sweep moves x by (b - A x) / (row sum of A), which never overshoots for non-negative A. Every few sweeps x is written, which
    cuts lineage, and the objective is compared: the sweeps end when it falls by less than `tol` of itself, or below `tol`
    squared. Running out of rounds gives a warning.
    """
    value = "n" if measure is None else f"y_{measure}"
    a = settle(_system(kept, regions, workload, measure))
    sizes = a.groupBy("e").agg(F.count("*").alias("m"))
    scale = settle(a.join(sizes, "e").groupBy("region_id").agg(F.sum(F.col("w") / F.pow("t", F.lit(2)) * F.col("m")).alias("d")))
    x, last, written = settle(kept.select("region_id", F.col(value).cast("double").alias("x"))), None, None
    for i in range(rounds):
        got = a.join(x, "region_id").groupBy("e").agg(F.sum("x").alias("s"), F.first("w").alias("ew"), F.first("t").alias("et"))
        if i % every == 0:
            now = got.agg(F.sum(F.col("ew") * F.pow(F.col("s") / F.col("et") - 1, F.lit(2)))).first()[0] or 0.0
            if now <= tol**2 or (last is not None and last - now <= tol * last):
                return x
            last = now
        step = a.join(got.select("e", "s"), "e").groupBy("region_id").agg(F.sum(F.col("w") / F.col("t") * (1 - F.col("s") / F.col("t"))).alias("g"))
        moved = x.join(step, "region_id", "left").join(scale, "region_id", "left").select("region_id", (F.col("x") + F.coalesce(F.col("g") / F.col("d"), F.lit(0.0))).alias("x"))
        if i % every == every - 1:
            moved = settle(moved)
            if written is not None:
                release(written)
            written = moved
        x = moved
    warnings.warn("the fitted values have not converged", stacklevel=2)
    return settle(x)


def _columns(workload: Workload, columns: str) -> tuple[bool, list[str]]:
    """(whether counts are needed, the measures that are): "auto" keeps what some query of the workload reads."""
    if columns == "all":
        return True, list(workload.measures)
    kinds = workload.used_measures()
    return None in kinds, [m for m in workload.measures if m in kinds]


def build_summary(df: DataFrame, workload: Workload, k: int, values: str = "fitted", freq_power: int = 1, relation: str = "lineitem", seed: int = 42, columns: str = "auto") -> Summary:
    """At most k rows. values: "fitted", or "natural" (the regions' own counts and sums, an ablation). columns: "auto", or "all"."""
    return summarise(find_regions(with_hash(tag_records(df, workload), relation, seed), workload, representative=True), workload, k, values, freq_power, columns)


def summarise(regions: DataFrame, workload: Workload, k: int, values: str = "fitted", freq_power: int = 1, columns: str = "auto") -> Summary:
    """build_summary, for a region table at hand; its rows have a representative where the regions do."""
    regions = settle_small(regions)
    named = [c for c in ("region_id", "tag", "rep") if c in regions.columns]
    r = regions.count()
    counts, measures = _columns(workload, columns)
    natural = [F.col("n").cast("double").alias("rep_count")] * counts + [F.col(f"y_{m}").cast("double").alias(f"rep_{m}") for m in measures]
    if r <= k:
        return Summary(regions.select(*named, *natural), "A", {"regions": r, "k": k}, workload)
    kinds = workload.used_measures()
    by_count = None in kinds
    weighed = with_frequency(regions, workload)
    kept = settle_small(prune_regions(weighed, k, "count" if by_count else "sum", None if by_count else kinds[0], freq_power))
    out = kept.select(*named, *natural)
    if values == "fitted":
        for m in kinds:
            name = "rep_count" if m is None else f"rep_{m}"
            out = out.join(fit_values(kept, regions, workload, m).withColumnRenamed("x", "__x"), "region_id").withColumn(name, F.col("__x")).drop("__x")
    return Summary(out, "B", {"regions": r, "k": k}, workload)


def answer(summary: Summary, workload: Workload) -> DataFrame:
    """(qid, e, est): COUNT as the sum of rep_count, SUM as that of rep_<measure>, AVG as their ratio, over the query's rows.
    Only the workload that the summary was built for has tags in it: others have no answer here, and a warning says so."""
    known = {q.qid: (q.where, q.group_by, q.joins) for q in summary.workload.queries} if summary.workload else {}
    if any(known.get(q.qid) != (q.where, q.group_by, q.joins) for q in workload.queries):
        warnings.warn("queries outside the summary's workload have no answer from its tags; see answer_other", stacklevel=2)
    has = set(summary.rows.columns)
    size = F.col("rep_count") if "rep_count" in has else F.lit(None).cast("double")
    rows = summary.rows.select("tag", size.alias("n"), *[(F.col(f"rep_{m}") if f"rep_{m}" in has else F.lit(None).cast("double")).alias(f"y_{m}") for m in workload.measures])
    return exact_from_regions(rows, workload).withColumnRenamed("exact", "est")


def answer_other(summary: Summary, query: AggQuery) -> DataFrame:
    """The answer of any COUNT or SUM query, by testing its condition on each region's representative; always with a warning,
    since regions that the query cuts are taken whole or not at all."""
    warnings.warn("a region summary gives no error bound for queries outside its workload", stacklevel=2)
    kept = summary.rows.select("rep.*", *[c for c in summary.rows.columns if c.startswith("rep_")]).where(query.where)
    total = F.sum("rep_count" if query.agg.fn == "count" else f"rep_{query.agg.measure}")
    if query.agg.fn == "avg":
        total = total / F.sum("rep_count")
    return kept.groupBy(*query.group_by).agg(F.coalesce(total, F.lit(0.0)).alias("est"))
