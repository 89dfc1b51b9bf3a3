"""Expected error of an allocation under the lifted workload, and the coefficients it depends on.

For every term (a query element with its weight on counts or on one measure) D = gamma V + (delta - gamma) V_in is the expected
answer and c = w / D**2. A stratum's coefficient is then v**2 (gamma(1-gamma) sum of all c + (delta(1-delta) - gamma(1-gamma))
sum of c over its own elements), so the cost is the number of tag elements, never queries times regions.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.functions.tables import held, settle, settle_small
from sampleforge.operators.lifting import LiftParams
from sampleforge.operators.regions import elements
from sampleforge.plans.workload import Workload


def _value(measure: str | None) -> str:
    return "cast(n as double)" if measure is None else f"cast(y_{measure} as double)"


def term_name(measure: str | None) -> str:
    return "__c" if measure is None else f"__c_{measure}"


def coefficients(regions: DataFrame, workload: Workload, params: LiftParams) -> DataFrame:
    """(e, qid, and for each used measure m: __c, or __c_m): c of every element's term, 0 where the query has none on m.

    One aggregation of the region table by element, written once; elements of a query share its weight evenly.
    """
    used = workload.used_measures()
    totals = regions.agg(*[F.sum(F.expr(_value(m))) for m in used]).first()
    inside = [F.sum(F.expr(_value(m))).alias(f"__in{i}") for i, m in enumerate(used)]
    wanted = {c for m in used for c in (["n"] if m is None else [f"y_{m}"])}
    by = elements(regions, *sorted(wanted)).groupBy("e", "qid").agg(*inside)
    groups = by.groupBy("qid").agg(F.count("*").alias("__g"))
    weights = [workload.terms(m) for m in used]
    own = regions.sparkSession.createDataFrame([(q.qid, *[w.get(q.qid, 0.0) for w in weights]) for q in workload.queries], "qid int" + "".join(f", __w{i} double" for i in range(len(used))))
    out = by.join(groups, "qid").join(F.broadcast(own), "qid")
    for i, m in enumerate(used):
        d = params.gamma * F.lit(float(totals[i] or 0.0)) + (params.delta - params.gamma) * F.col(f"__in{i}")
        out = out.withColumn(term_name(m), F.when(d != 0, F.col(f"__w{i}") / F.col("__g") / (d * d)).otherwise(0.0))
    return settle(out.select("e", "qid", *[term_name(m) for m in used]))


def alpha(regions: DataFrame, workload: Workload, params: LiftParams) -> DataFrame:
    """regions with alpha, summed over counts and every measure that the workload uses."""
    p, used = params.regularised(), workload.used_measures()
    regions = settle_small(regions)
    if not used:
        return regions.withColumn("alpha", F.lit(0.0))
    if regions_held(regions):
        return _alpha_held(regions, workload, p)
    outside, change = p.gamma * (1 - p.gamma), p.delta * (1 - p.delta) - p.gamma * (1 - p.gamma)
    terms = coefficients(regions, workload, p)
    sums = terms.agg(*[F.sum(term_name(m)) for m in used]).first()
    own = elements(regions, "region_id").join(terms.drop("qid"), "e").groupBy("region_id").agg(*[F.sum(term_name(m)).alias(term_name(m)) for m in used])
    out, total = regions.join(own, "region_id", "left"), F.lit(0.0)
    for m, s in zip(used, sums, strict=True):
        v = F.expr(_value(m))
        total = total + v * v * ((s or 0.0) * outside + change * F.coalesce(term_name(m), F.lit(0.0)))
    return out.withColumn("alpha", total).drop(*[term_name(m) for m in used])


def regions_held(regions: DataFrame) -> bool:
    return getattr(regions, "_held", None) is not None


def _alpha_held(regions: DataFrame, workload: Workload, p: LiftParams) -> DataFrame:
    """alpha of a region table that the driver holds: the same sums over its tag elements, in arrays."""
    table = regions._held
    names: dict[str, int] = {}
    pairs = [(i, names.setdefault(e, len(names))) for i, tag in enumerate(table.column("tag").to_pylist()) if tag for e in tag.split(",")]
    region, element = (np.array(x, np.int64) for x in zip(*pairs, strict=True)) if pairs else (np.empty(0, np.int64),) * 2
    owner = np.array([int(e[:4]) for e in names], np.int64)
    groups = np.bincount(owner, minlength=1)
    outside, change = p.gamma * (1 - p.gamma), p.delta * (1 - p.delta) - p.gamma * (1 - p.gamma)
    out = np.zeros(table.num_rows)
    for m in workload.used_measures():
        v = np.array(table.column("n" if m is None else f"y_{m}").to_pylist(), float)
        weights = workload.terms(m)
        w = np.array([weights.get(q, 0.0) for q in owner.tolist()])
        d = p.gamma * v.sum() + (p.delta - p.gamma) * np.bincount(element, v[region], len(names))
        c = np.divide(w / groups[owner], d * d, out=np.zeros(len(names)), where=d != 0)
        out += v * v * (outside * c.sum() + change * np.bincount(region, c[element], table.num_rows))
    if "alpha" in table.column_names:
        table = table.drop_columns(["alpha"])
    return held(regions.sparkSession, table.append_column("alpha", pa.array(out)), regions.drop("alpha").schema.add("alpha", "double"))


def mse_by_query(strata: DataFrame, workload: Workload, params: LiftParams) -> DataFrame:
    """(qid, mse): the modelled mean squared relative error of each query of strata with n, y_*, tag and k; their sum by weight is
    the workload's. Strata without rows count as if they had one."""
    p, used = params.regularised(), workload.used_measures()
    strata = settle(strata)
    outside, change = p.gamma * (1 - p.gamma), p.delta * (1 - p.delta) - p.gamma * (1 - p.gamma)
    terms = coefficients(strata, workload, p)
    share = [(F.expr(_value(m)) * F.expr(_value(m)) / F.greatest(F.lit(1), F.col("k"))).alias(f"__s{i}") for i, m in enumerate(used)]
    whole = strata.agg(*[F.sum(x) for x in share]).first()
    kept = strata.select("tag", *share)
    inside = elements(kept, *[f"__s{i}" for i in range(len(used))]).groupBy("e").agg(*[F.sum(f"__s{i}").alias(f"__s{i}") for i in range(len(used))])
    cost = F.lit(0.0)
    for i, m in enumerate(used):
        cost = cost + F.col(term_name(m)) * (outside * F.lit(float(whole[i] or 0.0)) + change * F.col(f"__s{i}"))
    weight = regions_weights(strata, workload)
    return terms.join(inside, "e").groupBy("qid").agg(F.sum(cost).alias("__cost")).join(F.broadcast(weight), "qid").select("qid", (F.col("__cost") / F.col("w")).alias("mse"))


def regions_weights(df: DataFrame, workload: Workload) -> DataFrame:
    return df.sparkSession.createDataFrame([(q.qid, q.weight) for q in workload.normalised().queries], "qid int, w double")


def alpha_dense(regions: list[dict], workload: Workload, params: LiftParams, measure: str | None = None) -> dict[str, float]:
    """The coefficients by looping over all pairs of query and region; small inputs, for tests."""
    p = params.regularised()
    v = {r["region_id"]: float(r["n"] if measure is None else r[f"y_{measure}"]) for r in regions}
    tags = {r["region_id"]: set(filter(None, r["tag"].split(","))) for r in regions}
    groups: dict[int, set[str]] = {}
    for own in tags.values():
        for e in own:
            groups.setdefault(int(e[:4]), set()).add(e)
    out = dict.fromkeys(v, 0.0)
    for qid, w in workload.terms(measure).items():
        for e in groups.get(qid, ()):
            d = sum(x * (p.delta if e in tags[r] else p.gamma) for r, x in v.items())
            for r, x in v.items():
                keep = p.delta if e in tags[r] else p.gamma
                out[r] += w / len(groups[qid]) * x * x * keep * (1 - keep) / (d * d)
    return out


def approx_mse(strata: DataFrame, fpc: bool = False) -> float:
    """Modelled mean squared relative error of strata with alpha, n and k; with `fpc` less what a finite stratum saves."""
    each = F.col("alpha") / F.col("k") - (F.col("alpha") / F.col("n") if fpc else F.lit(0.0))
    return strata.where("alpha > 0 and k > 0").agg(F.sum(each)).first()[0] or 0.0


def cancellation_report(regions: DataFrame, workload: Workload, tol: float = 0.05) -> DataFrame:
    """(measure, e, total, magnitude, share): elements whose sum nearly cancels; their queries belong to exact processing."""
    out = None
    for m in workload.measures:
        own = elements(regions, f"y_{m}", f"abs_{m}").groupBy("e").agg(F.sum(f"y_{m}").cast("double").alias("total"), F.sum(f"abs_{m}").cast("double").alias("magnitude"))
        own = own.withColumn("share", F.when(F.col("magnitude") > 0, F.abs("total") / F.col("magnitude")).otherwise(0.0)).where(F.col("share") < tol)
        own = own.select(F.lit(m).alias("measure"), "e", "total", "magnitude", "share")
        out = own if out is None else out.unionByName(own)
    return out


def simulate_mse(n: list[int], k: list[int], inside: list[bool], params: LiftParams, draws: int, seed: int = 1, replacement: bool = True) -> float:
    """Observed mean squared relative error for one COUNT query over random lifted queries and random samples."""
    rng = np.random.default_rng(seed)
    n_, k_ = np.array(n), np.array(k)
    p = np.where(inside, params.delta, params.gamma)
    hit = rng.binomial(n_, p, (draws, len(n)))
    drawn = rng.binomial(k_, hit / n_) if replacement else rng.hypergeometric(hit, n_ - hit, k_)
    truth = hit.sum(axis=1)
    return float((((drawn * n_ / k_).sum(axis=1) - truth) ** 2 / truth.astype(float) ** 2).mean())


def simulate_sum_mse(values: list[list[float]], k: list[int], inside: list[bool], params: LiftParams, draws: int, seed: int = 1) -> float:
    """The same for one SUM query: values of every stratum, each record taken into the random query by itself."""
    rng, out = np.random.default_rng(seed), 0.0
    for _ in range(draws):
        truth = got = 0.0
        for own, size, within in zip(values, k, inside, strict=True):
            v = np.array(own) * (rng.random(len(own)) < (params.delta if within else params.gamma))
            truth += v.sum()
            got += v[rng.choice(len(v), size, replace=True)].mean() * len(v)
        out += ((got - truth) / truth) ** 2
    return out / draws


def weights_for_l1(errors: dict[int, float], workload: Workload) -> Workload:
    """The workload reweighted by 1 / root error of each query: repeated, it steers the squared model to mean absolute error."""
    from dataclasses import replace

    own = [replace(q, weight=q.weight / math.sqrt(max(errors.get(q.qid, 0.0), 1e-12))) for q in workload.normalised().queries]
    return replace(workload, queries=tuple(own)).normalised()


def refine_l1(regions: DataFrame, workload: Workload, k: int, params: LiftParams, rounds: int = 5) -> tuple[Workload, list[float]]:
    """Reweights by the modelled error of each query, allocates anew and repeats: sum of w * error falls towards the allocation of
    least weighted root mean squared error by query. Gives the last weights and the objective, sum w sqrt(mse), of each round."""
    from sampleforge.operators import allocate

    regions, current, trace = settle(regions), workload.normalised(), []
    first = {q.qid: q.weight for q in current.queries}
    for _ in range(rounds):
        got = settle(allocate.allocate(settle(alpha(regions, current, params)), k))
        mse = {r["qid"]: r["mse"] for r in mse_by_query(got, workload, params).collect()}  # one row a query
        trace.append(sum(w * math.sqrt(mse.get(q, 0.0)) for q, w in first.items()))
        current = weights_for_l1(mse, workload)
    return current, trace
