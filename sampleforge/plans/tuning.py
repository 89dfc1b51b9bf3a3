"""Choosing delta and gamma: error on the test half of a workload over a grid, random points, or folds."""

from __future__ import annotations

import random
from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.functions.tables import settle, settle_small
from sampleforge.operators import allocate, draw, estimate, lifted, model
from sampleforge.operators.lifting import LiftParams
from sampleforge.operators.regions import find_regions, region_id
from sampleforge.operators.tagging import tag_records
from sampleforge.plans.workload import Workload


def grid(deltas: int, gammas: int) -> list[LiftParams]:
    """Even points over [1/2, 1] x [0, 1/2], the degenerate corner included."""
    return [LiftParams(0.5 + 0.5 * i / max(1, deltas - 1), 0.5 * j / max(1, gammas - 1)) for i in range(deltas) for j in range(gammas)]


def grid_udtf():
    """The grid as a table function of the two side lengths, for use in SQL and lateral joins."""

    @F.udtf(returnType="delta double, gamma double")
    class GridPoints:
        def eval(self, deltas: int, gammas: int):
            for i in range(deltas):
                for j in range(gammas):
                    yield 0.5 + 0.5 * i / max(1, deltas - 1), 0.5 * j / max(1, gammas - 1)

    return GridPoints


def surface(df: DataFrame, train: Workload, test: Workload, k: int, points: list[LiftParams], relation: str = "lineitem", seed: int = 42) -> DataFrame:
    """(gp, delta, gamma, train_err, test_err): mean relative error of both halves for each point.

    Regions are found once, samples of all points are nested in one draw; only coefficients and sizes differ between points.
    """
    tagged = lifted.with_hash(tag_records(df, train), relation, seed).withColumn("region_id", region_id())
    regions = settle_small(find_regions(tagged, train))
    allocations = None
    for g, p in enumerate(points):
        own = allocate.allocate(model.alpha(regions, train, p), k, min_one=False).select(F.lit(g).alias("gp"), "region_id", "n", "k")
        allocations = own if allocations is None else allocations.unionByName(own)
    rows = settle(draw.draw_many(tagged, settle(allocations)).drop("tag"))
    labels, errors = [(g,) for g in range(len(points))], []
    for w in (train, test):
        truth = settle(estimate.exact(tag_records(df, w), w))
        est = estimate.estimate(tag_records(rows, w), w, ("gp",))
        got = estimate.query_errors(estimate.align(truth, est, labels, ("gp",)), ("gp",)).groupBy("gp").agg(F.avg("rel_err").alias("err")).collect()  # one row a point
        errors.append({r["gp"]: r["err"] for r in got})
    return df.sparkSession.createDataFrame([(g, p.delta, p.gamma, errors[0][g], errors[1][g]) for g, p in enumerate(points)], "gp int, delta double, gamma double, train_err double, test_err double")


def tune(df: DataFrame, workload: Workload, k: int, method: str = "grid", tries: int = 9, seed: int = 1, **how) -> tuple[LiftParams, DataFrame]:
    """The point of least test error and the whole surface. method: "grid", "random" (uniform points) or "kfold" (the grid, scored
    over three folds)."""
    side = max(2, round(tries**0.5))
    rnd = random.Random(seed)
    points = [LiftParams(rnd.uniform(0.5, 1), rnd.uniform(0, 0.5)) for _ in range(tries)] if method == "random" else grid(side, side)
    if method == "kfold":
        folds = [tuple(q for i, q in enumerate(workload.queries) if i % 3 == f) for f in range(3)]
        tables = [surface(df, replace(workload, queries=tuple(q for q in workload.queries if q not in own)).normalised(), replace(workload, queries=own).normalised(), k, points, **how) for own in folds if own]
        out = tables[0]
        for t in tables[1:]:
            out = out.unionByName(t)
        out = out.groupBy("gp", "delta", "gamma").agg(F.avg("train_err").alias("train_err"), F.avg("test_err").alias("test_err"))
    else:
        out = surface(df, *workload.split_half(), k, points, **how)
    best = out.orderBy("test_err", "gp").first()
    return LiftParams(best.delta, best.gamma), out
