"""The distribution of future queries: a random query keeps each record of a known query with probability delta, and takes in
each other record with probability gamma."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.functions.columns import hash60, row_hash
from sampleforge.plans.workload import Workload


@dataclass(frozen=True)
class LiftParams:
    delta: float = 0.90
    gamma: float = 0.01

    def __post_init__(self):
        if not (0.5 <= self.delta <= 1 and 0 <= self.gamma <= 0.5):
            raise ValueError("delta must lie in [1/2, 1] and gamma in [0, 1/2]")

    def regime(self) -> str:
        corners = {(1.0, 0.0): "identical", (1.0, 0.5): "supersets", (0.5, 0.0): "subsets", (0.5, 0.5): "unrestricted"}
        return corners.get((self.delta, self.gamma), "between")

    def regularised(self, eps: float = 1e-6) -> LiftParams:
        """At delta = 1, gamma = 0 every coefficient is 0; both corners moved by the same small step give the limit."""
        return LiftParams(1 - eps, eps) if self.regime() == "identical" else self


def _term(n: int, p: float) -> float:
    return 0.0 if n == 0 else n * math.log(p) if p > 0 else -math.inf


def log_prob_single(kept: int, missed: int, added: int, neither: int, params: LiftParams) -> float:
    """Log probability of one subset under one query, from the four ways the two can split the records."""
    return _term(kept, params.delta) + _term(missed, 1 - params.delta) + _term(added, params.gamma) + _term(neither, 1 - params.gamma)


def splits(df: DataFrame, subset: str, workload: Workload) -> DataFrame:
    """(qid, kept, missed, added, neither) of each query against the records that satisfy `subset`; one scan."""
    aggs, s = [], f"coalesce({subset}, false)"
    for q in workload.queries:
        w = f"coalesce({q.where}, false)"
        for name, c in (("kept", f"{w} and {s}"), ("missed", f"{w} and not {s}"), ("added", f"not {w} and {s}"), ("neither", f"not {w} and not {s}")):
            aggs.append(F.count_if(F.expr(c)).alias(f"{name}_{q.qid}"))
    one = df.agg(*aggs)
    rows = F.array(*[F.struct(F.lit(q.qid).alias("qid"), *[F.col(f"{name}_{q.qid}").alias(name) for name in ("kept", "missed", "added", "neither")]) for q in workload.queries])
    return one.select(F.explode(rows).alias("x")).select("x.*")


def log_prob(df: DataFrame, subset: str, workload: Workload, params: LiftParams) -> float:
    """Log probability of a subset under the whole workload, a weighted mixture over its queries."""
    weight = {q.qid: q.weight for q in workload.normalised().queries}
    terms = [math.log(weight[r.qid]) + log_prob_single(r.kept, r.missed, r.added, r.neither, params) for r in splits(df, subset, workload).collect()]
    top = max(terms)
    return top if math.isinf(top) else top + math.log(sum(math.exp(t - top) for t in terms))


def draw_query(tagged: DataFrame, workload: Workload, params: LiftParams, relation: str, seed: int) -> DataFrame:
    """tagged with boolean `drawn`: the records of one random query. The query is picked by weight, records by their hash."""
    import random

    rnd, queries = random.Random(seed), workload.normalised().queries
    q = rnd.choices(queries, [x.weight for x in queries])[0]
    u = F.expr(f"({hash60(f'cast({row_hash(relation, seed)} as string)')} % 1000003 + 0.5) / 1000003")
    return tagged.withColumn("drawn", u < F.when(F.coalesce(F.expr(q.where), F.lit(False)), params.delta).otherwise(params.gamma))
