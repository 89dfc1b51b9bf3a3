"""Workloads: weighted sets of COUNT, SUM and AVG queries with selections, groups and foreign-key joins."""

from __future__ import annotations

import json
import re
from collections import Counter
from collections.abc import Iterable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession

from sampleforge.functions.columns import group_code

INTEGERS = frozenset("l_orderkey l_linenumber l_partkey l_suppkey p_size p_partkey s_suppkey s_nationkey c_nationkey turn toxic quality label".split())


@dataclass(frozen=True)
class Agg:
    fn: str = "count"  # count, sum or avg
    measure: str | None = None  # name of a measure; its expression is the workload's

    def __post_init__(self):
        if self.fn not in ("count", "sum", "avg") or (self.fn == "count") != (self.measure is None):
            raise ValueError(f"not an aggregate: {self.fn}({self.measure})")


@dataclass(frozen=True)
class Join:
    dim: str
    fact_key: str
    dim_key: str


@dataclass(frozen=True)
class AggQuery:
    qid: int
    where: str = "true"
    group_by: tuple[str, ...] = ()
    agg: Agg = Agg()
    joins: tuple[Join, ...] = ()
    weight: float = 1.0
    relation: str = "lineitem"

    def element(self, dialect: str = "spark") -> str:
        """Text of the tag element that a row selected by this query carries."""
        if not self.group_by:
            return f"'{self.qid:04d}'"
        return f"concat('{self.qid:04d}:', cast({group_code(self.group_by, INTEGERS, dialect)} as string))"


@dataclass(frozen=True)
class Workload:
    queries: tuple[AggQuery, ...]
    measures: dict[str, str] = field(default_factory=dict)  # name -> expression, valid in Spark and DuckDB

    def __post_init__(self):
        if any(q.weight <= 0 for q in self.queries):
            raise ValueError("weights must be above 0")
        if len({q.qid for q in self.queries}) < len(self.queries):
            raise ValueError("query ids must differ")

    def normalised(self) -> Workload:
        total = sum(q.weight for q in self.queries)
        return replace(self, queries=tuple(replace(q, weight=q.weight / total) for q in self.queries))

    def split_half(self, how: str = "order") -> tuple[Workload, Workload]:
        """Two equal halves: in order, or after a fixed shuffle by a hash of the id."""
        own = sorted(self.queries, key=(lambda q: (q.qid * 2654435761) % 2**32) if how == "hash" else (lambda q: 0))
        half = len(own) // 2
        return tuple(replace(self, queries=tuple(x)).normalised() for x in (own[:half], own[half:]))

    def terms(self, measure: str | None) -> dict[int, float]:
        """Weight of each query's error term on a measure (None: counts); AVG gives half its weight to either."""
        out = {}
        for q in self.normalised().queries:
            if q.agg.fn == "avg":
                if measure is None or measure == q.agg.measure:
                    out[q.qid] = q.weight / 2
            elif q.agg.measure == measure:
                out[q.qid] = q.weight
        return out

    def used_measures(self) -> list[str | None]:
        return [m for m in (None, *self.measures) if self.terms(m)]

    def joins(self) -> tuple[Join, ...]:
        return tuple(dict.fromkeys(j for q in self.queries for j in q.joins))

    def mirror(self, spark: SparkSession) -> DataFrame:
        """The workload as rows."""
        rows = [(q.qid, q.weight, q.relation, q.where, list(q.group_by), q.agg.fn, q.agg.measure, [j.dim for j in q.joins]) for q in self.normalised().queries]
        return spark.createDataFrame(rows, "qid int, weight double, relation string, pred string, group_by array<string>, fn string, measure string, joins array<string>")

    @staticmethod
    def from_log(lines: DataFrame, measures: dict[str, str] | None = None) -> Workload:
        """A workload from a log with one query text a row (column `value`): equal texts fold to one query weighted by its count.

        The log is folded in the cluster; only distinct queries reach the driver.
        """
        folded = lines.selectExpr("trim(regexp_replace(value, '\\\\s+', ' ')) as value").where("value <> ''").groupBy("value").count().orderBy("value")
        return Workload(tuple(parse(r["value"], k, r["count"], measures or {}) for k, r in enumerate(folded.toLocalIterator())), measures or {}).normalised()

    def to_json(self) -> str:
        return json.dumps({"measures": self.measures, "queries": [{"qid": q.qid, "where": q.where, "group_by": q.group_by, "fn": q.agg.fn, "measure": q.agg.measure, "joins": [vars(j) for j in q.joins], "weight": q.weight, "relation": q.relation} for q in self.queries]})

    @staticmethod
    def from_json(text: str) -> Workload:
        x = json.loads(text)
        return Workload(tuple(AggQuery(q["qid"], q["where"], tuple(q["group_by"]), Agg(q["fn"], q["measure"]), tuple(Join(**j) for j in q["joins"]), q["weight"], q["relation"]) for q in x["queries"]), x["measures"])


_QUERY = re.compile(r"(?is)^\s*select\s+(?P<select>.+?)\s+from\s+(?P<relation>\w+)(?:\s+where\s+(?P<where>.+?))?(?:\s+group\s+by\s+(?P<group>[\w\s,]+?))?\s*;?\s*$")
_AGG = re.compile(r"(?is)(count|sum|avg)\s*\((.*)\)")


def parse(text: str, qid: int, weight: float = 1.0, measures: dict[str, str] | None = None) -> AggQuery:
    """The query of `SELECT [columns,] COUNT|SUM|AVG(...) FROM relation [WHERE ...] [GROUP BY ...]`; a measure may be named or given."""
    m = _QUERY.match(text)
    agg = _AGG.search(m["select"]) if m else None
    if not agg:
        raise ValueError(f"not an aggregation query: {text}")
    fn, inner = agg[1].lower(), agg[2].strip()
    measure = None
    if fn != "count":
        measure = next((k for k, v in (measures or {}).items() if inner in (k, v)), inner)
    group = tuple(c.strip() for c in (m["group"] or "").split(",") if c.strip())
    return AggQuery(qid, (m["where"] or "true").strip(), group, Agg(fn, measure), weight=float(weight), relation=m["relation"].lower())


def from_queries(queries: Iterable[AggQuery], measures: dict[str, str] | None = None) -> Workload:
    """Folds queries that differ in id only."""
    count: Counter = Counter()
    for q in queries:
        count[replace(q, qid=0, weight=1.0)] += q.weight
    return Workload(tuple(replace(q, qid=k, weight=w) for k, (q, w) in enumerate(count.items())), measures or {}).normalised()
