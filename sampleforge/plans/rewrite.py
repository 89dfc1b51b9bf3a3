"""Answering a query from a sample where one fits, and exactly where none does."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sampleforge.operators import estimate
from sampleforge.operators.tagging import tag_records
from sampleforge.plans.workload import AggQuery, Workload, parse
from sampleforge.sources.io import Catalog


def on_sample(query: AggQuery, sample_rows: DataFrame, measures: dict[str, str]) -> DataFrame:
    """The query over a sample: its own filter and groups, COUNT(*) as the sum of scale, SUM(y) as that of y * scale."""
    kept = sample_rows.where(query.where)
    size = F.sum("scale")
    if query.agg.fn == "count":
        value = F.coalesce(size, F.lit(0.0))
    else:
        y = F.expr(measures[query.agg.measure])
        total = F.sum(y * F.col("scale"))
        value = total if query.agg.fn == "sum" else total / F.sum(F.when(y.isNotNull(), F.col("scale")))
    return kept.groupBy(*query.group_by).agg(value.alias("answer"))


def on_relation(query: AggQuery, relation: DataFrame, measures: dict[str, str]) -> DataFrame:
    """The query itself, exactly."""
    value = {"count": lambda: F.count("*").cast("double"), "sum": lambda: F.sum(F.expr(measures[query.agg.measure])).cast("double"), "avg": lambda: F.avg(F.expr(measures[query.agg.measure]))}[query.agg.fn]()
    return relation.where(query.where).groupBy(*query.group_by).agg(value.alias("answer"))


def approx_sql(spark: SparkSession, text: str, catalog: Catalog, relations: dict[str, DataFrame], measures: dict[str, str] | None = None, confidence: bool = False) -> DataFrame:
    """The answer of a SQL text with one aggregate, and `approximate`; with `confidence` the estimates with their intervals."""
    query = parse(text, 1, measures=measures or {})
    found = catalog.lookup(query.relation, query.agg.measure)
    if not found:
        known = measures or ({query.agg.measure: query.agg.measure} if query.agg.measure else {})
        return on_relation(query, relations[query.relation], known).withColumn("approximate", F.lit(False))
    sample, known = found
    if confidence:
        w = Workload((query,), known)
        return estimate.intervals(tag_records(sample.rows.drop("tag"), w), w)
    return on_sample(query, sample.rows, known).withColumn("approximate", F.lit(True))


def exists_flag(outer: DataFrame, inner: DataFrame, key: str, inner_key: str, name: str, negated: bool = False) -> DataFrame:
    """outer with a boolean that tells whether inner has its key (or, negated, has it not): what an IN or EXISTS subquery selects,
    for tagging."""
    own = inner.select(F.col(inner_key).alias(key)).distinct().withColumn(name, F.lit(True))
    found = F.coalesce(name, F.lit(False))
    return outer.join(own, key, "left").withColumn(name, ~found if negated else found)


def scalar_flag(outer: DataFrame, scalar: DataFrame, column: str, op: str, name: str) -> DataFrame:
    """outer with a boolean that compares a column with the one value of a scalar subquery (null without a row)."""
    if op not in ("=", "<", ">", "<=", ">=", "<>"):
        raise ValueError(op)
    row = scalar.first()  # one value
    value = F.lit(row[0] if row else None).cast(scalar.schema[0].dataType)
    tests = {"=": lambda c: c == value, "<": lambda c: c < value, ">": lambda c: c > value, "<=": lambda c: c <= value, ">=": lambda c: c >= value, "<>": lambda c: c != value}
    return outer.withColumn(name, F.coalesce(tests[op](F.col(column)), F.lit(False)))
