"""Reading relations and logs, writing samples, and a catalogue of the samples at hand."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sampleforge.operators.lifted import Sample


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, kind: str = "parquet") -> DataFrame:
    """A relation, read with only the columns asked for."""
    suffix = {"parquet": "parquet", "csv": "csv", "json": "json", "orc": "orc"}[kind]
    reader = spark.read.option("header", "true").option("inferSchema", "true") if kind == "csv" else spark.read
    df = reader.format(kind).load(f"{sf_dir}/{name}.{suffix}")
    return df.select(*columns) if columns else df


def load_log(spark: SparkSession, path: str) -> DataFrame:
    """A query log, one query a line."""
    return spark.read.text(path)


def save_sample(sample: Sample, path: str, mode: str = "overwrite", per_file: int = 5_000_000) -> None:
    """Rows by stratum (so that readers can skip), strata, and a manifest."""
    rows = sample.rows.sortWithinPartitions("region_id") if "region_id" in sample.rows.columns else sample.rows
    rows.write.mode(mode).option("maxRecordsPerFile", per_file).parquet(f"{path}/rows")
    if sample.strata is not None:
        sample.strata.write.mode(mode).parquet(f"{path}/strata")
    spark = sample.rows.sparkSession
    spark.createDataFrame([(json.dumps(sample.meta | {"strata_table": sample.strata is not None}),)], "value string").coalesce(1).write.mode(mode).text(f"{path}/manifest")


def load_sample(spark: SparkSession, path: str) -> Sample:
    meta = json.loads(spark.read.text(f"{path}/manifest").first()["value"])
    return Sample(spark.read.parquet(f"{path}/rows"), spark.read.parquet(f"{path}/strata") if meta.pop("strata_table") else None, meta)


class Catalog:
    """Samples by relation; lookup gives the one of most rows that knows the measures asked for."""

    def __init__(self):
        self.held: dict[str, list[tuple[Sample, dict[str, str], set[str]]]] = {}

    def register(self, relation: str, sample: Sample, measures: dict[str, str], exact_only: set[str] = frozenset()) -> None:
        self.held.setdefault(relation, []).append((sample, measures, set(exact_only)))

    def lookup(self, relation: str, measure: str | None = None) -> tuple[Sample, dict[str, str]] | None:
        fit = [(s, m) for s, m, exact in self.held.get(relation, []) if measure is None or (measure in m and measure not in exact)]
        return max(fit, key=lambda x: x[0].meta.get("k", 0), default=None)


def parse_props(events: DataFrame) -> DataFrame:
    """events with k, the number in their JSON properties."""
    return events.withColumn("k", F.get_json_object("props", "$.k").cast("long"))
