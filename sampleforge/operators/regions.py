"""Fundamental regions: the classes of records that exactly the same queries use."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.operators.tagging import LONG_TAG
from sampleforge.plans.workload import Workload


def region_id():
    return F.when(F.length("tag") > LONG_TAG, F.md5("tag")).otherwise(F.col("tag"))


def find_regions(tagged: DataFrame, workload: Workload, representative: bool = False) -> DataFrame:
    """(region_id, tag, n, and for each measure m: y_m, yy_m, lo_m, hi_m, abs_m), one row a region.

    One partial and one final aggregation; what is shuffled is at most tasks times regions, whatever the skew. With
    `representative`, the region's row of least `row_hash` comes along as struct `rep`.
    """
    aggs = [F.first("tag").alias("tag"), F.count("*").alias("n")]
    for name, expr in workload.measures.items():
        y = F.coalesce(F.expr(expr), F.lit(0))
        aggs += [F.sum(y).alias(f"y_{name}"), F.sum(y.cast("double") * y).alias(f"yy_{name}"), F.min(y).alias(f"lo_{name}"), F.max(y).alias(f"hi_{name}"), F.sum(F.abs(y)).alias(f"abs_{name}")]
    if representative:
        aggs.append(F.min_by(F.struct(*[c for c in tagged.columns if c != "tag"]), "row_hash").alias("rep"))
    return tagged.withColumn("region_id", region_id()).groupBy("region_id").agg(*aggs)


def elements(regions: DataFrame, *keep: str) -> DataFrame:
    """One row for each element of each tag: the columns kept, e and qid."""
    out = regions.where("tag <> ''").select(*keep, F.explode(F.split("tag", ",")).alias("e"))
    return out.withColumn("qid", F.substring("e", 1, 4).cast("int"))


def element_weights(regions: DataFrame, weights: dict[int, float]) -> DataFrame:
    """(e, qid, w): a query's weight, shared evenly by its groups."""
    spark = regions.sparkSession
    own = spark.createDataFrame(list(weights.items()), "qid int, w double")
    distinct = elements(regions).distinct()
    groups = distinct.groupBy("qid").agg(F.count("*").alias("g"))
    return distinct.join(groups, "qid").join(F.broadcast(own), "qid").select("e", "qid", (F.col("w") / F.col("g")).alias("w"))


def with_frequency(regions: DataFrame, workload: Workload) -> DataFrame:
    """regions with f, the summed weight of the elements in the tag."""
    weights = element_weights(regions, {q.qid: q.weight for q in workload.normalised().queries})
    f = elements(regions, "region_id").join(weights.select("e", "w"), "e").groupBy("region_id").agg(F.sum("w").alias("f"))
    return regions.join(f, "region_id", "left").withColumn("f", F.coalesce("f", F.lit(0.0)))


def importance(kind: str = "count", measure: str | None = None, freq_power: int = 1):
    """Column: f**2 n**2 for counts; f**freq_power * Y**2 for sums (the source prints power 1; the count form suggests 2)."""
    if kind == "count":
        return F.pow("f", F.lit(2)) * F.pow("n", F.lit(2))
    return F.pow("f", F.lit(freq_power)) * F.pow(F.col(f"y_{measure}").cast("double"), F.lit(2))


def prune_regions(regions: DataFrame, most: int, kind: str = "count", measure: str | None = None, freq_power: int = 1) -> DataFrame:
    """The `most` regions of greatest importance (ties by id)."""
    return regions.withColumn("importance", importance(kind, measure, freq_power)).orderBy(F.desc("importance"), "region_id").limit(most)


def prune_share(regions: DataFrame, share: float, kind: str = "count", measure: str | None = None) -> DataFrame:
    """The fewest regions, from the most important down (ties by id), that hold `share` of all importance."""
    from sampleforge.operators.merge import prefix_sum

    weighed = regions.withColumn("importance", importance(kind, measure))
    total = weighed.agg(F.sum("importance")).first()[0] or 0.0
    ranked = prefix_sum(weighed, [F.desc("importance"), "region_id"], "importance", "__run")
    return ranked.where(F.round(F.col("__run") - F.col("importance"), 6) < share * total).drop("__run")


def region_bound(queries: int, rows: int) -> int:
    """No workload without groups has more regions than this."""
    return min(2**queries, rows)


def count_regions(tagged: DataFrame, approx: bool = False) -> int:
    own = tagged.select("tag")
    return own.agg(F.approx_count_distinct("tag") if approx else F.countDistinct("tag")).first()[0]


def incidence_by_predicate(regions_rep: DataFrame, workload: Workload) -> DataFrame:
    """(qid, region_id) by testing each query's own condition on each region's representative; checks the tags."""
    out = None
    for q in workload.queries:
        own = regions_rep.select("region_id", "rep.*").where(q.where).select(F.lit(q.qid).alias("qid"), "region_id")
        out = own if out is None else out.unionByName(own)
    return out
