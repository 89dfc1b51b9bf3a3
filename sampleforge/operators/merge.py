"""Merging strata that would get no sample row, so that every record can be drawn and estimates stay unbiased."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sampleforge.functions.tables import settle
from sampleforge.operators.lifting import LiftParams
from sampleforge.operators.model import coefficients, term_name
from sampleforge.operators.regions import elements
from sampleforge.plans.workload import Workload

UNIT = 10**12


def prefix_sum(df: DataFrame, order: list, value: str | list[str], name: str | list[str]) -> DataFrame:
    """df with running sums of columns over a total order, without one task seeing all rows.

    Rows are range-partitioned and written; a window runs inside each range, and the totals of the ranges before (one row a
    range, through the driver) are added.
    """
    spark = df.sparkSession
    values, names = ([value], [name]) if isinstance(value, str) else (value, name)
    ranged = settle(df.repartitionByRange(max(1, int(spark.conf.get("spark.sql.shuffle.partitions"))), *order).withColumn("__part", F.spark_partition_id()))
    totals = sorted(tuple(r) for r in ranged.groupBy("__part").agg(*[F.sum(v) for v in values]).collect())
    kinds = [("double" if dict(df.dtypes)[v] in ("double", "float") else "long") for v in values]
    offsets, run = [], [0.0 if t == "double" else 0 for t in kinds]
    for part, *sums in totals:
        offsets.append((part, *run))
        run = [a + (b or 0) for a, b in zip(run, sums, strict=True)]
    window = Window.partitionBy("__part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    out = ranged
    for i, v in enumerate(values):
        out = out.withColumn(f"__own{i}", F.sum(v).over(window))
    out = out.join(F.broadcast(spark.createDataFrame(offsets, "__part int" + "".join(f", __offset{i} {t}" for i, t in enumerate(kinds)))), "__part")
    for i, n in enumerate(names):
        out = out.withColumn(n, F.col(f"__own{i}") + F.col(f"__offset{i}")).drop(f"__own{i}", f"__offset{i}")
    return out.drop("__part")


def element_ranks(regions: DataFrame, how: str = "small_first") -> DataFrame:
    """(e, rank): elements by the number of rows they select, ties by text."""
    size = elements(regions, "n").groupBy("e").agg(F.sum("n").alias("m"))
    order = [F.asc("m") if how == "small_first" else F.desc("m"), F.asc("e")]
    return size.select("e", F.row_number().over(Window.orderBy(*order)).alias("rank"))  # one row an element, not a record


def sort_keys(regions: DataFrame, how: str = "small_first", most: int = 1_000_000) -> DataFrame:
    """(region_id, sort_key): the ranks of a region's elements, so that regions with like tags stand together."""
    ranks = settle(element_ranks(regions, how))
    few = ranks.limit(most + 1).count() <= most
    met = elements(regions, "region_id").join(F.broadcast(ranks) if few else ranks, "e")
    return met.groupBy("region_id").agg(F.array_join(F.array_sort(F.collect_list(F.lpad(F.col("rank").cast("string"), 6, "0"))), ",").alias("sort_key"))


def merge_by_tag_order(regions: DataFrame, k: int, how: str = "small_first", banded: bool = False) -> DataFrame:
    """(region_id, stratum): regions in the order of their tags, elements ranked by size, cut each time one expected row is full.

    Bands, where there are any, come first in the order. Root coefficients are summed as integers, so every engine and
    partitioning cuts at the same places.
    """
    total = regions.agg(F.sum(F.sqrt("alpha"))).first()[0] or 0.0
    share = F.sqrt("alpha") / F.lit(float(total)) if total else F.col("n") / F.lit(float(regions.agg(F.sum("n")).first()[0] or 1))
    rows = regions.join(sort_keys(regions, how), "region_id", "left").select("region_id", F.coalesce("sort_key", F.lit("~")).alias("sort_key"), F.col("band") if banded else F.lit(0).alias("band"), F.round(share * UNIT).cast("long").alias("w"))
    summed = prefix_sum(rows, ["band", "sort_key", "region_id"], "w", "cum")
    return summed.select("region_id", F.format_string("s%09d", F.expr(f"cast(floor((cum - w) * {k} / {UNIT}) as long)")).alias("stratum"))


def merge_residual(strata: DataFrame) -> DataFrame:
    """(region_id, stratum): all strata without a row form one, with the least host of any row."""
    host = strata.where("k > 0").agg(F.min_by("region_id", F.struct("alpha", "region_id"))).first()[0]
    return strata.select("region_id", F.when(F.col("k") > 0, F.col("region_id")).otherwise(F.lit(host)).alias("stratum"))


def merge_nearest(strata: DataFrame, most: int = 1_000_000) -> DataFrame:
    """(region_id, stratum): each stratum without a row joins the sampled one just before or just after it in the order of tags,
    that which shares more elements (ties: larger k, then smaller id).

    Two candidates a stratum, found by a running count of sampled strata; never pairs of strata that share an element.
    """
    keyed = strata.join(sort_keys(strata), "region_id", "left").select("region_id", F.coalesce("sort_key", F.lit("~")).alias("sort_key"), "k", (F.col("k") > 0).cast("long").alias("__one"))
    placed = settle(prefix_sum(keyed, ["sort_key", "region_id"], "__one", "at"))
    tags = F.split("sort_key", ",")
    hosts = placed.where("k > 0").select("at", F.col("region_id").alias("host"), F.col("k").alias("hk"), tags.alias("hs"))
    few = hosts.limit(most + 1).count() <= most
    zero = placed.where("k = 0").select("region_id", tags.alias("own"), F.explode(F.array("at", F.col("at") + 1)).alias("at"))
    shared = F.when(F.array_contains("own", "~"), 0).otherwise(F.size(F.array_intersect("own", "hs")))
    met = zero.join(F.broadcast(hosts) if few else hosts, "at").groupBy("region_id").agg(F.max_by("host", F.struct(shared.alias("s"), F.col("hk"), F.col("at") * -1)).alias("stratum"))
    return placed.where("k > 0").select("region_id", F.col("region_id").alias("stratum")).unionByName(met)


def merged_strata(regions: DataFrame, mapping: DataFrame, workload: Workload, params: LiftParams) -> DataFrame:
    """(region_id = stratum, n, alpha, y_*): merged sizes and coefficients.

    With inclusion probability p per row and query, a stratum of N rows adds c (N sum(p y**2) - (sum(p y))**2) for each
    term; terms without rows in it have p = gamma throughout. For counts y is 1.
    """
    p, used = params.regularised(), workload.used_measures()
    joined = settle(regions.join(mapping, "region_id"))
    sums = [F.sum(f"y_{m}").alias(f"y_{m}") for m in workload.measures] + [F.sum(f"yy_{m}").alias(f"yy_{m}") for m in workload.measures]
    out = settle(joined.groupBy("stratum").agg(F.sum("n").alias("n"), *sums)).withColumn("alpha", F.lit(0.0))
    if not used:
        return out.withColumnRenamed("stratum", "region_id")
    terms = coefficients(regions, workload, p)
    totals = terms.agg(*[F.sum(term_name(m)) for m in used]).first()
    lift = p.delta - p.gamma

    def spread(py2, py, size):
        return F.greatest(F.lit(0.0), size * py2 - py * py)

    for m, c_all in zip(used, totals, strict=True):
        y, yy = (F.col("n").cast("double"),) * 2 if m is None else (F.col(f"y_{m}").cast("double"), F.col(f"yy_{m}"))
        inside = elements(joined.withColumn("__y", y).withColumn("__yy", yy), "stratum", "__y", "__yy").groupBy("stratum", "e").agg(F.sum("__y").alias("iy"), F.sum("__yy").alias("iyy"))
        inside = inside.join(terms.select("e", F.col(term_name(m)).alias("c")), "e").join(out.select("stratum", F.col("n").cast("double").alias("N"), y.alias("Y"), yy.alias("YY")), "stratum")
        with_rows = spread(p.gamma * F.col("YY") + lift * F.col("iyy"), p.gamma * F.col("Y") + lift * F.col("iy"), F.col("N"))
        without = spread(p.gamma * F.col("YY"), p.gamma * F.col("Y"), F.col("N"))
        own = inside.groupBy("stratum").agg(F.sum(F.col("c") * (with_rows - without)).alias("__own"))
        base = spread(p.gamma * yy, p.gamma * y, F.col("n").cast("double"))
        out = out.join(own, "stratum", "left").withColumn("alpha", F.greatest(F.lit(0.0), F.col("alpha") + (c_all or 0.0) * base + F.coalesce("__own", F.lit(0.0)))).drop("__own")
    return out.withColumnRenamed("stratum", "region_id")
