"""Value bands: each region cut by a measure so that rows of like value stand together."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sampleforge.operators.regions import region_id

BINS = 64


def bin_of(measure_expr: str, low: str, high: str, bins: int = BINS) -> str:
    """Equal-width bin of a value within its region, text for Spark and DuckDB."""
    return f"cast(least({bins - 1}, case when {high} > {low} then floor(round((cast({measure_expr} as double) - {low}) * {bins} / ({high} - {low}), 9)) else 0 end) as int)"


def bands(tagged: DataFrame, regions: DataFrame, measure: str, expr: str, h: int = 6, method: str = "cum_sqrt_f", cut_if: float = 0.0, bins: int = BINS) -> DataFrame:
    """(region_id, bin, band): where each bin of each region's histogram falls.

    "cum_sqrt_f" cuts the running sum of root frequencies evenly (near-optimal for a given number of bands), "width" the
    range, "quantile" the count. Regions whose coefficient of variation is under `cut_if` stay whole.
    """
    y = F.coalesce(F.expr(expr), F.lit(0))
    held = regions.select("region_id", "n", F.col(f"lo_{measure}").alias("lo"), F.col(f"hi_{measure}").alias("hi"), F.col(f"y_{measure}").cast("double").alias("y"), F.col(f"yy_{measure}").alias("yy"))
    rows = tagged.select(region_id().alias("region_id"), y.alias("v")).join(held.select("region_id", "lo", "hi"), "region_id")
    hist = rows.groupBy("region_id", F.expr(bin_of("v", "lo", "hi", bins)).alias("bin")).agg(F.count("*").alias("f"))
    by = Window.partitionBy("region_id")  # at most `bins` rows
    run = by.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    size = {"cum_sqrt_f": F.sqrt("f"), "quantile": F.col("f").cast("double"), "width": F.lit(1.0)}[method]
    if method == "width":
        place = F.floor(F.round(h * F.col("bin") / F.lit(float(bins)), 9))
    else:
        cum, total = F.sum(size).over(run) - size / 2, F.sum(size).over(by)
        place = F.floor(F.round(h * cum / total, 9))
    out = hist.withColumn("band", F.least(F.lit(h - 1), place).cast("int"))
    if cut_if > 0:
        mean = F.col("y") / F.col("n")
        spread = F.sqrt(F.greatest(F.lit(0.0), F.col("yy") / F.col("n") - mean * mean)) / F.abs(mean)
        out = out.join(held.select("region_id", spread.alias("cv")), "region_id").withColumn("band", F.when(F.coalesce("cv", F.lit(0.0)) >= cut_if, F.col("band")).otherwise(0)).drop("cv")
    return out.select("region_id", "bin", "band")


def with_band(tagged: DataFrame, regions: DataFrame, cut: DataFrame, measure: str, expr: str, bins: int = BINS, most: int = 1_000_000) -> DataFrame:
    """tagged rows with region_id and band; the lookup is broadcast up to `most` bins, else joined by shuffle."""
    few = cut.limit(most + 1).count() <= most
    hint = F.broadcast if few else (lambda x: x)
    held = regions.select("region_id", F.col(f"lo_{measure}").alias("__lo"), F.col(f"hi_{measure}").alias("__hi"))
    named = tagged if "region_id" in tagged.columns else tagged.withColumn("region_id", region_id())
    rows = named.join(hint(held), "region_id").withColumn("bin", F.expr(bin_of(f"coalesce({expr}, 0)", "__lo", "__hi", bins)))
    return rows.join(hint(cut), ["region_id", "bin"]).drop("__lo", "__hi", "bin")


def dominant_measure(regions: DataFrame, workload) -> str:
    """The measure whose spread inside regions is largest against its total, weighted by the queries that use it."""
    names = list(workload.measures)
    inside = [(F.sum(F.col(f"yy_{m}") - F.pow(F.col(f"y_{m}").cast("double"), F.lit(2)) / F.col("n")) / F.pow(F.sum(F.col(f"y_{m}").cast("double")), F.lit(2))).alias(m) for m in names]
    spread = regions.agg(*inside).first()
    weight = {m: sum(workload.terms(m).values()) for m in names}
    return max(names, key=lambda m: (weight[m] * (spread[m] or 0.0), m))


def band_strata(banded: DataFrame, measures: dict[str, str]) -> DataFrame:
    """Statistics by (region, band), in the columns that regions have; region_id becomes region and band in one text."""
    aggs = [F.first("tag").alias("tag"), F.first("band").alias("band"), F.count("*").alias("n")]
    for name, expr in measures.items():
        y = F.coalesce(F.expr(expr), F.lit(0))
        aggs += [F.sum(y).alias(f"y_{name}"), F.sum(y.cast("double") * y).alias(f"yy_{name}"), F.min(y).alias(f"lo_{name}"), F.max(y).alias(f"hi_{name}"), F.sum(F.abs(y)).alias(f"abs_{name}")]
    return banded.withColumn("region_id", stratum_of_band()).groupBy("region_id").agg(*aggs)


def stratum_of_band():
    return F.concat("region_id", F.lit("#"), F.col("band").cast("string"))
