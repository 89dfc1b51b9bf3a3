"""Estimates and confidence intervals from samples, exact answers, and the errors between them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.operators.regions import elements
from sampleforge.plans.workload import Workload


def _kinds(spark, workload: Workload) -> DataFrame:
    return spark.createDataFrame([(q.qid, q.agg.fn, q.agg.measure) for q in workload.queries], "qid int, fn string, measure string")


def _pick(workload: Workload, count: str, total):
    """The answer of a query's own kind, from a count and the total of each measure."""
    out = F.when(F.col("fn") == "count", F.col(count).cast("double"))
    for m in workload.measures:
        t = F.col(total(m)).cast("double")
        out = out.when((F.col("fn") == "sum") & (F.col("measure") == m), t).when((F.col("fn") == "avg") & (F.col("measure") == m), t / F.col(count))
    return out


def exact_from_regions(regions: DataFrame, workload: Workload, by: tuple[str, ...] = ()) -> DataFrame:
    """(by..., qid, e, exact): the true answer of every query, or of each of its groups, from the region table: no second scan."""
    sums = [F.sum(f"y_{m}").alias(f"y_{m}") for m in workload.measures]
    own = elements(regions, *by, "n", *[f"y_{m}" for m in workload.measures]).groupBy(*by, "qid", "e").agg(F.sum("n").alias("n"), *sums)
    return own.join(F.broadcast(_kinds(regions.sparkSession, workload)), "qid").select(*by, "qid", "e", _pick(workload, "n", lambda m: f"y_{m}").alias("exact"))


def _by_tag(rows: DataFrame, size, workload: Workload, by: tuple[str, ...] = ()) -> DataFrame:
    """Sums by tag, so that rows are not multiplied by the queries that use them."""
    measures = [F.sum(F.coalesce(F.expr(x), F.lit(0)) * size).alias(f"y_{m}") for m, x in workload.measures.items()]
    return rows.groupBy(*by, "tag").agg(F.sum(size).alias("n"), *measures)


def exact(tagged: DataFrame, workload: Workload) -> DataFrame:
    """The same from tagged records, in one scan: one aggregation by tag, one of the tags' elements."""
    return exact_from_regions(_by_tag(tagged, F.lit(1), workload), workload)


def estimate(sample: DataFrame, workload: Workload, by: tuple[str, ...] = ()) -> DataFrame:
    """(by..., qid, e, est): COUNT as the sum of scale, SUM as that of y * scale, AVG as their ratio; groups without a row are
    absent. `by` columns tell several samples apart."""
    return exact_from_regions(_by_tag(sample, F.col("scale"), workload, by), workload, by).withColumnRenamed("exact", "est")


def intervals(sample: DataFrame, workload: Workload, z: float = 1.959964, singleton: str = "model", gamma_like: float = 0.5) -> DataFrame:
    """(qid, e, est, stderr, lo, hi) for COUNT and SUM queries, and AVG by the delta method.

    Per stratum the population column z (y where the query selects the row, else 0) adds n**2 (1 - k/n) s**2 / k; rows outside the
    query count as zeros through k. A stratum with one row has no spread of its own: "model" takes z**2 p (1 - p) with
    p = `gamma_like`, "zero" nothing, and "collapse" sets it beside the next such strata in the order of ids and takes the
    spread of their totals (two together, three where their number is odd; one alone as in "model").
    """
    ys = [(m, F.coalesce(F.expr(x), F.lit(0)).cast("double")) for m, x in workload.measures.items()]
    rows = elements(sample.select("tag", "region_id", "n", "k", *[y.alias(f"y_{m}") for m, y in ys]), "region_id", "n", "k", *[f"y_{m}" for m, _ in ys])
    aggs = [F.count("*").cast("double").alias("s")]
    for m, _ in ys:
        aggs += [F.sum(f"y_{m}").alias(f"s_{m}"), F.sum(F.col(f"y_{m}") * F.col(f"y_{m}")).alias(f"ss_{m}")]
    by = rows.groupBy("qid", "e", "region_id", "n", "k").agg(*aggs)
    if singleton == "collapse":
        by = by.join(_collapsed(sample), "region_id", "left")
    k, n = F.col("k").cast("double"), F.col("n").cast("double")

    def moment(a, b, ab):  # covariance of the totals of two columns, from their sums and the sum of their product
        s = (ab - a * b / k) / (k - 1)
        one = F.lit(0.0) if singleton == "zero" else ab * gamma_like * (1 - gamma_like)
        if singleton == "collapse":
            one = F.when(F.col("__mates").isNull(), one).otherwise(0.0)
        return F.when(n <= k, 0.0).otherwise(n * n * (1 - k / n) * F.when(k > 1, s).otherwise(one) / k)

    c = F.col("s")
    parts = [F.sum(n / k * c).alias("est_n"), F.sum(moment(c, c, c)).alias("var_n")]
    for m, _ in ys:
        y, yy = F.col(f"s_{m}"), F.col(f"ss_{m}")
        parts += [F.sum(n / k * y).alias(f"est_{m}"), F.sum(moment(y, y, yy)).alias(f"var_{m}"), F.sum(moment(y, c, y)).alias(f"cov_{m}")]
    whole = by.groupBy("qid", "e").agg(*parts)
    if singleton == "collapse":
        whole = _add_collapsed(whole, by, [m for m, _ in ys])
    whole = whole.join(F.broadcast(_kinds(sample.sparkSession, workload)), "qid")
    est, var = F.when(F.col("fn") == "count", F.col("est_n")), F.when(F.col("fn") == "count", F.col("var_n"))
    for m, _ in ys:
        total, size = F.col(f"est_{m}"), F.col("est_n")
        ratio = total / size
        est = est.when((F.col("measure") == m) & (F.col("fn") == "sum"), total).when((F.col("measure") == m) & (F.col("fn") == "avg"), ratio)
        v = (F.col(f"var_{m}") - 2 * ratio * F.col(f"cov_{m}") + ratio * ratio * F.col("var_n")) / (size * size)
        var = var.when((F.col("measure") == m) & (F.col("fn") == "sum"), F.col(f"var_{m}")).when((F.col("measure") == m) & (F.col("fn") == "avg"), v)
    out = whole.select("qid", "e", est.alias("est"), F.sqrt(F.greatest(F.lit(0.0), var)).alias("stderr"))
    return out.withColumn("lo", F.col("est") - z * F.col("stderr")).withColumn("hi", F.col("est") + z * F.col("stderr"))


def _collapsed(sample: DataFrame) -> DataFrame:
    """(region_id, __set, __mates): sampled strata of one row out of several, set together in the order of their ids."""
    from sampleforge.operators.merge import prefix_sum

    single = sample.where("k = 1 and n > 1").select("region_id").distinct().withColumn("__one", F.lit(1).cast("long"))
    ranked = prefix_sum(single, ["region_id"], "__one", "__rank")
    count = ranked.count()
    last = max(0, count // 2 - 1)
    size = F.when(F.col("__set") == last, count - 2 * last).otherwise(2)
    own = ranked.select("region_id", F.least(F.floor((F.col("__rank") - 1) / 2), F.lit(last)).cast("long").alias("__set")).withColumn("__mates", size)
    return own.where("__mates > 1")


def _add_collapsed(whole: DataFrame, by: DataFrame, measures: list[str]) -> DataFrame:
    """whole with the variances and covariances of the strata set together added."""
    totals = {"n": F.col("n") * F.col("s"), **{m: F.col("n") * F.col(f"s_{m}") for m in measures}}
    pairs = [("n", "n", "var_n")] + [x for m in measures for x in ((m, m, f"var_{m}"), (m, "n", f"cov_{m}"))]
    own = by.where("__mates is not null").select("qid", "e", "__set", "__mates", *[t.alias(f"__t_{c}") for c, t in totals.items()])
    cells = own.groupBy("qid", "e", "__set", "__mates").agg(*[F.sum(f"__t_{c}").alias(f"__s_{c}") for c in totals], *[F.sum(F.col(f"__t_{a}") * F.col(f"__t_{b}")).alias(f"__p_{x}") for a, b, x in pairs])
    part = [F.sum(F.col("__mates") / (F.col("__mates") - 1) * (F.col(f"__p_{x}") - F.col(f"__s_{a}") * F.col(f"__s_{b}") / F.col("__mates"))).alias(f"__{x}") for a, b, x in pairs]
    out = whole.join(cells.groupBy("qid", "e").agg(*part), ["qid", "e"], "left")
    for _, _, x in pairs:
        out = out.withColumn(x, F.col(x) + F.coalesce(f"__{x}", F.lit(0.0))).drop(f"__{x}")
    return out


def align(exact_: DataFrame, est: DataFrame, labels: list[tuple] | None = None, by: tuple[str, ...] = ()) -> DataFrame:
    """Truth beside estimates; a group that the sample misses is estimated as 0. `labels` lists the samples that `by` tells apart."""
    truth = exact_
    if by:
        named = F.array(*[F.struct(*[F.lit(x).alias(c) for c, x in zip(by, row, strict=True)]) for row in labels])
        truth = exact_.withColumn("__s", F.explode(named)).select(*[F.col(f"__s.{c}") for c in by], "qid", "e", "exact")
    return truth.join(est.select(*by, "qid", "e", "est"), [*by, "qid", "e"], "left").withColumn("est", F.coalesce("est", F.lit(0.0)))


def query_errors(aligned: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """(by..., qid, rel_err, sq_err, groups, zero_groups): mean over a query's groups of |y - y'| / |y| and of its square; groups
    whose truth is 0 have no relative error and are counted apart."""
    rel = F.when(F.col("exact") != 0, F.abs(F.col("exact") - F.col("est")) / F.abs("exact"))
    return aligned.groupBy(*by, "qid").agg(F.avg(rel).alias("rel_err"), F.avg(rel * rel).alias("sq_err"), F.count(rel).alias("groups"), F.count_if(F.col("exact") == 0).alias("zero_groups"))


def workload_errors(errors: DataFrame, workload: Workload, by: tuple[str, ...] = ()) -> DataFrame:
    """One row (for each sample that `by` tells apart): l1 (mean relative error), mse and rmse (by weight), linf, queries."""
    w = errors.sparkSession.createDataFrame([(q.qid, q.weight) for q in workload.normalised().queries], "qid int, w double")
    joined = errors.join(F.broadcast(w), "qid").where("rel_err is not null")
    mse = F.sum(F.col("w") * F.col("sq_err")) / F.sum("w")
    return joined.groupBy(*by).agg(F.avg("rel_err").alias("l1"), mse.alias("mse"), F.sqrt(mse).alias("rmse"), F.max("rel_err").alias("linf"), F.count("*").alias("queries"))


def uniform_variance(df: DataFrame, column: str, k: int) -> float:
    """Squared error of a mean from k uniform rows with replacement: S**2 / k."""
    return (df.agg(F.var_pop(column)).first()[0] or 0.0) / k


def coverage(exact_: DataFrame, bounds: DataFrame) -> DataFrame:
    """(qid, covered, width): whether intervals hold the truth."""
    met = bounds.join(exact_, ["qid", "e"])
    return met.groupBy("qid").agg(F.avg(F.col("exact").between(F.col("lo"), F.col("hi")).cast("double")).alias("covered"), F.avg(F.col("hi") - F.col("lo")).alias("width"))
