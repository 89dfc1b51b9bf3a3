"""Earlier samplers to compare with: uniform, weighted by use, outlier split, grouping lattice."""

from __future__ import annotations

import math
import random
from dataclasses import dataclass
from itertools import combinations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sampleforge.functions.tables import settle
from sampleforge.operators import allocate, draw
from sampleforge.operators.draw import SPACE
from sampleforge.operators.lifted import Sample, with_hash
from sampleforge.operators.merge import prefix_sum
from sampleforge.operators.tagging import tag_records
from sampleforge.plans.workload import Workload

def _u():
    """A row's uniform number, from its hash."""
    return (F.col("row_hash") + 0.5) / float(SPACE)


def uniform(df: DataFrame, k: int, relation: str = "lineitem", seed: int = 42) -> Sample:
    """k rows without replacement: the least hashes, found like one stratum's."""
    rows = with_hash(df, relation, seed).withColumn("region_id", F.lit("all"))
    n = df.count()
    strata = df.sparkSession.createDataFrame([("all", n, min(k, n))], "region_id string, n long, k long")
    return Sample(draw.draw(rows, strata), strata, {"method": "uniform", "k": k})


def uniform_bernoulli(df: DataFrame, fraction: float, relation: str = "lineitem", seed: int = 42) -> Sample:
    """Each row with the same probability, by its hash; the size varies."""
    rows = with_hash(df, relation, seed).where(fraction > _u()).withColumn("scale", F.lit(1 / fraction))
    return Sample(rows, None, {"method": "uniform_bernoulli", "fraction": fraction})


def reservoir(df: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """k rows by a reservoir in each partition; partitions keep random keys, so that their reservoirs merge by the k least."""
    schema = T.StructType([*df.schema.fields, T.StructField("reservoir_key", T.DoubleType())])

    def run(batches):
        from pyspark import TaskContext

        rnd, held = random.Random(seed * 1_000_003 + TaskContext.get().partitionId()), None
        for pdf in batches:
            pdf = pdf.assign(reservoir_key=[rnd.random() for _ in range(len(pdf))])
            held = pdf if held is None else pd.concat([held, pdf])
            if len(held) > k:
                held = held.nsmallest(k, "reservoir_key")
        if held is not None:
            yield held

    return df.mapInPandas(run, schema).orderBy("reservoir_key").limit(k)


def weighted(df: DataFrame, workload: Workload, k: int, mode: str = "poisson", relation: str = "lineitem", seed: int = 42) -> Sample:
    """Rows with probability in proportion to how many queries use them; scale is the inverse probability.

    "poisson" accepts each row by itself, with probabilities over 1 capped and the rest raised in turn; "fixed" takes
    exactly the k least of -ln(u) / f. Rows that no query uses are never drawn.
    """
    return pick_weighted(tag_records(df, workload, "count"), k, mode, relation, seed)


def pick_weighted(counted: DataFrame, k: int, mode: str = "poisson", relation: str = "lineitem", seed: int = 42) -> Sample:
    """weighted, for a relation that has its counters of use."""
    rows = with_hash(counted, relation, seed)
    by_use = rows.where("n_uses > 0").groupBy("n_uses").agg(F.count("*").alias("m")).orderBy("n_uses").collect()  # one row a frequency
    sizes = {r["n_uses"]: r["m"] for r in by_use}
    p = _poisson(sizes, k)
    rows = rows.where("n_uses > 0").withColumn("p", p)
    if mode == "fixed":
        rows = _least_keys(rows.withColumn("__key", -F.log(1 - _u()) / F.col("n_uses")), sizes, k)
    else:
        rows = rows.where(F.col("p") > _u())
    return Sample(rows.withColumn("scale", 1 / F.col("p")), None, {"method": "weighted", "k": k, "mode": mode})


def _poisson(sizes: dict[int, int], k: int):
    """The probability of a row by n_uses: in proportion, capped at 1, k in sum over `sizes` rows of each frequency."""
    left, full = float(k), set()
    while True:
        mass = sum(f * m for f, m in sizes.items() if f not in full)
        over = {f for f in sizes if f not in full and mass and left * f / mass >= 1}
        if not over:
            break
        full |= over
        left = k - sum(sizes[f] for f in full)
        if left <= 0:
            break
    return F.when(F.col("n_uses").isin([int(f) for f in full]), 1.0).otherwise(F.lit(max(left, 0.0) / mass if mass else 0.0) * F.col("n_uses"))


def _least_keys(rows: DataFrame, sizes: dict[int, int], k: int) -> DataFrame:
    """The k rows of least __key, an exponential number of rate n_uses: how many lie under a bound is known from the sizes of the
    frequencies, so only about k rows leave the scan."""
    want, lo, hi = k + 4 * math.sqrt(k) + 8, 0.0, 1.0
    for _ in range(100 if want < sum(sizes.values()) else 0):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if sum(m * -math.expm1(f * math.log1p(-mid)) for f, m in sizes.items()) < want else (lo, mid)
    place = 1 - F.exp(-F.col("__key"))  # from 0 to 1, rising with the key
    near = settle(rows.where(place < hi)) if hi < 1 else rows
    if hi < 1 and near.count() < k:
        near, hi = rows, 1.0
    near = near.withColumn("region_id", F.lit("all")).withColumn("k", F.lit(k).cast("long"))
    return draw.cut(near, place / F.lit(hi), ["__key", "row_hash"]).drop("__key", "region_id", "k")


@dataclass
class Ends:
    """The outliers of a relation: those at or below `low` and at or above `high`, each (value, hash); their numbers, and how many
    there are of each frequency of use."""

    low: tuple | None
    high: tuple | None
    below: int
    count: int
    uses: dict[int, int]


def outlier_ends(rows: DataFrame, ko: int) -> tuple[Ends, dict[int, int]]:
    """The Ends of rows(__v, row_hash, n_uses), and how many rows have each n_uses.

    The outliers are the prefix and suffix of the value order whose removal leaves least variance; only the ko rows at either
    end can matter. Approximate quantiles (checked) cut those ends off in one scan; they are ranked by two-level running
    sums, and every split of ko between them is compared. Rows that tie with a bound in value and hash all count.
    """
    spark = rows.sparkSession
    by_use = rows.groupBy("n_uses").agg(F.count("*").alias("m"), F.count("__v").alias("n"), F.sum("__v").alias("s"), F.sum(F.col("__v") * F.col("__v")).alias("q")).collect()  # one row a frequency
    sizes = {r["n_uses"]: r["m"] for r in by_use}
    n, total, squares = sum(r["n"] for r in by_use), sum(r["s"] or 0.0 for r in by_use), sum(r["q"] or 0.0 for r in by_use)
    if not ko or not n:
        return Ends(None, None, 0, 0, {}), sizes
    own = rows.select("__v", "row_hash", "n_uses").where("__v is not null").withColumn("__one", F.lit(1).cast("long")).withColumn("__vv", F.col("__v") * F.col("__v"))
    if n <= ko:
        top = own.agg(F.max(F.struct("__v", "row_hash"))).first()[0]
        return Ends(tuple(top), None, n, n, {r["n_uses"]: r["n"] for r in by_use}), sizes
    near = min(1.0, ko / n + 0.001)
    lo, hi = own.agg(F.percentile_approx("__v", [near, 1 - near], 10_000)).first()[0]
    ends = settle(own.where((F.col("__v") <= lo) | (F.col("__v") >= hi)))
    sides = ends.agg(F.count_if(F.col("__v") <= lo), F.count_if(F.col("__v") >= hi)).first()
    if min(sides) < ko:
        ends, lo, hi = settle(own), math.inf, -math.inf

    def ranked(part, order):
        return settle(prefix_sum(part, order, ["__one", "__v", "__vv"], ["r", "s", "q"]).where(F.col("r") <= ko).select("__v", "row_hash", "r", "s", "q"))

    low, high = ranked(ends.where(F.col("__v") <= lo), ["__v", "row_hash"]), ranked(ends.where(F.col("__v") >= hi), [F.desc("__v"), F.desc("row_hash")])
    a = low.select("r", F.col("s").alias("sa"), F.col("q").alias("qa")).unionByName(spark.createDataFrame([(0, 0.0, 0.0)], "r long, sa double, qa double"))
    b = high.select((ko - F.col("r")).alias("r"), F.col("s").alias("sb"), F.col("q").alias("qb")).unionByName(spark.createDataFrame([(ko, 0.0, 0.0)], "r long, sb double, qb double"))
    left = F.lit(float(n - ko))
    split = a.join(b, "r").withColumn("var", (F.lit(squares) - F.col("qa") - F.col("qb")) / left - F.pow((F.lit(total) - F.col("sa") - F.col("sb")) / left, F.lit(2)))
    best = split.orderBy("var", "r").first()["r"]
    bounds = []
    for part, size, last in ((low, best, F.max), (high, ko - best, F.min)):
        bound = part.where(F.col("r") <= size).agg(last(F.struct("__v", "row_hash"))).first()[0] if size else None
        bounds.append(tuple(bound) if bound else None)
    out = ends.select("n_uses", _beyond(bounds[0], True).alias("l"), _beyond(bounds[1], False).alias("h")).where("l or h")
    found = out.groupBy("n_uses").agg(F.count_if("l").alias("l"), F.count("*").alias("m")).collect()  # one row a frequency
    return Ends(*bounds, sum(r["l"] for r in found), sum(r["m"] for r in found), {r["n_uses"]: r["m"] for r in found}), sizes


def _beyond(bound: tuple | None, low: bool):
    if bound is None:
        return F.lit(False)
    v, h = F.col("__v"), F.col("row_hash")
    return F.coalesce((v < bound[0]) | ((v == bound[0]) & (h <= bound[1])) if low else (v > bound[0]) | ((v == bound[0]) & (h >= bound[1])), F.lit(False))


def outlier_split(df: DataFrame, workload: Workload, k: int, measure_expr: str, share: float = 0.5, relation: str = "lineitem", seed: int = 42) -> Sample:
    """share * k rows are the outliers of a measure, kept with scale 1; a weighted sample of the rest has the other rows.

    Outliers are told from other rows by their value and hash alone (`outlier_bounds`), so nothing is joined and repeated
    rows stay what they are; where equal rows straddle a bound, all of them are outliers and the rest gets fewer rows.
    """
    return pick_outlier_split(tag_records(df, workload, "count"), k, measure_expr, share, relation, seed)


def pick_outlier_split(counted: DataFrame, k: int, measure_expr: str, share: float = 0.5, relation: str = "lineitem", seed: int = 42) -> Sample:
    """outlier_split, for a relation that has its counters of use."""
    rows = with_hash(counted, relation, seed).withColumn("__v", F.expr(measure_expr).cast("double"))
    ends, sizes = outlier_ends(rows, round(k * share))
    left = {f: m - ends.uses.get(f, 0) for f, m in sizes.items() if f}
    out, p = _beyond(ends.low, True) | _beyond(ends.high, False), _poisson({f: m for f, m in left.items() if m}, max(0, k - ends.count))
    kept = rows.withColumn("p", F.when(out, 1.0).when(F.col("n_uses") > 0, p)).where(F.col("p") > F.when(out, 0.0).otherwise(_u()))
    return Sample(kept.withColumn("scale", 1 / F.col("p")).drop("__v"), None, {"method": "outlier_split", "k": k, "outliers": ends.count, "low": ends.below})


def outliers_of(values: list[float], ko: int) -> list[float]:
    """The outlier values by brute force, for tests."""
    own = sorted(values)
    best = min(range(ko + 1), key=lambda a: (_variance(own[a : len(own) - (ko - a)]), a))
    return own[:best] + own[len(own) - (ko - best) :]


def _variance(xs: list[float]) -> float:
    m = sum(xs) / len(xs)
    return sum((x - m) ** 2 for x in xs) / len(xs)


def lattice_allocation(df: DataFrame, groups: list[str], k: int, subsets: str = "all") -> DataFrame:
    """(groups..., n, share, k_raw): every grouping T of the columns gives each of its groups k / m_T rows, spread over the finest
    groups in proportion; a finest group's share is its largest over all T, then all are normalised to k.

    subsets: "all", "house" (no grouping: proportional), "senate" (all columns: even), "basic" (both).
    """
    chosen = {"house": [()], "senate": [tuple(groups)], "basic": [(), tuple(groups)], "all": [c for size in range(len(groups) + 1) for c in combinations(groups, size)]}[subsets]
    finest = df.groupBy(*groups).agg(F.count("*").alias("n"))
    finest = settle(finest)
    shares = []
    out = finest
    for i, t in enumerate(chosen):
        sizes = finest.groupBy(*t).agg(F.sum("n").alias(f"__n{i}"))
        m = sizes.count()
        keys = [F.col(c).eqNullSafe(F.col(f"__{i}_{c}")) for c in t]
        named = sizes.select(*[F.col(c).alias(f"__{i}_{c}") for c in t], f"__n{i}")
        out = out.join(named, keys) if keys else out.crossJoin(F.broadcast(named))  # one row
        shares.append(F.lit(k / m) * F.col("n") / F.col(f"__n{i}"))
    out = out.select(*groups, "n", (F.greatest(*shares) if len(shares) > 1 else shares[0]).alias("share"))
    total = out.agg(F.sum("share")).first()[0] or 1.0
    return out.withColumn("k_raw", F.col("share") * F.lit(k / total))


def grouping_lattice(df: DataFrame, groups: list[str], k: int, subsets: str = "all", relation: str = "lineitem", seed: int = 42) -> Sample:
    """The sample of lattice_allocation; for workloads that group without selecting."""
    name = F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("~")) for c in groups])
    raw = lattice_allocation(df, groups, k, subsets).select(name.alias("region_id"), "n", F.pow("k_raw", F.lit(2)).alias("alpha"))
    got = settle(allocate.allocate(settle(raw), k))
    rows = with_hash(df, relation, seed).withColumn("region_id", name)
    return Sample(draw.draw(rows, got), got, {"method": "grouping_lattice", "k": k, "subsets": subsets})
