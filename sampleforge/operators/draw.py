"""Drawing a stratified sample in one scan."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from sampleforge.functions.tables import settle

BROADCAST_STRATA = 1_000_000
SPACE = 1 << 60
CELLS = 4096  # cells of a stratum's histogram of hashes


def cut(near: DataFrame, place: Column, order: list, few: bool = True, cells: int = CELLS) -> DataFrame:
    """The k rows first in `order` of every stratum of near(region_id, k, ...); all of a stratum that has no more.

    `place` is where a row stands in its stratum, from 0 to 1, and rises with the order. A histogram of up to `cells` cells a
    stratum tells in which cell the k-th row lies; rows of the cells before are in, and only the rows of that cell are ranked, so
    a task ranks k / cells rows where a full ranking would sort k.
    """
    width = F.least(F.lit(cells), F.greatest(F.lit(1), F.ceil(F.col("k") / 16))).cast("long")
    rows = near.withColumn("__cell", F.least(width - 1, F.floor(place * width).cast("long")))
    hist = rows.groupBy("region_id", "__cell").agg(F.count("*").alias("__m"), F.first("k").alias("__k"))
    run = F.sum("__m").over(Window.partitionBy("region_id").orderBy("__cell").rowsBetween(Window.unboundedPreceding, 0))  # at most `cells` rows
    last = hist.withColumn("__run", run).where("__run >= __k and __run - __m < __k")
    last = last.select("region_id", F.col("__cell").alias("__cut"), (F.col("__k") - F.col("__run") + F.col("__m")).alias("__need"))
    met = rows.join(F.broadcast(last) if few else last, "region_id", "left")
    before = met.where("__cut is null or __cell < __cut")
    ranked = met.where("__cell = __cut").withColumn("__rank", F.row_number().over(Window.partitionBy("region_id").orderBy(*order))).where("__rank <= __need")
    return before.unionByName(ranked.drop("__rank")).drop("__cell", "__cut", "__need")


def share() -> Column:
    """The part of the space of hashes under which a stratum (n, k) all but surely has its k rows."""
    return F.least(F.lit(1.0), (F.col("k") + 4 * F.sqrt(F.col("k").cast("double")) + 8) / F.col("n"))


def share_digits() -> Column:
    """No less than that part, as the digits of a hash (`digits60`); past all digits where it is nearly the whole space."""
    least = F.ceil(share() * F.lit(float(SPACE))).cast("long") + 4096  # doubles are 128 apart there
    return F.when(share() > 0.99, F.lit("g")).otherwise(F.lpad(F.lower(F.hex(least)), 15, "0"))


def draw(rows: DataFrame, strata: DataFrame, broadcast_rows: int = BROADCAST_STRATA, near: DataFrame | None = None) -> DataFrame:
    """The k rows of least `row_hash` of every stratum: rows(region_id, row_hash, ...), strata(region_id, n, k).

    A row is dropped in the scan unless its hash is under (k + 4 sqrt(k) + 8) / n of the space; about k rows are written. Where
    a stratum keeps at least k rows below that, its k least are among them, so the result is that of a full ranking; strata
    that fall short (a chance of some 1e-5 each) are scanned again without the filter. No task holds a stratum (`cut`).
    Adds n, k, scale. `near` holds at least the rows under that bound, for callers that have them; then `rows` is scanned for
    strata that fall short only.
    """
    held = strata.where("k > 0").select("region_id", "n", "k")
    own = getattr(strata, "_held", None)
    few = (own.num_rows if own is not None else held.limit(broadcast_rows + 1).count()) <= broadcast_rows
    joined = rows.join(F.broadcast(held) if few else held, "region_id")
    scanned = joined if near is None else near.join(F.broadcast(held) if few else held, "region_id")
    near = settle(scanned.withColumn("__part", share()).where(F.col("row_hash") < F.col("__part") * F.lit(float(SPACE))))
    got = near.groupBy("region_id").agg(F.count("*").alias("__got"))
    short = held.join(got, "region_id", "left").where("coalesce(__got, 0) < k").select("region_id")
    if not short.isEmpty():
        again = joined.join(short, "region_id", "left_semi").withColumn("__part", F.lit(1.0))
        near = settle(near.join(short, "region_id", "left_anti").unionByName(again))
    out = cut(near, F.col("row_hash") / (F.col("__part") * F.lit(float(SPACE))), ["row_hash"], few)
    return out.withColumn("scale", F.col("n") / F.col("k")).drop("__part")


def draw_many(rows: DataFrame, allocations: DataFrame) -> DataFrame:
    """Nested samples for many allocations in one pass: allocations(gp, region_id, n, k). The widest sample of each stratum is
    drawn once, and each allocation keeps its own least rows of it."""
    most = allocations.groupBy("region_id").agg(F.max("n").alias("n"), F.max("k").alias("k"))
    widest = settle(draw(rows, most).withColumnRenamed("k", "__most").drop("n", "scale"))
    met = widest.join(allocations.where("k > 0"), "region_id").withColumn("__name", F.col("region_id")).withColumn("region_id", F.concat(F.col("gp").cast("string"), F.lit("/"), "region_id"))
    part = F.least(F.lit(1.0), (F.col("__most") + 4 * F.sqrt(F.col("__most").cast("double")) + 8) / F.col("n"))
    out = cut(met, F.least(F.lit(1.0), F.col("row_hash") / (part * F.lit(float(SPACE)))), ["row_hash"], few=False)
    return out.withColumn("region_id", F.col("__name")).withColumn("scale", F.col("n") / F.col("k")).drop("__name", "__most")
