"""The lifted stratified sample: strata from the workload's regions, sizes by the lifted error model, one scan to draw."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sampleforge.functions.columns import row_hash
from sampleforge.functions.tables import settle, settle_small
from sampleforge.operators import allocate, draw, merge, model, strata
from sampleforge.operators.lifting import LiftParams
from sampleforge.operators.regions import find_regions, prune_regions, region_id, with_frequency
from sampleforge.operators.tagging import tag_records
from sampleforge.plans.workload import Workload


@dataclass
class Sample:
    rows: DataFrame  # source columns, tag, region_id, n, k, scale
    strata: DataFrame
    meta: dict = field(default_factory=dict)
    mapping: DataFrame | None = None  # (region_id, stratum) where regions were merged

    def side_scale(self) -> tuple[DataFrame, DataFrame]:
        """The rows without scale, and (region_id, n, k, scale) apart; they meet again by region_id when a query comes."""
        return self.rows.drop("n", "k", "scale"), self.strata.where("k > 0").select("region_id", "n", "k", (F.col("n") / F.col("k")).alias("scale"))

    def absorb(self, new_rows: DataFrame) -> Sample:
        """The sample after rows were added to the relation: new_rows(region_id, row_hash, tag, ...), tagged like the sample.

        Known strata keep their k (no more than their size): the least hashes of the old sample and the new rows together are
        those of the grown stratum. Rows of merged regions go to their stratum. A region that the sample has never seen
        becomes a stratum of its own, with the sample's rate of its rows and one at least, so that no row is left out.
        """
        rate = self.strata.agg(F.sum("k") / F.sum("n")).first()[0] or 0.0
        new = new_rows
        if self.mapping is not None:
            new = new.join(self.mapping, "region_id", "left").withColumn("region_id", F.coalesce("stratum", "region_id")).drop("stratum")
        more = settle(new.groupBy("region_id").agg(F.count("*").alias("__more")))
        both = self.strata.select("region_id", "n", "k").join(more, "region_id", "full")
        size = F.coalesce("n", F.lit(0)) + F.coalesce("__more", F.lit(0))
        first = F.greatest(F.lit(1), F.ceil(F.round(F.col("__more") * F.lit(rate), 9))).cast("long")
        held = settle(both.select("region_id", size.alias("n"), F.least(size, F.coalesce("k", first)).alias("k")))
        pool = self.rows.drop("n", "k", "scale").unionByName(new, allowMissingColumns=True)
        return Sample(draw.draw(pool, held), held, self.meta | {"absorbed": True}, self.mapping)


def hash_name(relation: str, seed: int) -> str:
    return f"__hash_{relation}_{seed}"


def digits_name(relation: str, seed: int) -> str:
    return f"__digits_{relation}_{seed}"


def with_hash(df: DataFrame, relation: str, seed: int) -> DataFrame:
    """df with row_hash; taken from the column `hash_name` where df holds it."""
    name = hash_name(relation, seed)
    return df.withColumn("row_hash", F.col(name) if name in df.columns else F.expr(row_hash(relation, seed)))


@dataclass
class Strata:
    """A relation cut to strata: all that the sizes of a sample depend on, found once for any number of samples."""

    rows: DataFrame  # the tagged relation with region_id (a stratum's name)
    cells: DataFrame  # one row a stratum: region_id, tag, n, y_*, yy_*, and band where there are any
    workload: Workload
    meta: dict
    h: int
    named: DataFrame | None = None  # key columns, region_id, tag: where rows have the columns that tell regions apart, not the names


def stratify(df: DataFrame, workload: Workload, h: int = 1, band_measure: str | list[str] | None = None, band_method: str = "cum_sqrt_f", cut_if: float = 0.0) -> Strata:
    """Tag, find regions, and cut them to h value bands by a measure, by several (crossed), or by the "dominant" one."""
    return stratify_tagged(tag_records(df, workload), workload, h, band_measure, band_method, cut_if)


def stratify_tagged(tagged: DataFrame, workload: Workload, h: int = 1, band_measure: str | list[str] | None = None, band_method: str = "cum_sqrt_f", cut_if: float = 0.0) -> Strata:
    """stratify, for a relation that has its tags."""
    regions = settle_small(find_regions(tagged, workload))
    meta = _meta(regions, h)
    if h <= 1:
        return Strata(tagged.withColumn("region_id", region_id()), regions, workload, meta, h)
    chosen = strata.dominant_measure(regions, workload) if band_measure == "dominant" else band_measure or next(iter(workload.measures))
    rows = tagged.withColumn("region_id", region_id()).withColumn("band", F.lit(0))
    for m in [chosen] if isinstance(chosen, str) else chosen:
        cut = settle(strata.bands(tagged, regions, m, workload.measures[m], h, band_method, cut_if))
        rows = strata.with_band(rows.withColumnRenamed("band", "__before"), regions, cut, m, workload.measures[m]).withColumn("band", F.col("__before") * h + F.col("band")).drop("__before")
    cells = settle_small(strata.band_strata(rows, workload.measures))
    return Strata(rows.withColumn("region_id", strata.stratum_of_band()).drop("band"), cells, workload, meta, h)


def _meta(regions: DataFrame, h: int) -> dict:
    if (table := getattr(regions, "_held", None)) is not None:
        total, r = sum(table.column("n").to_pylist()), table.num_rows
    else:
        total, r = regions.agg(F.sum("n"), F.count("*")).first()
    return {"method": "lifted", "rows": total or 0, "regions": r, "h": h}


def stratify_counted(rows: DataFrame, named: DataFrame, workload: Workload) -> Strata:
    """stratify_tagged, for rows without tags and counts only: named(key columns, tag, n) has the tags and numbers of the rows by
    the columns that tell them apart. `pick_many` looks regions up as it draws."""
    if workload.measures:
        raise ValueError("counted rows have no measures")
    named = settle(named.withColumn("region_id", region_id()))
    regions = settle_small(named.groupBy("region_id").agg(F.first("tag").alias("tag"), F.sum("n").alias("n")))
    return Strata(rows, regions, workload, _meta(regions, 1), 1, named.drop("n"))


def weigh(own: Strata, params: LiftParams, most_regions: int | None = None, proportional: bool = False) -> DataFrame:
    """The strata with alpha. `most_regions` prunes: strata outside the most important regions weigh nothing. `proportional` is
    the ablation that ignores the model."""
    cells = own.cells
    if proportional or not own.workload.queries:
        return settle(cells.withColumn("alpha", F.pow(F.col("n").cast("double"), F.lit(2))))
    weighed = model.alpha(cells, own.workload, params)
    if most_regions is not None and own.meta["regions"] > most_regions:
        base = F.split("region_id", "#")[0] if own.h > 1 else F.col("region_id")
        whole = cells if own.h <= 1 else cells.groupBy(base.alias("region_id")).agg(F.first("tag").alias("tag"), F.sum("n").alias("n"), *[F.sum(f"y_{m}").alias(f"y_{m}") for m in own.workload.measures])
        used = own.workload.used_measures()
        kept = prune_regions(with_frequency(whole, own.workload), most_regions, "count" if None in used else "sum", None if None in used else used[0])
        weighed = weighed.withColumn("__base", base).join(kept.select(F.col("region_id").alias("__base"), F.lit(True).alias("__keep")), "__base", "left")
        weighed = weighed.withColumn("alpha", F.when(F.col("__keep"), F.col("alpha")).otherwise(0.0)).drop("__keep", "__base")
    return settle(weighed)


def _all_have_rows(got: DataFrame) -> bool:
    if (table := getattr(got, "_held", None)) is not None:
        return all(k or not n for n, k in zip(table.column("n").to_pylist(), table.column("k").to_pylist(), strict=True))
    return got.where("k = 0 and n > 0").isEmpty()


def pick(own: Strata, weighed: DataFrame, k: int, params: LiftParams, merge_how: str = "tag_order", query_order: str = "small_first", min_one: bool = True, relation: str = "lineitem", seed: int = 42) -> Sample:
    """Allocate, merge what would get no row, and draw; see `build`."""
    if own.named is not None:
        return pick_many(own, weighed, k, params, (seed,), merge_how, query_order, min_one, relation)[0]
    meta = own.meta | {"k": k, "seed": seed, "delta": params.delta, "gamma": params.gamma, "merge": merge_how}
    rows = with_hash(own.rows, relation, seed)
    if k >= meta["rows"]:
        whole = own.cells.select("region_id", "n", F.col("n").alias("k"))
        return Sample(rows.join(whole, "region_id").withColumn("scale", F.lit(1.0)), whole, meta)
    got, mapping, count = _allot(own, weighed, k, params, merge_how, query_order, min_one)
    if mapping is None:
        return Sample(draw.draw(rows, got), got, meta | {"strata": count})
    few = own.meta["regions"] * own.h <= draw.BROADCAST_STRATA
    moved = rows.join(F.broadcast(mapping) if few else mapping, "region_id").drop("region_id").withColumnRenamed("stratum", "region_id")
    return Sample(draw.draw(moved, got), got, meta | {"strata": count}, mapping)


def _allot(own: Strata, weighed: DataFrame, k: int, params: LiftParams, merge_how: str, query_order: str, min_one: bool) -> tuple[DataFrame, DataFrame | None, int]:
    """(region_id, n, k) of the strata that are drawn from, (region_id, stratum) where regions were merged, and their number."""
    held = getattr(weighed, "_held", None)
    count = held.num_rows if held is not None else weighed.count()
    if count > k and merge_how == "tag_order":
        mapping = merge.merge_by_tag_order(weighed, k, query_order, banded=own.h > 1)
    else:
        # Strata of coefficient 0 may stay without rows under "none"; elsewhere each gets one where the budget allows.
        first = settle(allocate.allocate(weighed, k, min_one=min_one and count <= k))
        if merge_how == "none" or _all_have_rows(first):
            return first, None, count
        mapping = (merge.merge_nearest if merge_how == "nearest" else merge.merge_residual)(first)
    mapping = settle(mapping)
    got = settle(allocate.allocate(settle(merge.merged_strata(own.cells, mapping, own.workload, params)), k, min_one))
    return got, mapping, got.count()


def pick_many(own: Strata, weighed: DataFrame, k: int, params: LiftParams, seeds: tuple[int, ...], merge_how: str = "tag_order", query_order: str = "small_first", min_one: bool = True, relation: str = "lineitem") -> list[Sample]:
    """The samples that `pick` draws for each seed, from counted rows (`stratify_counted`), which have the digits of each seed's
    hash (`digits_name`): sizes are found once, and one scan keeps the rows that any of the samples may take. A row is looked
    up once, by its key columns, and hashes of the kept rows alone become numbers."""
    meta = [own.meta | {"k": k, "seed": s, "delta": params.delta, "gamma": params.gamma, "merge": merge_how} for s in seeds]
    key = [c for c in own.named.columns if c not in ("region_id", "tag")]
    digits = [digits_name(relation, s) for s in seeds]
    few = own.named.limit(draw.BROADCAST_STRATA + 1).count() <= draw.BROADCAST_STRATA

    def looked_up(named: DataFrame) -> DataFrame:
        return own.rows.join(F.broadcast(named) if few else named, key).drop(*key)

    def hashed(rows: DataFrame, s: int) -> DataFrame:
        number = F.conv(digits_name(relation, s), 16, 10).cast("long")
        return rows.withColumn("row_hash", number).drop(*digits)

    if k >= own.meta["rows"]:
        whole = own.cells.select("region_id", "n", F.col("n").alias("k"))
        return [Sample(hashed(looked_up(own.named), s).join(whole, "region_id").withColumn("scale", F.lit(1.0)), whole, m) for s, m in zip(seeds, meta, strict=True)]
    got, mapping, count = _allot(own, weighed, k, params, merge_how, query_order, min_one)
    named = own.named if mapping is None else own.named.join(mapping, "region_id").drop("region_id").withColumnRenamed("stratum", "region_id")
    bound = got.where("k > 0").select("region_id", draw.share_digits().alias("__under"))
    under = [F.col(d) <= F.col("__under") for d in digits]
    near = settle(looked_up(named.join(bound, "region_id")).where(reduce(Column.__or__, under)).drop("__under"))
    return [Sample(draw.draw(hashed(looked_up(named), s), got, near=hashed(near, s)), got, m | {"strata": count}, mapping) for s, m in zip(seeds, meta, strict=True)]


def build(
    df: DataFrame,
    workload: Workload,
    k: int,
    params: LiftParams = LiftParams(),  # noqa: B008 - frozen
    h: int = 1,
    band_measure: str | list[str] | None = None,
    band_method: str = "cum_sqrt_f",
    cut_if: float = 0.0,
    most_regions: int | None = None,
    merge_how: str = "tag_order",
    query_order: str = "small_first",
    min_one: bool = True,
    relation: str = "lineitem",
    seed: int = 42,
    proportional: bool = False,
) -> Sample:
    """Tag, find regions, cut to value bands (h > 1), weigh, allocate, merge what would get no row, and draw.

    merge_how: "tag_order" (needed when strata outnumber k), "nearest", "residual" or "none" (drops what gets no row).
    k of at least the relation's rows gives the relation itself with scale 1. `proportional` is the ablation that ignores
    the model.
    """
    own = stratify(df, workload, h, band_measure, band_method, cut_if)
    weighed = own.cells.withColumn("alpha", F.lit(0.0)) if k >= own.meta["rows"] else weigh(own, params, most_regions, proportional)
    return pick(own, weighed, k, params, merge_how, query_order, min_one, relation, seed)


def build_multi(relations: dict[str, tuple[DataFrame, Workload]], k: int, params: LiftParams = LiftParams(), seed: int = 42) -> dict[str, Sample]:  # noqa: B008
    """One budget over several relations: coefficients are pooled and allocated in one solve."""
    weighed, tagged = None, {}
    for name, (df, w) in relations.items():
        tagged[name] = with_hash(tag_records(df, w), name, seed).withColumn("region_id", F.concat(F.lit(f"{name}/"), region_id()))
        own = model.alpha(find_regions(tag_records(df, w), w), w, params).select(F.concat(F.lit(f"{name}/"), "region_id").alias("region_id"), "n", "alpha")
        weighed = own if weighed is None else weighed.unionByName(own)
    got = settle(allocate.allocate(settle(weighed), k))
    return {name: Sample(draw.draw(rows, got.where(F.col("region_id").startswith(f"{name}/"))), got.where(F.col("region_id").startswith(f"{name}/")), {"method": "lifted", "k": k, "relation": name}) for name, rows in tagged.items()}


def space_budget(bytes_: int, row_width: int) -> int:
    """Rows that fit a space: a sample stored with its dimensions has wider, so fewer, rows."""
    return max(1, bytes_ // row_width)
