"""The experiment workloads: error of every method against sampling fraction, skew, overlap, workload size and parameters.

Facts are lineitem with Zipf-skewed prices and foreign keys, joined to part and supplier; queries select on nine columns of the three
tables and group by three. A ship date is grouped by its year (at the sizes at hand a day has a few dozen rows). The first half of
a workload trains, the second tests. All samples of an experiment are told apart by columns and judged in one pass.
"""

from __future__ import annotations

import re
import time
from concurrent.futures import ThreadPoolExecutor
from contextlib import contextmanager
from dataclasses import replace
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from sampleforge.functions.columns import key_place, price_cell, row_digits, row_hash, row_key, skewed_key, with_skewed_price
from sampleforge.functions.tables import settle, shared_root
from sampleforge.operators import baselines, estimate, lifted, summary
from sampleforge.operators.lifted import digits_name, hash_name
from sampleforge.operators.lifting import LiftParams
from sampleforge.operators.regions import count_regions
from sampleforge.operators.tagging import TagStore, flag_words, join_dims, tag_records, tag_words, with_codes
from sampleforge.plans.workload import Agg, Join, Workload
from sampleforge.sources.workgen import GROUPS, JOINS, SELECTIONS, WIDE_GROUPS, WIDE_SELECTIONS, Shape, generate

COLUMNS = tuple(SELECTIONS)
SELECTING = Shape(columns=COLUMNS, snap=None)
COUNTS = replace(SELECTING, groups=True, group_columns=GROUPS)
SUMS = replace(COUNTS, agg=Agg("sum", "price"))
GROUPS_ONLY = replace(COUNTS, selections=False)
WIDE = Shape(columns=WIDE_SELECTIONS, snap=8, groups=True, group_columns=WIDE_GROUPS, per_query=5, least_selections=2, least_groups=3)
PRICE = {"price": "skewed_cents"}
OUT = "experiment string, method string, x double, split string, l1 double, rmse double, queries long"
SEEDS = (1, 2)
AT_ONCE = 4  # samples drawn at the same time
# Parts of the text that lineitem's rows are hashed by which no skew changes.
HELD = {"__head": "l_orderkey, l_linenumber", "__tail": "cast(cast(l_shipdate as date) as string), cast(round(l_extendedprice * 100) as bigint)"}
BROADCAST_ROWS = 2_000_000  # of a dimension's few columns; larger ones are joined by shuffle


def facts(spark, sf_dir: str, z: float) -> DataFrame:
    """lineitem with skewed prices and keys, joined to both dimensions; written once, since every sample of an experiment reads it."""
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    parts, suppliers = read("part"), read("supplier")
    df = with_skewed_price(read("lineitem"), z)
    df = df.withColumn("l_partkey", skewed_key("l_partkey", parts.count(), z)).withColumn("l_suppkey", skewed_key("l_suppkey", suppliers.count(), z))
    df = df.withColumn("l_shipyear", F.year("l_shipdate"))
    return _spread(join_dims(df, {"part": parts, "supplier": suppliers}, _joined(JOINS.values())))


class Ground:
    """What the facts of every skew share, for sweeps over it: lineitem's hashes for prices and keys, group codes, and of the
    dimensions the columns that queries read. Written once; the facts of a skew are then a lookup and two joins, which no one
    writes."""

    def __init__(self, spark, sf_dir: str):
        read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
        self.dims = _dims(read)
        self.sizes = {t: d.count() for t, d in self.dims.items()}
        df = read("lineitem").withColumn("l_shipyear", F.year("l_shipdate")).withColumn("__cell", price_cell())
        df = df.withColumns({f"__place_{t}": key_place(j.fact_key) for t, j in JOINS.items()})
        codes = settle(with_codes(df.select(*GROUPS).distinct(), GROUPS).withColumnsRenamed({c: f"__own_{c}" for c in GROUPS}))
        few = codes.count() <= BROADCAST_ROWS
        met = df.join(F.broadcast(codes) if few else codes, reduce(Column.__and__, [df[c].eqNullSafe(codes[f"__own_{c}"]) for c in GROUPS]))
        self.rows = _spread(met.drop(*[f"__own_{c}" for c in GROUPS]))

    def facts(self, z: float) -> DataFrame:
        df = with_skewed_price(self.rows, z)
        df = df.withColumns({j.fact_key: skewed_key(j.fact_key, self.sizes[t], z, F.col(f"__place_{t}")) for t, j in JOINS.items()})
        dims = {t: F.broadcast(d) if self.sizes[t] <= BROADCAST_ROWS else d for t, d in self.dims.items()}
        return join_dims(df, dims, _joined(JOINS.values())).drop(*[f"__place_{t}" for t in JOINS])


class CountGround:
    """Ground for sweeps that count and sample, whose facts no skew writes. Written once are, of lineitem, the columns that
    queries select on, the number of a row's group and the parts of its hash that no skew changes; and of each foreign key's
    values, of which a row's is one of few, the place. A skew then costs a table of these values with their dimension's columns,
    a scan that counts rows by the queries that select them and by group, and a scan that draws."""

    def __init__(self, spark, sf_dir: str):
        read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
        self.dims = _dims(read)
        df = read("lineitem").withColumn("l_shipyear", F.year("l_shipdate"))
        number = F.row_number().over(Window.orderBy(*GROUPS))  # one row a group, not a record
        self.groups = settle(df.select(*GROUPS).distinct().withColumn("__group", number))
        named = self.groups.withColumnsRenamed({c: f"__own_{c}" for c in GROUPS})
        met = df.join(F.broadcast(named) if self.groups.count() <= BROADCAST_ROWS else named, reduce(Column.__and__, [df[c].eqNullSafe(named[f"__own_{c}"]) for c in GROUPS]))
        plain = [c for c, x in SELECTIONS.items() if x[3] == "lineitem" and c != "l_shipdate"]
        keys = [F.col(j.fact_key).alias(f"__fact_{t}") for t, j in JOINS.items()]
        parts = [F.expr(f"nullif(concat_ws('|', {part}), '')").alias(c) for c, part in HELD.items()]
        rows = lambda: _spread(met.select("__group", *plain, F.col("l_shipdate").cast("date").alias("l_shipdate"), *keys, *parts))
        places = lambda j: settle(df.select(F.col(j.fact_key).alias("__fact")).distinct().withColumn("__place", key_place("__fact").cast("double")))
        self.rows, *own = _at_once([rows, *[lambda j=j: places(j) for j in JOINS.values()]])
        self.places = dict(zip(JOINS, own, strict=True))
        self.sizes, counts = ({t: d.count() for t, d in x.items()} for x in (self.dims, self.places))
        self.few = {t: max(self.sizes[t], counts[t]) <= BROADCAST_ROWS for t in JOINS}
        #: What stands for a null key, for joins by one number: a value that no key has.
        self.free = {t: int(d.agg(F.min("__fact")).first()[0] or 0) - 1 for t, d in self.places.items()}
        self.bounds = bounds(self.rows, plain)

    def skewed(self, z: float) -> dict[str, DataFrame]:
        """For each foreign key, its values beside the skewed ones and, where these have met, the dimension's columns."""

        def table(t: str, j: Join) -> DataFrame:
            keys = self.places[t].select(self._key(t, "__fact"), skewed_key(j.fact_key, self.sizes[t], z, F.col("__place")).alias(j.fact_key))
            met = join_dims(keys, {t: F.broadcast(self.dims[t]) if self.few[t] else self.dims[t]}, _joined([j]))
            return settle(met.withColumn(j.fact_key, F.col(j.fact_key).cast("string")))  # for hashes, the only ones that read it

        return dict(zip(JOINS, _at_once([lambda t=t, j=j: table(t, j) for t, j in JOINS.items()]), strict=True))

    def _key(self, t: str, column: str) -> Column:
        return F.coalesce(column, F.lit(self.free[t])).cast("long").alias(f"__key_{t}")

    def facts(self, tables: dict[str, DataFrame]) -> DataFrame:
        out = self.rows.select("*", *[self._key(t, f"__fact_{t}") for t in tables])
        for t, d in tables.items():
            out = out.join(F.broadcast(d) if self.few[t] else d, f"__key_{t}")
        return out

    def strata(self, z: float, make, seeds) -> lifted.Strata:
        """The regions of the workload that `make` gives for the columns' bounds at a skew, and rows to draw from."""
        tables = self.skewed(z)
        own = self.bounds | reduce(dict.__or__, _at_once([lambda t=t: bounds(tables[t], [c for c, x in SELECTIONS.items() if x[3] == t]) for t in tables]))
        w = make({c: own[c] for c in COLUMNS if c in own})
        words = flag_words(w)
        rows = self.facts(tables).select("__group", *[c.alias(name) for name, c in words.items()], F.expr(row_key("lineitem", HELD)).alias("__key"))
        rows = rows.select("__group", *words, *[F.expr(row_digits("__key", s)).alias(digits_name("lineitem", s)) for s in seeds])
        counted = settle(rows.groupBy(*words, "__group").agg(F.count("*").alias("n")))
        named = tag_words(counted.join(self.groups, "__group"), w).select(*words, "__group", "tag", "n")
        return lifted.stratify_counted(rows, named, w)


def _dims(read) -> dict[str, DataFrame]:
    """Of the dimensions, the columns that queries read."""
    return {t: read(t).select(*[c for c, x in SELECTIONS.items() if x[3] == t], *([j.dim_key] if j.dim_key not in SELECTIONS else [])) for t, j in JOINS.items()}


def _spread(df: DataFrame) -> DataFrame:
    """df written; first dealt to all cores where its files are fewer."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return settle(df.repartition(cores) if df.rdd.getNumPartitions() < cores else df)


def wide_facts(spark, sf_dir: str) -> DataFrame:
    """The stand-in for a warehouse: lineitem with its order, customer, nation and region."""
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    joins = (Join("orders", "l_orderkey", "o_orderkey"), Join("customer", "o_custkey", "c_custkey"), Join("nation", "c_nationkey", "n_nationkey"), Join("region", "n_regionkey", "r_regionkey"))
    df = read("lineitem").withColumn("l_shipyear", F.year("l_shipdate"))
    return _spread(join_dims(df, {j.dim: read(j.dim) for j in joins}, _joined(joins)))


def _joined(joins) -> Workload:
    from sampleforge.plans.workload import AggQuery

    return Workload((AggQuery(0, joins=tuple(joins)),))


def bounds(df: DataFrame, columns=COLUMNS) -> dict[str, tuple[float, float]]:
    """What each selection column ranges over, from the data; days for dates."""
    plain = [c for c in columns if c != "l_shipdate"]
    got = df.agg(*[f(c).alias(f"{name}_{c}") for c in plain for name, f in (("lo", F.min), ("hi", F.max))]).first()
    return {c: (float(got[f"lo_{c}"]), float(got[f"hi_{c}"])) for c in plain}


def _tagged(df: DataFrame, halves: dict[str, Workload], seeds, relation: str = "lineitem") -> DataFrame:
    """What samples are picked from and judged by, written once: the tags of each half of a workload, how many queries of the
    first use a row, its hash for every seed, and of df's columns those that measures and groups read."""
    first, out = next(iter(halves)), df
    for name, w in halves.items():
        out = tag_records(out, w).withColumnRenamed("tag", _tag_name(name))
    read = " ".join([*halves[first].measures.values(), *(c for q in halves[first].queries for c in q.group_by)])
    own = [c for c in df.columns if re.search(rf"\b{c}\b", read)]
    tag = F.col(_tag_name(first))
    uses = F.when(tag == "", 0).otherwise(F.size(F.split(tag, ","))).cast("long")  # an element a query
    with _small_methods(df.sparkSession):
        out = settle(out.select(*own, *[_tag_name(name) for name in halves], uses.alias("n_uses"), *[F.expr(row_hash(relation, s)).alias(hash_name(relation, s)) for s in seeds]))
    return out.withColumn("tag", tag)


@contextmanager
def _small_methods(spark):
    """Within it, Spark splits generated code that the JVM would leave uncompiled for its size (the tags of many queries are)."""
    before = spark.conf.get("spark.sql.codegen.hugeMethodLimit")
    spark.conf.set("spark.sql.codegen.hugeMethodLimit", "8000")
    try:
        yield
    finally:
        spark.conf.set("spark.sql.codegen.hugeMethodLimit", before)


def _tag_name(half: str) -> str:
    return f"__tag_{half}"


def _at_once(steps) -> list:
    """The results of steps without arguments, some of them run at the same time: small ones spend their time in planning."""
    with ThreadPoolExecutor(AT_ONCE) as pool:
        return list(pool.map(lambda step: step(), steps))


def _sample(tagged: DataFrame, own: lifted.Strata | None, weighed, train: Workload, k: int, method: str, params: LiftParams, seed: int) -> DataFrame:
    if method == "lifted":
        return lifted.pick(own, weighed, k, params, seed=seed).rows
    if method == "uniform":
        return baselines.uniform(tagged, k, seed=seed).rows
    if method == "weighted":
        return baselines.pick_weighted(tagged, k, seed=seed).rows
    if method.startswith("outlier_split"):
        share = int(method.rsplit("_", 1)[1]) / 100 if method[-1].isdigit() else 0.5
        return baselines.pick_outlier_split(tagged, k, PRICE["price"], share, seed=seed).rows
    if method == "grouping_lattice":
        if any(q.where != "true" for q in train.queries):
            raise ValueError("the grouping lattice is for workloads without selections")
        return baselines.grouping_lattice(tagged, sorted({c for q in train.queries for c in q.group_by}), k, seed=seed).rows
    raise ValueError(method)


def judge(samples: list[tuple], tagged: DataFrame, halves: dict[str, Workload], by: tuple[str, ...], truth: dict[str, DataFrame] | None = None) -> DataFrame:
    """(by..., split, l1, rmse, linf, queries): the errors of samples of a tagged table, each with its labels, on each half; one
    pass a half. A sample is given as a function, since several are drawn at a time. With the truth of each half at hand,
    `tagged` only tells which columns of the samples are kept."""
    labels = [row for _, row in samples]
    keep = [c for c in tagged.columns if not c.startswith("__hash_")]
    rows = [lambda make=make, row=row: settle(make().select(*keep, "scale", *[F.lit(x).alias(c) for c, x in zip(by, row, strict=True)])) for make, row in samples]
    truths = [lambda name=name, w=w: truth[name] if truth else settle(estimate.exact(tagged.withColumn("tag", F.col(_tag_name(name))), w)) for name, w in halves.items()]
    got = _at_once(truths + rows)
    pool, out = reduce(DataFrame.unionByName, got[len(truths) :]), None
    for known, (name, w) in zip(got, halves.items(), strict=False):
        est = estimate.estimate(pool.withColumn("tag", F.col(_tag_name(name))), w, by)
        own = estimate.workload_errors(estimate.query_errors(estimate.align(known, est, labels, by), by), w, by).withColumn("split", F.lit(name))
        out = own if out is None else out.unionByName(own)
    return out


def compare(df: DataFrame, workload: Workload, fractions, methods, name: str, params: LiftParams = LiftParams(), splits: tuple[str, ...] = ("train", "test"), seeds: tuple[int, ...] = SEEDS, x: float | None = None) -> DataFrame:  # noqa: B008
    """One row for each method, fraction and half of the workload: mean relative error and its root mean square, averaged over seeds."""
    halves = dict(zip(("train", "test"), workload.split_half(), strict=True))
    train, own, weighed = halves["train"], None, None
    tagged = _tagged(df, halves, seeds)
    n = tagged.count()
    if "lifted" in methods:
        own = lifted.stratify_tagged(tagged, train, 6 if any(q.agg.fn != "count" for q in train.queries) else 1)
        weighed = lifted.weigh(own, params)
    samples = [((lambda f=f, m=m, seed=seed: _sample(tagged, own, weighed, train, max(1, round(n * f)), m, params, seed)), (m, float(f), seed)) for f in fractions for m in methods for seed in seeds]
    got = judge(samples, tagged, {s: halves[s] for s in splits}, ("method", "fraction", "seed"))
    mean = got.groupBy("method", "fraction", "split").agg(F.avg("l1").alias("l1"), F.avg("rmse").alias("rmse"), F.max("queries").alias("queries"))
    return settle(mean.select(F.lit(name).alias("experiment"), "method", (F.col("fraction") if x is None else F.lit(float(x))).alias("x"), "split", "l1", "rmse", "queries"))


ALL = ("lifted", "uniform", "weighted", "outlier_split")


def fractions_count(spark, sf_dir, q=100, fractions=(0.001, 0.01, 0.1), z=2.0, **how) -> DataFrame:
    """Counts, selections and groups: error against fraction, both halves."""
    df = facts(spark, sf_dir, z)
    return compare(df, generate(COUNTS, q, bounds=bounds(df)), fractions, ALL, "fractions_count", **how)


def fractions_sum(spark, sf_dir, q=100, fractions=(0.001, 0.01, 0.1), z=2.0, **how) -> DataFrame:
    """Sums of the skewed price: error against fraction."""
    df = facts(spark, sf_dir, z)
    return compare(df, generate(SUMS, q, measures=PRICE, bounds=bounds(df)), fractions, ALL, "fractions_sum", **how)


def groups_only(spark, sf_dir, q=100, fractions=(0.001, 0.01, 0.1), z=2.0, **how) -> DataFrame:
    """Groups without selections, with the lattice."""
    df = facts(spark, sf_dir, z)
    return compare(df, generate(GROUPS_ONLY, q), fractions, ("lifted", "uniform", "weighted", "grouping_lattice"), "groups_only", **how)


def overlap(spark, sf_dir, q=50, overlaps=(0.0, 0.25, 0.5, 0.75, 1.0), fraction=0.02, z=2.0, **how) -> DataFrame:
    """Error on the test half as its ranges move away from the training half's."""
    df = facts(spark, sf_dir, z)
    own = bounds(df)
    parts = [compare(df, generate(SELECTING, q, overlap=o, bounds=own), [fraction], ("lifted", "uniform", "weighted"), "overlap", splits=("test",), x=o, **how) for o in overlaps]
    return reduce(DataFrame.unionByName, parts)


def skew(spark, sf_dir, q=100, zs=(1.0, 1.5, 2.0, 2.5, 3.0), fraction=0.01, **how) -> DataFrame:
    """Sums at one fraction as the skew grows."""
    ground, out = Ground(spark, sf_dir), []
    for z in zs:
        df = ground.facts(z)
        out.append(compare(df, generate(SUMS, q, measures=PRICE, bounds=bounds(df)), [fraction], ALL, "skew", splits=("test",), x=z, **how))
    return reduce(DataFrame.unionByName, out)


def summary_against_lifted(spark, sf_dir, q=100, fraction=0.002, zs=(1.0, 2.0, 3.0), seeds=SEEDS) -> DataFrame:
    """The region summary beside lifted samples of the same size, on the training half, selections and groups."""
    params, ground = LiftParams(0.99, 0.01), CountGround(spark, sf_dir)

    def both(z: float) -> list[tuple]:
        own = ground.strata(z, lambda at: generate(COUNTS, q, bounds=at).split_half()[0], seeds)
        train, k = own.workload, max(1, round(own.meta["rows"] * fraction))
        truth = settle(estimate.exact_from_regions(own.cells, train))
        est = summary.answer(summary.summarise(own.cells, train, k), train)
        got = estimate.workload_errors(estimate.query_errors(estimate.align(truth, est)), train).first()
        samples = [s.rows.withColumn(_tag_name("train"), F.col("tag")) for s in lifted.pick_many(own, lifted.weigh(own, params), k, params, seeds)]
        drawn = [((lambda rows=rows: rows), ("lifted", s)) for s, rows in zip(seeds, samples, strict=True)]
        one = judge(drawn, samples[0].select("tag", _tag_name("train")), {"train": train}, ("method", "seed"), {"train": truth}).agg(F.avg("l1"), F.avg("rmse"), F.max("queries")).first()
        return [("summary_against_lifted", "summary", float(z), "train", got.l1, got.rmse, got.queries), ("summary_against_lifted", "lifted", float(z), "train", *one)]

    with _small_methods(spark):
        got = _at_once([lambda z=z: both(z) for z in zs])
    return spark.createDataFrame([row for rows in got for row in rows], OUT)


def workload_size(spark, sf_dir, sizes=(25, 50, 100, 200, 400, 800), z=2.0) -> DataFrame:
    """Regions as the workload grows."""
    df = facts(spark, sf_dir, z)
    own, rows = bounds(df), []
    for q in sizes:
        w = generate(SELECTING, q, bounds=own)
        tags = settle(tag_records(df, w).select("tag"))
        rows.append((q, count_regions(tags), count_regions(tags, approx=True)))
    return spark.createDataFrame(rows, "q int, regions long, approx_regions long")


def warehouse(spark, sf_dir, q=50, fractions=(0.01, 0.05, 0.1), **how) -> DataFrame:
    """A wide star: queries with three to six group columns and two to five selections, 25 train and 25 test."""
    df = wide_facts(spark, sf_dir)
    return compare(df, generate(WIDE, q), fractions, ("lifted", "uniform", "weighted"), "warehouse", **how)


def pruning(spark, sf_dir, q=50, shares=(1.0, 0.5, 0.25, 0.1), fraction=0.05, seeds=SEEDS, z=2.0) -> DataFrame:
    """Error on both halves as only a share of the regions, the most important ones, is weighed."""
    df, params = facts(spark, sf_dir, z), LiftParams()
    w = generate(SELECTING, q, bounds=bounds(df))
    halves = dict(zip(("train", "test"), w.split_half(), strict=True))
    tagged = _tagged(df, halves, seeds)
    own, samples = lifted.stratify_tagged(tagged, halves["train"]), []
    k = max(1, round(tagged.count() * fraction))
    for share in shares:
        weighed = lifted.weigh(own, params, None if share >= 1 else max(1, round(share * own.meta["regions"])))
        samples += [((lambda s=s, weighed=weighed: lifted.pick(own, weighed, k, params, seed=s).rows), (share, s)) for s in seeds]
    got = judge(samples, tagged, halves, ("x", "seed")).groupBy("x", "split").agg(F.avg("l1").alias("l1"), F.avg("rmse").alias("rmse"), F.max("queries").alias("queries"))
    return got.select(F.lit("pruning").alias("experiment"), F.lit("lifted").alias("method"), "x", "split", "l1", "rmse", "queries")


def outlier_shares(spark, sf_dir, q=100, fraction=0.01, z=2.0, **how) -> DataFrame:
    """Sums: error of the outlier split by the share of the sample that outliers get."""
    df = facts(spark, sf_dir, z)
    return compare(df, generate(SUMS, q, measures=PRICE, bounds=bounds(df)), [fraction], [f"outlier_split_{s}" for s in (25, 50, 75)], "outlier_shares", splits=("test",), **how)


def bias(spark, sf_dir, q=12, k=25, seeds=range(1, 21), merge_how=("tag_order", "residual", "none")) -> DataFrame:
    """(merge_how, bias, spread): mean signed relative error over many seeds, averaged over the training queries, and the mean
    absolute error of one sample. Samples that leave strata out ("none") are biased, merged ones are not."""
    df = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    w = generate(Shape(snap=16), q)
    own = lifted.stratify(df, w)
    weighed, samples = lifted.weigh(own, LiftParams()), []
    for how in merge_how:
        samples += [(lifted.pick(own, weighed, k, LiftParams(), how, seed=s).rows.select("tag", "scale", F.lit(how).alias("merge_how"), F.lit(s).alias("seed")), (how, s)) for s in seeds]
    est = estimate.estimate(settle(reduce(DataFrame.unionByName, [s for s, _ in samples])), w, ("merge_how", "seed"))
    both = estimate.align(settle(estimate.exact(tag_records(df, w), w)), est, [x for _, x in samples], ("merge_how", "seed"))
    rel = (F.col("est") - F.col("exact")) / F.col("exact")
    by_query = both.groupBy("merge_how", "qid", "e").agg(F.avg(rel).alias("b"), F.avg(F.abs(rel)).alias("a"))
    return by_query.groupBy("merge_how").agg(F.avg("b").alias("bias"), F.avg("a").alias("spread"))


def coverage(spark, sf_dir, q=12, k=2000, seeds=SEEDS, z=1.0) -> DataFrame:
    """(seed, covered, width): the share of the queries' answers within 95 % intervals, and the mean width over the answer."""
    df = with_skewed_price(spark.read.parquet(f"{sf_dir}/lineitem.parquet"), z)
    w = generate(Shape(agg=Agg("sum", "price")), q, measures=PRICE)
    own = lifted.stratify(df, w, 6)
    weighed, truth, rows = lifted.weigh(own, LiftParams()), settle(estimate.exact(tag_records(df, w), w)), []
    for s in seeds:
        met = estimate.intervals(lifted.pick(own, weighed, k, LiftParams(), seed=s).rows, w).join(truth, ["qid", "e"])
        rows.append((s, *met.agg(F.avg(F.col("exact").between(F.col("lo"), F.col("hi")).cast("double")), F.avg((F.col("hi") - F.col("lo")) / F.col("exact"))).first()))
    return spark.createDataFrame(rows, "seed int, covered double, width double")


def _timed(step) -> float:
    began = time.time()
    step()
    return time.time() - began


def _run(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def build_times(spark, sf_dir, q=100, fraction=0.01, z=2.0) -> DataFrame:
    """Seconds to tag (list and counter form) and, with tags at hand, to pick each sample, for three classes of workloads."""
    df = facts(spark, sf_dir, z)
    n, rows, own, params = df.count(), [], bounds(df), LiftParams()
    k = max(1, round(n * fraction))
    for name, shape in (("selections", SELECTING), ("groups", GROUPS_ONLY), ("selections_groups", COUNTS)):
        w = generate(shape, q, bounds=own)
        held = {}

        def keep(key, make, held=held):
            held[key] = make()

        tagging = {"tag_list": lambda w=w: settle(tag_records(df, w)), "tag_count": lambda w=w: settle(tag_records(df, w, "count"))}
        rows += [(name, step, n, q, k, _timed(lambda step=step, f=f: keep(step, f))) for step, f in tagging.items()]
        counted, listed = held["tag_count"], held["tag_list"]
        picks = {
            "pick_uniform": lambda: _run(baselines.uniform(df, k).rows),
            "pick_weighted": lambda counted=counted: _run(baselines.pick_weighted(counted, k).rows),
            "pick_outlier_split": lambda counted=counted: _run(baselines.pick_outlier_split(counted, k, PRICE["price"]).rows),
            "pick_lifted": lambda listed=listed, w=w: _run(lifted.pick(s := lifted.stratify_tagged(listed, w), lifted.weigh(s, params), k, params).rows),
        }
        rows += [(name, step, n, q, k, _timed(f)) for step, f in picks.items()]
    return spark.createDataFrame(rows, "workload string, step string, row_count long, q int, k long, seconds double")


def tag_stores(spark, sf_dir, q=12) -> DataFrame:
    """(mode, seconds to append a query, bytes held): tags beside the relation, within a copy of it, and nowhere."""
    df, rows = spark.read.parquet(f"{sf_dir}/lineitem.parquet"), []
    w = generate(Shape(), q)
    for mode in ("side", "inline", "virtual"):
        store = TagStore(spark, f"{shared_root(spark)}/stores-{time.time_ns()}", "lineitem", mode)
        store.write(df, Workload(w.queries[:-1], w.measures))
        seconds = _timed(lambda store=store: store.append(df, w.queries[-1]))
        rows.append((mode, seconds, 0 if mode == "virtual" else _bytes(spark, store._path())))
    return spark.createDataFrame(rows, "mode string, append_seconds double, bytes long")


def _bytes(spark, path: str) -> int:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(where).getLength()


def star_at_equal_space(spark, sf_dir, q=12, fraction=0.02, z=2.0, seeds=SEEDS) -> DataFrame:
    """(approach, k, bytes, seconds, l1): a sample of fact columns joined when queries come, beside one stored with its dimensions
    in the same space, which therefore has fewer rows but answers without joins."""
    df, params = facts(spark, sf_dir, z), LiftParams()
    w = generate(replace(SELECTING, snap=8), q, bounds=bounds(df))
    dims = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("part", "supplier")}
    narrow = [c for c in df.columns if not c.startswith(("p_", "s_", "__met"))]
    own = lifted.stratify(df, w)
    weighed, n, rows = lifted.weigh(own, params), df.count(), []
    k = max(1, round(n * fraction))
    space = None
    for approach in ("late_join", "prejoined"):
        errors, seconds, size = [], 0.0, 0
        for s in seeds:
            kept = narrow if approach == "late_join" else df.columns
            stored = settle(lifted.pick(own, weighed, k, params, seed=s).rows.select(*kept, "scale"))
            size = _bytes(spark, stored._settled)
            wide = join_dims(stored, dims, _joined(JOINS.values())) if approach == "late_join" else stored
            got = []
            seconds += _timed(lambda wide=wide, got=got: got.append(settle(estimate.estimate(tag_records(wide, w), w))))
            truth = estimate.exact(tag_records(df, w), w)
            errors.append(estimate.workload_errors(estimate.query_errors(estimate.align(truth, got[0])), w).first().l1)
        rows.append((approach, k, size, seconds / len(seeds), sum(errors) / len(errors)))
        if space is None:
            space = size
            wide_row = _bytes(spark, settle(lifted.pick(own, weighed, k, params, seed=seeds[0]).rows.select(*df.columns, "scale"))._settled) / k
            k = lifted.space_budget(space, max(1, round(wide_row)))
    return spark.createDataFrame(rows, "approach string, k long, bytes long, seconds double, l1 double")


def answer_times(spark, sf_dir, fraction=0.01, z=2.0) -> DataFrame:
    """(way, rows, bytes, seconds): a workload answered from the relation and from a sample of it."""
    df = facts(spark, sf_dir, z)
    w = generate(COUNTS, 12, bounds=bounds(df))
    n, rows = df.count(), []
    sample = settle(lifted.build(df, w, max(1, round(n * fraction))).rows.select(*df.columns, "scale"))
    for way, source, f in (("relation", df, lambda: _run(estimate.exact(tag_records(df, w), w))), ("sample", sample, lambda: _run(estimate.estimate(tag_records(sample, w), w)))):
        rows.append((way, source.count(), _bytes(spark, source._settled), _timed(f)))
    return spark.createDataFrame(rows, "way string, row_count long, bytes long, seconds double")
