"""The registered queries of the engine and the SQL they are compared with."""

from __future__ import annotations

import random
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sampleforge.functions.columns import CELLS, hash60, population, row_hash, with_skewed_price, zipf_values
from sampleforge.functions.tables import settle, shared_root
from sampleforge.operators import allocate, baselines, estimate, lifted, merge, model, regions, relational, strata, summary, tagging
from sampleforge.operators.lifting import LiftParams, draw_query, log_prob, splits
from sampleforge.plans import experiments, oracle, rewrite, tuning
from sampleforge.plans.workload import Agg, AggQuery, Workload
from sampleforge.sources import io
from sampleforge.sources.workgen import Shape, generate
from sampleforge.streaming import windows

CENTS = {"price": "cast(round(l_extendedprice * 100) as bigint)"}
PARAMS = LiftParams(0.90, 0.01)
SEL = generate(Shape(), 8, seed=42, measures=CENTS)
SUM = generate(Shape(agg=Agg("sum", "price")), 8, seed=42, measures=CENTS)
AVG = generate(Shape(agg=Agg("avg", "price")), 8, seed=42, measures=CENTS)
MIXED = Workload(SEL.queries[:3] + SUM.queries[3:6] + AVG.queries[6:], CENTS).normalised()
GROUPED = generate(Shape(groups=True, per_query=1), 4, seed=7, measures=CENTS)
GROUPS = generate(Shape(selections=False, groups=True), 4, seed=7, measures=CENTS)
STAR = generate(Shape(columns=("l_discount", "p_size", "s_acctbal", "p_retailprice")), 6, seed=3, measures=CENTS)
TINY = generate(Shape(columns=("l_discount", "l_tax"), snap=4), 4, seed=42, measures=CENTS)
SHARE = 20  # a sample has one row in so many
K_SQL = f"(SELECT count(*) // {SHARE} FROM lineitem)"

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        QUERIES[name or f.__name__] = f
        if sql:
            SQL[name or f.__name__] = sql
        return f

    return add


def line(spark: SparkSession, d: str) -> DataFrame:
    return spark.read.parquet(f"{d}/lineitem.parquet")


def budget(df: DataFrame) -> int:
    return df.count() // SHARE


def star(spark: SparkSession, d: str) -> DataFrame:
    return tagging.join_dims(line(spark, d), {t: spark.read.parquet(f"{d}/{t}.parquet") for t in ("part", "supplier")}, STAR)


def hashed(df: DataFrame) -> DataFrame:
    return lifted.with_hash(df, "lineitem", 42)


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """(qid, exact, estimate, rel_err) of eight selection queries from a lifted sample of 2 % of lineitem."""
    df = line(spark, d)
    sample = lifted.build(df, SEL, max(1, df.count() // 50), PARAMS)
    both = estimate.align(estimate.exact(tagging.tag_records(df, SEL), SEL), estimate.estimate(sample.rows, SEL))
    return both.select("qid", "exact", F.col("est").alias("estimate"), (F.abs(F.col("exact") - F.col("est")) / F.col("exact")).alias("rel_err"))


# Tagging


def _tags(w: Workload) -> str:
    return oracle.tagged(w).select("SELECT row_hash, tag FROM tagged")


QUERIES["tag_list"] = lambda s, d: hashed(tagging.tag_records(line(s, d), SEL)).select("row_hash", "tag")
QUERIES["tag_intervals"] = lambda s, d: hashed(tagging.tag_by_intervals(line(s, d), SEL)).select("row_hash", "tag")
QUERIES["tag_groupby"] = lambda s, d: hashed(tagging.tag_records(line(s, d), GROUPED)).select("row_hash", "tag")
QUERIES["tag_star"] = lambda s, d: hashed(tagging.tag_records(star(s, d), STAR)).select("row_hash", "tag")
SQL |= {"tag_list": _tags(SEL), "tag_intervals": _tags(SEL), "tag_groupby": _tags(GROUPED), "tag_star": _tags(STAR)}
QUERIES["tag_bits"] = lambda s, d: hashed(tagging.tag_records(line(s, d), SEL, "bits")).select("row_hash", F.col("tag_bits")[0].alias("bits"))
SQL["tag_bits"] = f"SELECT {row_hash('lineitem', 42, 'duckdb')} AS row_hash, ({' + '.join(f'CASE WHEN {q.where} THEN {1 << i} ELSE 0 END' for i, q in enumerate(SEL.queries))})::BIGINT AS bits FROM lineitem"
QUERIES["tag_frequency"] = lambda s, d: hashed(tagging.tag_records(line(s, d), SEL, "count")).select("row_hash", "n_uses", F.round("uses", 6).alias("uses"))
SQL["tag_frequency"] = f"SELECT {row_hash('lineitem', 42, 'duckdb')} AS row_hash, n_uses::BIGINT AS n_uses, round(n_uses / 8.0::DOUBLE, 6) AS uses FROM (SELECT *, {' + '.join(f'CASE WHEN {q.where} THEN 1 ELSE 0 END' for q in SEL.queries)} AS n_uses FROM lineitem)"


@query(_tags(SEL))
def tag_side_store(spark, d):
    """Tags kept apart from the relation: seven queries first, the eighth appended."""
    path = f"{_temp(spark)}/tags"
    store = tagging.TagStore(spark, path, "lineitem", "side")
    df = line(spark, d)
    store.write(df, Workload(SEL.queries[:-1], CENTS))
    store.append(df, SEL.queries[-1])
    return hashed(store.read(df)).select("row_hash", "tag")


@query(_tags(SEL))
def tag_inline_store(spark, d):
    """Tags in a copy of the relation: seven queries first, the eighth appended by rewriting the copy."""
    store = tagging.TagStore(spark, f"{_temp(spark)}/tags", "lineitem", "inline")
    df = line(spark, d)
    store.write(df, Workload(SEL.queries[:-1], CENTS))
    store.append(df, SEL.queries[-1])
    return hashed(store.read(df)).select("row_hash", "tag")


@query(_tags(SEL))
def tag_virtual_store(spark, d):
    """Nothing is stored: tags are recomputed in each scan."""
    store = tagging.TagStore(spark, "", "lineitem", "virtual")
    df = line(spark, d)
    store.write(df, Workload(SEL.queries[:-1], CENTS))
    store.append(df, SEL.queries[-1])
    return hashed(store.read(df)).select("row_hash", "tag")


@query(" UNION ALL ".join(f"SELECT {q.qid} AS qid, sum(CASE WHEN {q.where} THEN round(l_extendedprice * 100)::BIGINT ELSE 0 END)::BIGINT AS total, count(*) AS n FROM lineitem" for q in SEL.queries))
def population_totals(s, d):
    """Each query's population column, summed: every record counts, with 0 where the query leaves it out."""
    df, out = line(s, d), None
    for q in SEL.queries:
        own = df.select(F.lit(q.qid).alias("qid"), F.expr(population(q.where, CENTS["price"])).alias("y")).groupBy("qid").agg(F.sum("y").alias("total"), F.count("*").alias("n"))
        out = own if out is None else out.unionByName(own)
    return out


# A query log: each row of lineitem is one text, which counts rows or takes their mean price over taxes above its own.
_LOG_SQL = "SELECT fn, pred, 'SELECT ' || CASE WHEN fn = 'count' THEN 'COUNT(*)' ELSE 'AVG(price)' END || ' FROM lineitem WHERE ' || pred AS line FROM (SELECT CASE WHEN l_linestatus = 'O' THEN 'count' ELSE 'avg' END AS fn, 'l_tax > ' || l_tax::DECIMAL(4, 2)::VARCHAR AS pred FROM lineitem WHERE l_tax IS NOT NULL)"


def _log(s, d) -> DataFrame:
    answer = F.when(F.col("l_linestatus") == "O", "COUNT(*)").otherwise("AVG(price)")
    return line(s, d).where("l_tax is not null").select(F.concat(F.lit("SELECT "), answer, F.lit(" FROM lineitem WHERE l_tax > "), F.col("l_tax").cast("decimal(4,2)").cast("string")).alias("value"))


@query(f"SELECT half, qid, fn, pred, round(uses / sum(uses) OVER (PARTITION BY half), 6) AS weight FROM (SELECT *, CASE WHEN qid < (count(*) OVER ()) // 2 THEN 'train' ELSE 'test' END AS half FROM (SELECT fn, pred, count(*) AS uses, (row_number() OVER (ORDER BY line) - 1)::INT AS qid FROM ({_LOG_SQL}) GROUP BY fn, pred, line))")
def workload_halves(s, d):
    """Both halves of the workload that a log with a text for every row of lineitem folds to."""
    halves = zip(("train", "test"), Workload.from_log(_log(s, d), CENTS).split_half(), strict=True)
    return s.createDataFrame([(h, q.qid, q.agg.fn, q.where, round(q.weight, 6)) for h, w in halves for q in w.queries], "half string, qid int, fn string, pred string, weight double")


def _temp(spark) -> str:
    import uuid

    return f"{shared_root(spark)}/sampleforge-{uuid.uuid4().hex[:10]}"


# Regions

for _name, _w, _read in (("regions_sel", SEL, line), ("regions_gb", GROUPED, line), ("regions_star", STAR, star)):
    QUERIES[_name] = lambda s, d, w=_w, read=_read: regions.find_regions(tagging.tag_records(read(s, d), w), w).select("region_id", "n", "y_price")
    SQL[_name] = oracle.regions(_w).select("SELECT region_id, n, y_price FROM regions")


def _regions(s, d, w=SEL):
    return regions.find_regions(tagging.tag_records(line(s, d), w), w)


_FREQ = oracle.weights(oracle.regions(SEL), {q.qid: q.weight for q in SEL.queries}).add(freq="SELECT region_id, any_value(n) AS n, any_value(y_price) AS y, coalesce(sum(w), 0) AS f FROM regions LEFT JOIN (SELECT region_id, e FROM elem) USING (region_id) LEFT JOIN wt USING (e) GROUP BY region_id")
QUERIES["region_frequency"] = lambda s, d: regions.with_frequency(_regions(s, d), SEL).select("region_id", F.round("f", 6).alias("f"))
SQL["region_frequency"] = _FREQ.select("SELECT region_id, round(f, 6) AS f FROM freq")
QUERIES["region_importance_count"] = lambda s, d: regions.with_frequency(_regions(s, d), SEL).select("region_id", F.round(regions.importance(), 4).alias("importance"))
SQL["region_importance_count"] = _FREQ.select("SELECT region_id, round(f ** 2 * n ** 2, 4) AS importance FROM freq")
for _p in (1, 2):
    QUERIES[f"region_importance_sum_f{_p}"] = lambda s, d, p=_p: regions.with_frequency(_regions(s, d), SEL).select("region_id", F.round(regions.importance("sum", "price", p) / 1e12, 4).alias("importance"))
    SQL[f"region_importance_sum_f{_p}"] = _FREQ.select(f"SELECT region_id, round(f ** {_p} * y::DOUBLE ** 2 / 1e12, 4) AS importance FROM freq")
QUERIES["region_prune_top20"] = lambda s, d: regions.prune_regions(regions.with_frequency(_regions(s, d), SEL), 20).select("region_id", "n")
SQL["region_prune_top20"] = _FREQ.select("SELECT region_id, n FROM freq ORDER BY f ** 2 * n ** 2 DESC, region_id LIMIT 20")


QUERIES["region_prune_share90"] = lambda s, d: regions.prune_share(regions.with_frequency(_regions(s, d), SEL), 0.9).select("region_id", "n")
SQL["region_prune_share90"] = _FREQ.select("SELECT region_id, n FROM (SELECT region_id, n, f ** 2 * n ** 2 AS i, sum(f ** 2 * n ** 2) OVER (ORDER BY f ** 2 * n ** 2 DESC, region_id) AS run, sum(f ** 2 * n ** 2) OVER () AS whole FROM freq) WHERE round(run - i, 6) < 0.9 * whole")
QUERIES["region_count_distinct"] = lambda s, d: s.createDataFrame([(regions.count_regions(tagging.tag_records(line(s, d), SEL)),)], "n long")
SQL["region_count_distinct"] = oracle.tagged(SEL).select("SELECT count(DISTINCT tag) AS n FROM tagged")


@query(oracle.regions(SEL).select("SELECT count(*) AS regions, 8 AS queries, count(*) <= least(2 ** 8, sum(n)) AS within FROM regions"))
def region_bound(s, d):
    got = _regions(s, d)
    return got.agg(F.count("*").alias("regions"), F.lit(8).alias("queries"), (F.count("*") <= F.least(F.lit(2**8), F.sum("n"))).alias("within"))


@query(oracle.regions(SEL).select("SELECT DISTINCT qid, region_id FROM elem"))
def region_incidence(s, d):
    found = regions.find_regions(hashed(tagging.tag_records(line(s, d), SEL)), SEL, representative=True)
    return regions.incidence_by_predicate(found, SEL)


# Region summary


def _exact_sql(w: Workload) -> str:
    return oracle.answers(oracle.tagged(w), w, "tagged", "1", "ans").select("SELECT qid, e, round(answer, 4) AS answer FROM ans")


for _name, _w in (("count", SEL), ("sum", SUM), ("avg", AVG), ("groupby", GROUPED), ("mixed", MIXED)):
    QUERIES[f"exact_workload_{_name}"] = lambda s, d, w=_w: estimate.exact(tagging.tag_records(line(s, d), w), w).select("qid", "e", F.round("exact", 4).alias("answer"))
    QUERIES[f"summary_case_a_{_name}"] = lambda s, d, w=_w: summary.answer(summary.build_summary(line(s, d), w, 10**6), w).select("qid", "e", F.round("est", 4).alias("answer"))
    SQL[f"exact_workload_{_name}"] = SQL[f"summary_case_a_{_name}"] = _exact_sql(_w)


QUERIES["summary_star"] = lambda s, d: summary.answer(summary.build_summary(star(s, d), STAR, 10**6), STAR).select("qid", "e", F.round("est", 4).alias("answer"))
SQL["summary_star"] = _exact_sql(STAR)
QUERIES["summary_case_b_pick"] = lambda s, d: summary.build_summary(line(s, d), SEL, 15, "natural").rows.select("region_id", "rep_count")
SQL["summary_case_b_pick"] = _FREQ.select("SELECT region_id, n::DOUBLE AS rep_count FROM freq ORDER BY f ** 2 * n ** 2 DESC, region_id LIMIT 15")
QUERIES["summary_case_b_natural"] = lambda s, d: summary.answer(summary.build_summary(line(s, d), SEL, 15, "natural"), SEL).select("qid", "e", F.round("est", 4).alias("answer"))
SQL["summary_case_b_natural"] = _FREQ.add(top="SELECT region_id FROM freq ORDER BY f ** 2 * n ** 2 DESC, region_id LIMIT 15").select("SELECT qid, e, sum(n)::DOUBLE AS answer FROM elem JOIN top USING (region_id) GROUP BY qid, e")


@query()
def summary_case_b_fitted(s, d):
    """Model error of natural and fitted values; the fitted one is never larger."""
    df, rows = line(s, d), []
    truth = estimate.exact(tagging.tag_records(df, SEL), SEL).persist()
    for values in ("natural", "fitted"):
        est = summary.answer(summary.build_summary(df, SEL, 15, values), SEL)
        rows.append((values, estimate.workload_errors(estimate.query_errors(estimate.align(truth, est)), SEL).first().mse))
    if rows[1][1] > rows[0][1] + 1e-12:
        raise AssertionError(rows)
    return s.createDataFrame(rows, "fit string, mse double")


# Lifting and the error model

_SUBSET = "l_quantity > 25"


@query("SELECT * FROM (" + " UNION ALL ".join(f"SELECT {q.qid} AS qid, count_if(({q.where}) AND {_SUBSET})::BIGINT AS kept, count_if(({q.where}) AND NOT {_SUBSET})::BIGINT AS missed, count_if(NOT ({q.where}) AND {_SUBSET})::BIGINT AS added, count_if(NOT ({q.where}) AND NOT {_SUBSET})::BIGINT AS neither FROM lineitem" for q in SEL.queries) + ")")
def lift_splits(s, d):
    got = splits(line(s, d), _SUBSET, SEL)
    return got.select("qid", *[F.col(c).cast("decimal(38,0)").cast("long").alias(c) for c in ("kept", "missed", "added", "neither")])


# Parameters as the rows of lineitem have them: discounts from 0 to 0.10 stand for delta from 1 to 1/2, taxes from 0 to 0.08 for
# gamma from 0 to 1/2; what lies beyond counts as the end of the range.
_DELTA, _GAMMA = "round(greatest(0.5, least(1, 1 - l_discount * 5)), 6)", "round(greatest(0, least(0.5, l_tax * 6.25)), 6)"


@query(f"SELECT CASE WHEN d = 1 AND g = 0 THEN 'identical' WHEN d = 1 AND g = 0.5 THEN 'supersets' WHEN d = 0.5 AND g = 0 THEN 'subsets' WHEN d = 0.5 AND g = 0.5 THEN 'unrestricted' ELSE 'between' END AS regime, count(*) AS n FROM (SELECT {_DELTA} AS d, {_GAMMA} AS g FROM lineitem WHERE l_discount IS NOT NULL AND l_tax IS NOT NULL) GROUP BY 1")
def lift_regimes(s, d):
    """How many rows of lineitem have parameters of each regime; only distinct pairs meet LiftParams."""
    pairs = line(s, d).where("l_discount is not null and l_tax is not null").groupBy(F.expr(_DELTA).cast("double").alias("delta"), F.expr(_GAMMA).cast("double").alias("gamma")).agg(F.count("*").alias("n"))
    regime = F.udf(lambda delta, gamma: LiftParams(delta, gamma).regime(), "string")
    return pairs.select(regime("delta", "gamma").alias("regime"), "n").groupBy("regime").agg(F.sum("n").alias("n"))


def _share(df: DataFrame) -> DataFrame:
    total = df.agg(F.sum("alpha")).first()[0]
    return df.select("region_id", F.round(F.col("alpha") / F.lit(total), 7).alias("share"))


for _name, _w in (("count", SEL), ("sum", SUM), ("avg", AVG), ("mixed", MIXED), ("groupby", GROUPED)):
    QUERIES[f"alpha_{_name}"] = lambda s, d, w=_w: _share(model.alpha(_regions(s, d, w), w, PARAMS))
    SQL[f"alpha_{_name}"] = oracle.alpha(_w, PARAMS).select("SELECT region_id, round(alpha / (SELECT sum(alpha) FROM alpha), 7) AS share FROM alpha")


@query(oracle.alpha(TINY, PARAMS).select("SELECT region_id, round(alpha / (SELECT sum(alpha) FROM alpha), 7) AS share FROM alpha"))
def alpha_dense(s, d):
    """The coefficients by looping over all pairs of query and region."""
    got = model.alpha_dense([r.asDict() for r in _regions(s, d, TINY).collect()], TINY, PARAMS)
    return s.createDataFrame([(r, round(x / sum(got.values()), 7)) for r, x in got.items()], "region_id string, share double")


@query(oracle.alpha(SEL, PARAMS).select("SELECT region_id, round(alpha / (SELECT sum(alpha) FROM alpha), 7) AS share FROM alpha"))
def alpha_in_cluster(s, d):
    """The same coefficients without the driver's arrays, as for region tables of any size."""
    return _share(model.alpha(settle(_regions(s, d)), SEL, PARAMS))


# Lemma 2: the error of each query by itself, from all its pairs with strata.
_BY_QUERY = "SELECT qid, round(sum(w * v ** 2 * p * (1 - p) / d ** 2 / k) * 8e6, 4) AS mse_ppm FROM p0 JOIN d0 USING (e) JOIN alloc USING (region_id) GROUP BY qid"
QUERIES["mse_by_query_count"] = lambda s, d: model.mse_by_query(allocate.allocate(_weighed(s, d), budget(line(s, d))), SEL, PARAMS).select("qid", F.round(F.col("mse") * 1e6, 4).alias("mse_ppm"))
SQL["mse_by_query_count"] = oracle.allocation(oracle.alpha(SEL, PARAMS), K_SQL).select(_BY_QUERY)
QUERIES["mse_by_query_sum"] = lambda s, d: model.mse_by_query(allocate.allocate(_weighed(s, d, SUM), budget(line(s, d))), SUM, PARAMS).select("qid", F.round(F.col("mse") * 1e6, 4).alias("mse_ppm"))
SQL["mse_by_query_sum"] = oracle.allocation(oracle.alpha(SUM, PARAMS), K_SQL).select(_BY_QUERY)

_LOGS = " UNION ALL ".join(f"SELECT {q.qid} AS qid, {{w}}::DOUBLE AS w, count_if(({q.where}) AND l_quantity > 25) * ln(0.9) + count_if(({q.where}) AND NOT l_quantity > 25) * ln(1 - 0.9::DOUBLE) + count_if(NOT ({q.where}) AND l_quantity > 25) * ln(0.01) + count_if(NOT ({q.where}) AND NOT l_quantity > 25) * ln(1 - 0.01::DOUBLE) AS lp FROM lineitem".replace("{w}", repr(q.weight)) for q in SEL.queries)


@query(f"WITH x AS ({_LOGS}) SELECT round(max(ln(w) + lp) + ln(sum(exp(ln(w) + lp - (SELECT max(ln(w) + lp) FROM x)))), 4) AS log_p FROM x")
def lift_log_probability(s, d):
    """The log probability of one subset of records under the whole lifted workload."""
    return s.createDataFrame([(round(log_prob(line(s, d), _SUBSET, SEL, PARAMS), 4),)], "log_p double")


BALANCE = {"balance": "cast(round(c_acctbal * 100) as bigint)"}
SIGNED = Workload(tuple(AggQuery(i, f"c_acctbal < {b}", agg=Agg("sum", "balance"), relation="customer") for i, b in enumerate((900, 1000, 1100, 2000, 9999))), BALANCE).normalised()


@query("SELECT * FROM (" + " UNION ALL ".join(f"SELECT 'balance' AS measure, '{q.qid:04d}' AS e, sum({BALANCE['balance']})::DOUBLE AS total, round(abs(sum({BALANCE['balance']})) / sum(abs({BALANCE['balance']}))::DOUBLE, 6) AS share FROM customer WHERE {q.where}" for q in SIGNED.queries) + ") WHERE share < 0.3")
def cancellation_report(s, d):
    """Sums over account balances of either sign: those whose parts cancel are told apart, for exact processing."""
    found = regions.find_regions(tagging.tag_records(s.read.parquet(f"{d}/customer.parquet"), SIGNED), SIGNED)
    return model.cancellation_report(found, SIGNED, 0.3).select("measure", "e", "total", F.round("share", 6).alias("share"))


# Strata


def _bands(method: str):
    def run(s, d):
        tagged = tagging.tag_records(line(s, d), TINY)
        found = regions.find_regions(tagged, TINY)
        return strata.bands(tagged, found, "price", CENTS["price"], 6, method, bins=16)

    return run


def _bands_sql(method: str) -> str:
    size = {"cum_sqrt_f": "sqrt(f)", "quantile": "f::DOUBLE"}.get(method)
    place = "floor(round(6 * bin / 16.0::DOUBLE, 9))" if size is None else f"floor(round(6 * (sum({size}) OVER (PARTITION BY region_id ORDER BY bin) - {size} / 2) / sum({size}) OVER (PARTITION BY region_id), 9))"
    hist = f"SELECT region_id, {strata.bin_of('v', 'lo_price', 'hi_price', 16)} AS bin, count(*) AS f FROM (SELECT {oracle.REGION} AS region_id, {CENTS['price']} AS v FROM tagged) JOIN regions USING (region_id) GROUP BY 1, 2"
    return oracle.regions(TINY).add(hist=hist).select(f"SELECT region_id, bin, least(5, {place})::INT AS band FROM hist")


for _m in ("cum_sqrt_f", "width", "quantile"):
    QUERIES[f"strata_{_m}"], SQL[f"strata_{_m}"] = _bands(_m), _bands_sql(_m)


QUERIES["strata_cut_if"] = lambda s, d: strata.band_strata(strata.with_band(tagging.tag_records(line(s, d), TINY), *(x := _cut_wide(s, d)), "price", CENTS["price"]), CENTS).select("region_id", "n", "y_price")
SQL["strata_cut_if"] = oracle.banded(TINY, "price", cut_if=0.58).select("SELECT region_id, n, y_price FROM regions")


def _cut_wide(s, d):
    """Only regions whose coefficient of variation is 0.58 or more are cut."""
    tagged = tagging.tag_records(line(s, d), TINY)
    found = regions.find_regions(tagged, TINY)
    return found, strata.bands(tagged, found, "price", CENTS["price"], 6, cut_if=0.58)


TWO = {**CENTS, "quantity": "cast(l_quantity as bigint)"}
TWO_SUMS = Workload(tuple(AggQuery(q.qid, q.where, agg=Agg("sum", "price" if q.qid % 2 else "quantity")) for q in TINY.queries), TWO).normalised()


_THIRDS = [f"least(2, floor(round(3 * {strata.bin_of(x, f'lo_{m}', f'hi_{m}')} / 64.0::DOUBLE, 9)))::INT" for m, x in TWO.items()]


@query(oracle.regions(TWO_SUMS).select(f"SELECT region_id, count(*) AS n, sum(q)::BIGINT AS total FROM (SELECT region_id || '#' || (3 * {_THIRDS[0]} + {_THIRDS[1]}) AS region_id, {TWO['quantity']} AS q FROM (SELECT *, {oracle.REGION} AS rid FROM tagged) t JOIN regions r ON r.region_id = rid) GROUP BY 1"))
def strata_two_measures(s, d):
    """Regions cut by the width of two measures crossed."""
    own = lifted.stratify(line(s, d), TWO_SUMS, 3, ["price", "quantity"], "width")
    return own.cells.select("region_id", "n", F.col("y_quantity").alias("total"))


@query("WITH x AS (" + oracle.regions(TWO_SUMS).select("SELECT sum(yy_price - y_price::DOUBLE ** 2 / n) / sum(y_price)::DOUBLE ** 2 AS p, sum(yy_quantity - y_quantity::DOUBLE ** 2 / n) / sum(y_quantity)::DOUBLE ** 2 AS q FROM regions") + ") SELECT CASE WHEN p > q THEN 'price' ELSE 'quantity' END AS measure FROM x")
def strata_dominant_measure(s, d):
    """The one measure by which to cut when regions are cut once for all."""
    return s.createDataFrame([(strata.dominant_measure(_regions(s, d, TWO_SUMS), TWO_SUMS),)], "measure string")


# Allocation

_ALLOC = oracle.allocation(oracle.alpha(SEL, PARAMS), K_SQL)
_ALLOC_SUM = oracle.allocation(oracle.alpha(SUM, PARAMS), K_SQL)


def _weighed(s, d, w=SEL):
    return model.alpha(_regions(s, d, w), w, PARAMS)


QUERIES["alloc_closed_form"] = lambda s, d: allocate.closed_form(_weighed(s, d), budget(line(s, d))).select("region_id", F.round("k_raw", 5).alias("k_raw"))
SQL["alloc_closed_form"] = oracle.alpha(SEL, PARAMS).select(f"SELECT region_id, round({K_SQL} * sqrt(alpha) / (SELECT sum(sqrt(alpha)) FROM alpha), 5) AS k_raw FROM alpha")
QUERIES["alloc_capped"] = lambda s, d: allocate.capped(_weighed(s, d), budget(line(s, d))).select("region_id", F.round("k_raw", 5).alias("k_raw"))
SQL["alloc_capped"] = _ALLOC.select("SELECT region_id, round(k_raw, 5) AS k_raw FROM raw")
QUERIES["alloc_integer"] = lambda s, d: allocate.allocate(_weighed(s, d), budget(line(s, d))).select("region_id", "n", "k")
SQL["alloc_integer"] = _ALLOC.select("SELECT region_id, n, k FROM alloc")
QUERIES["alloc_systematic"] = lambda s, d: allocate.integers(allocate.capped(_weighed(s, d), budget(line(s, d))), budget(line(s, d)), method="systematic").select("region_id", "k")
_OFFSET = (2654435761 % 2**32) / 2**32
SQL["alloc_systematic"] = _ALLOC.add(
    frac="SELECT region_id, n, floor(round(k_raw, 9))::BIGINT AS whole, round((k_raw - floor(round(k_raw, 9))) * 1e9)::BIGINT AS f FROM raw",
    run="SELECT *, sum(f) OVER (ORDER BY region_id) AS c FROM frac",
).select(f"SELECT region_id, least(n, whole + (floor(c / 1e9::DOUBLE + {_OFFSET!r}) - floor((c - f) / 1e9::DOUBLE + {_OFFSET!r}))::BIGINT)::BIGINT AS k FROM run")
_BEST = _ALLOC.add(
    units="SELECT region_id, alpha, CASE WHEN u > 1 THEN alpha / (u * (u - 1)) ELSE 1e308 END AS worth FROM (SELECT region_id, alpha, unnest(range(1, n + 1)) AS u FROM alpha)",
    best=f"SELECT region_id, any_value(alpha) AS alpha, count(*) AS k FROM (SELECT * FROM units ORDER BY worth DESC, region_id LIMIT {K_SQL}) GROUP BY 1",
)


@query(_BEST.select("SELECT round((SELECT sum(alpha / k) FROM alloc) * 1e6, 4) AS greedy, round((SELECT sum(alpha / k) FROM best) * 1e6, 4) AS optimum"))
def alloc_exact(s, d):
    """Greedy rounding beside the integer optimum: the modelled errors, in millionths."""
    own, k = _weighed(s, d), budget(line(s, d))
    best = allocate.allocate_exact([(r.region_id, r.n, r.alpha) for r in own.collect()], k)
    got = allocate.allocate(own, k).collect()
    greedy, optimum = sum(r.alpha / r.k for r in got), sum(r.alpha / best[r.region_id] for r in got)
    return s.createDataFrame([(round(greedy * 1e6, 4), round(optimum * 1e6, 4))], "greedy double, optimum double")


QUERIES["alloc_in_cluster"] = lambda s, d: allocate.allocate(settle(_weighed(s, d)), budget(line(s, d)), driver_strata=5).select("region_id", "n", "k")
SQL["alloc_in_cluster"] = SQL["alloc_integer"]


@query(_ALLOC.select("SELECT round(sum(alpha / k) * 1e6, 4) AS mse, round(sum(alpha / k - alpha / n) * 1e6, 4) AS with_finite_strata FROM alloc WHERE alpha > 0"))
def approx_mse(s, d):
    got = allocate.allocate(_weighed(s, d), budget(line(s, d)))
    return s.createDataFrame([(round(model.approx_mse(got) * 1e6, 4), round(model.approx_mse(got, fpc=True) * 1e6, 4))], "mse double, with_finite_strata double")


# Merging

FEW = 20  # rows of a sample that strata outnumber
_FEW = oracle.allocation(oracle.alpha(SEL, PARAMS), str(FEW), pre="z", min_one=False, name="first")
_MAPS = {"tag_order": oracle.tag_order(oracle.alpha(SEL, PARAMS), FEW), "nearest": oracle.nearest(_FEW, "first"), "residual": oracle.residual(_FEW, "first")}
QUERIES["merge_tag_order"] = lambda s, d: merge.merge_by_tag_order(_weighed(s, d), FEW)
for _how in ("nearest", "residual"):
    QUERIES[f"merge_{_how}"] = lambda s, d, how=_how: getattr(merge, f"merge_{how}")(settle(allocate.allocate(_weighed(s, d), FEW, min_one=False)))
for _how, _steps in _MAPS.items():
    SQL[f"merge_{_how}"] = _steps.select("SELECT region_id, stratum FROM map")
    _malloc = oracle.allocation(oracle.merged(_steps, SEL, PARAMS), str(FEW), source="malpha", pre="m", name="alloc")
    _drawn = oracle.drawn(_malloc, region=f"(SELECT stratum FROM map WHERE map.region_id = {oracle.REGION})")
    QUERIES[f"lifted_merge_{_how}"] = lambda s, d, how=_how: lifted.build(line(s, d), SEL, FEW, PARAMS, merge_how=how).rows.select("row_hash", "region_id", "n", "k")
    SQL[f"lifted_merge_{_how}"] = _drawn.select("SELECT row_hash, region_id, n, k FROM drawn")
    QUERIES[f"lifted_merge_{_how}_estimates"] = lambda s, d, how=_how: estimate.estimate(lifted.build(line(s, d), SEL, FEW, PARAMS, merge_how=how).rows, SEL).select("qid", "e", F.round("est", 2).alias("answer"))
    SQL[f"lifted_merge_{_how}_estimates"] = oracle.answers(_drawn, SEL, "drawn", "scale", "ans").select("SELECT qid, e, round(answer, 2) AS answer FROM ans")
QUERIES["lifted_merge_none"] = lambda s, d: lifted.build(line(s, d), SEL, FEW, PARAMS, merge_how="none").rows.select("row_hash", "region_id", "n", "k")
SQL["lifted_merge_none"] = oracle.drawn(_FEW, "first").select("SELECT row_hash, region_id, n, k FROM drawn")

# The lifted sample and its estimates

for _name, _w, _a in (("count", SEL, _ALLOC), ("sum", SUM, _ALLOC_SUM)):
    QUERIES[f"lifted_rows_{_name}"] = lambda s, d, w=_w: lifted.build(line(s, d), w, budget(line(s, d)), PARAMS).rows.select("row_hash", "region_id", "n", "k")
    SQL[f"lifted_rows_{_name}"] = oracle.drawn(_a).select("SELECT row_hash, region_id, n, k FROM drawn")
for _name, _w in (("count", SEL), ("sum", SUM), ("avg", AVG), ("groupby", GROUPED)):
    QUERIES[f"lifted_estimates_{_name}"] = lambda s, d, w=_w: estimate.estimate(lifted.build(line(s, d), w, budget(line(s, d)), PARAMS).rows, w).select("qid", "e", F.round("est", 2).alias("answer"))
    SQL[f"lifted_estimates_{_name}"] = oracle.answers(oracle.drawn(oracle.allocation(oracle.alpha(_w, PARAMS), K_SQL)), _w, "drawn", "scale", "ans").select("SELECT qid, e, round(answer, 2) AS answer FROM ans")
QUERIES["lifted_train_count_exact"] = lambda s, d: estimate.estimate(lifted.build(line(s, d), TINY, budget(line(s, d)), PARAMS).rows, TINY).select("qid", "e", F.round("est", 4).alias("answer"))
SQL["lifted_train_count_exact"] = _exact_sql(TINY)
_CI = oracle.intervals(oracle.drawn(_ALLOC_SUM), SUM, "price")
QUERIES["lifted_intervals"] = lambda s, d: estimate.intervals(lifted.build(line(s, d), SUM, budget(line(s, d)), PARAMS).rows, SUM).select("qid", "e", *[F.round(F.col(c) / 1e6, 2).alias(c) for c in ("est", "stderr", "lo", "hi")])
SQL["lifted_intervals"] = _CI.select("SELECT qid, e, round(est / 1e6, 2) AS est, round(se / 1e6, 2) AS stderr, round(lo / 1e6, 2) AS lo, round(hi / 1e6, 2) AS hi FROM ci")
_BANDED = oracle.allocation(oracle.alpha(SUM, PARAMS, oracle.banded(SUM, "price")), K_SQL)
_BANDED_DRAWN = oracle.drawn(_BANDED, region="stratum", source="rows")
QUERIES["lifted_bands"] = lambda s, d: lifted.build(line(s, d), SUM, budget(line(s, d)), PARAMS, h=6).rows.select("row_hash", "region_id", "n", "k")
SQL["lifted_bands"] = _BANDED_DRAWN.select("SELECT row_hash, region_id, n, k FROM drawn")
QUERIES["lifted_bands_estimates"] = lambda s, d: estimate.estimate(lifted.build(line(s, d), SUM, budget(line(s, d)), PARAMS, h=6).rows, SUM).select("qid", "e", F.round(F.col("est") / 100, 2).alias("answer"))
SQL["lifted_bands_estimates"] = oracle.answers(_BANDED_DRAWN, SUM, "drawn", "scale", "ans").select("SELECT qid, e, round(answer / 100, 2) AS answer FROM ans")
for _name, _sql in (
    ("pruned", oracle.alpha(SEL, PARAMS).add(freq=_FREQ.own["freq"].replace("wt ", "w0 "), kept="SELECT region_id FROM (SELECT region_id, sum(w) AS f, any_value(n) AS n FROM elem JOIN w0 USING (e) GROUP BY 1) ORDER BY f ** 2 * n ** 2 DESC, region_id LIMIT 20", weighed="SELECT region_id, n, CASE WHEN region_id IN (SELECT region_id FROM kept) THEN alpha ELSE 0 END AS alpha FROM alpha")),
    ("proportional", oracle.regions(SEL).add(weighed="SELECT region_id, n, n::DOUBLE ** 2 AS alpha FROM regions")),
):
    if _name == "pruned":
        _sql.own.pop("freq")
    _own = oracle.drawn(oracle.allocation(_sql, K_SQL, source="weighed"))
    _how = {"most_regions": 20} if _name == "pruned" else {"proportional": True}
    QUERIES[f"lifted_{_name}"] = lambda s, d, how=_how: lifted.build(line(s, d), SEL, budget(line(s, d)), PARAMS, **how).rows.select("row_hash", "region_id", "n", "k")
    SQL[f"lifted_{_name}"] = _own.select("SELECT row_hash, region_id, n, k FROM drawn")
    _err = oracle.answers(oracle.answers(_own, SEL, "tagged", "1", "truth"), SEL, "drawn", "scale", "est")
    QUERIES[f"lifted_{_name}_error"] = lambda s, d, how=_how: _relative(s, d, lifted.build(line(s, d), SEL, budget(line(s, d)), PARAMS, **how).rows)
    SQL[f"lifted_{_name}_error"] = _err.select("SELECT qid, round(abs(t.answer - coalesce(x.answer, 0)) / t.answer, 6) AS rel_err FROM truth t LEFT JOIN est x USING (qid, e)")
_MIXED_DRAWN = oracle.drawn(oracle.allocation(oracle.alpha(MIXED, PARAMS), K_SQL))
QUERIES["lifted_mixed_estimates"] = lambda s, d: estimate.estimate(lifted.build(line(s, d), MIXED, budget(line(s, d)), PARAMS).rows, MIXED).select("qid", "e", F.round("est", 2).alias("answer"))
SQL["lifted_mixed_estimates"] = oracle.answers(_MIXED_DRAWN, MIXED, "drawn", "scale", "ans").select("SELECT qid, e, round(answer, 2) AS answer FROM ans")
EXPRESSION = Workload(tuple(AggQuery(q.qid, q.where, agg=Agg("sum", "net" if q.qid % 2 else "price")) for q in SEL.queries), {**CENTS, "net": "cast(round(l_extendedprice * 100) as bigint) * (100 - cast(round(l_discount * 100) as bigint)) + cast(l_quantity as bigint)"}).normalised()
QUERIES["lifted_expression_estimates"] = lambda s, d: estimate.estimate(lifted.build(line(s, d), EXPRESSION, budget(line(s, d)), PARAMS).rows, EXPRESSION).select("qid", "e", F.round(F.col("est") / 1e4, 2).alias("answer"))
SQL["lifted_expression_estimates"] = oracle.answers(oracle.drawn(oracle.allocation(oracle.alpha(EXPRESSION, PARAMS), K_SQL)), EXPRESSION, "drawn", "scale", "ans").select("SELECT qid, e, round(answer / 1e4, 2) AS answer FROM ans")


def _relative(s, d, rows):
    both = estimate.align(estimate.exact(tagging.tag_records(line(s, d), SEL), SEL), estimate.estimate(rows, SEL))
    return both.select("qid", F.round(F.abs(F.col("exact") - F.col("est")) / F.col("exact"), 6).alias("rel_err"))


@query(oracle.answers(oracle.drawn(_ALLOC), SEL, "drawn", "scale", "ans").select("SELECT qid, e, round(answer, 2) AS answer FROM ans"))
def lifted_side_scale(s, d):
    rows, side = lifted.build(line(s, d), SEL, budget(line(s, d)), PARAMS).side_scale()
    return estimate.estimate(rows.join(F.broadcast(side), "region_id"), SEL).select("qid", "e", F.round("est", 2).alias("answer"))


_STAR_SQL = oracle.answers(oracle.drawn(oracle.allocation(oracle.alpha(STAR, PARAMS), K_SQL)), STAR, "drawn", "scale", "ans").select("SELECT qid, e, round(answer, 2) AS answer FROM ans")


@query(_STAR_SQL)
def lifted_star_prejoined(s, d):
    """The sample is stored with its dimensions."""
    return estimate.estimate(lifted.build(star(s, d), STAR, budget(line(s, d)), PARAMS).rows, STAR).select("qid", "e", F.round("est", 2).alias("answer"))


@query(_STAR_SQL)
def lifted_star_late_join(s, d):
    """The sample holds fact columns only; dimensions join when a query comes."""
    rows = lifted.build(star(s, d), STAR, budget(line(s, d)), PARAMS).rows.select(*line(s, d).columns, "scale")
    again = tagging.join_dims(rows, {t: s.read.parquet(f"{d}/{t}.parquet") for t in ("part", "supplier")}, STAR)
    return estimate.estimate(tagging.tag_records(again, STAR), STAR).select("qid", "e", F.round("est", 2).alias("answer"))


NESTED = Workload((AggQuery(1, "big_order"), AggQuery(2, "big_order AND l_discount > 0.05")), CENTS).normalised()


@query(oracle.answers(oracle.tagged(NESTED, "SELECT *, l_orderkey IN (SELECT o_orderkey FROM orders WHERE o_totalprice > 300000) AS big_order FROM lineitem"), NESTED, "tagged", "1", "ans").select("SELECT qid, e, answer FROM ans"))
def lifted_nested(s, d):
    """Queries with an IN subquery: the subquery is evaluated exactly, its flag is tagged like any condition."""
    df = rewrite.exists_flag(line(s, d), s.read.parquet(f"{d}/orders.parquet").where("o_totalprice > 300000"), "l_orderkey", "o_orderkey", "big_order")
    return estimate.estimate(lifted.build(df, NESTED, budget(df), PARAMS).rows, NESTED).select("qid", "e", F.round("est", 4).alias("answer"))


_NEST = "SELECT l.*, NOT EXISTS (SELECT 1 FROM orders WHERE o_orderkey = l_orderkey AND o_totalprice > 100000) AS small_order, l_quantity > (SELECT avg(l_quantity) FROM lineitem) AS above FROM lineitem l"
NESTS = Workload((AggQuery(1, "small_order"), AggQuery(2, "above"), AggQuery(3, "above AND NOT small_order")), CENTS).normalised()


@query(oracle.answers(oracle.tagged(NESTS, _NEST), NESTS, "tagged", "1", "ans").select("SELECT qid, e, answer FROM ans"))
def lifted_nested_kinds(s, d):
    """Queries with a NOT EXISTS and with a scalar subquery."""
    orders = s.read.parquet(f"{d}/orders.parquet").where("o_totalprice > 100000")
    df = rewrite.exists_flag(line(s, d), orders, "l_orderkey", "o_orderkey", "small_order", negated=True)
    df = rewrite.scalar_flag(df, line(s, d).agg(F.avg("l_quantity")), "l_quantity", ">", "above")
    return estimate.estimate(lifted.build(df, NESTS, budget(df), PARAMS).rows, NESTS).select("qid", "e", F.round("est", 4).alias("answer"))


ORDERS = Workload((AggQuery(1, "o_orderpriority = '1-URGENT'", relation="orders"), AggQuery(2, "o_totalprice > 200000", relation="orders")), {}).normalised()


def _prefixed(name: str, w: Workload) -> str:
    own = oracle.alpha(w, PARAMS, source=f"SELECT * FROM {name}", relation=name)
    return own.select(f"SELECT '{name}/' || region_id AS region_id, n, alpha FROM alpha")


@query(oracle.allocation(oracle.Steps(pooled=f"SELECT * FROM ({_prefixed('lineitem', TINY)}) UNION ALL SELECT * FROM ({_prefixed('orders', ORDERS)})"), "500", source="pooled").select("SELECT region_id, n, k FROM alloc"))
def lifted_multi_relation(s, d):
    got = lifted.build_multi({"lineitem": (line(s, d), TINY), "orders": (s.read.parquet(f"{d}/orders.parquet"), ORDERS)}, 500, PARAMS)
    return got["lineitem"].strata.unionByName(got["orders"].strata).select("region_id", "n", "k")


# The old rows have a discount under 5 cents on tax over 2 cents only, so that the new ones open new regions.
_OLD = "l_orderkey % 10 > 0 AND l_discount < 0.08"
_GROWN = oracle.allocation(oracle.alpha(TINY, PARAMS, source=f"SELECT * FROM lineitem WHERE {_OLD}"), "200").add(
    every=f"SELECT *, {oracle.REGION} AS rid FROM (SELECT *, {', '.join(['concat_ws(' + repr(',') + ', ' + ', '.join(f'CASE WHEN {q.where} THEN {q.element("duckdb")} END' for q in TINY.queries) + ')'])} AS tag, {row_hash('lineitem', 42, 'duckdb')} AS row_hash FROM lineitem)",
    sizes="SELECT rid AS region_id, count(*) AS n FROM every GROUP BY 1",
    rate="SELECT sum(k) / sum(n)::DOUBLE AS rate FROM alloc",
    grown="SELECT region_id, s.n, least(s.n, coalesce(a.k, greatest(1, ceil(round(s.n * rate, 9)))))::BIGINT AS k FROM sizes s LEFT JOIN alloc a USING (region_id), rate",
    gdrawn="SELECT r.* EXCLUDE (rank), g.n, g.k, g.n::DOUBLE / g.k AS scale FROM (SELECT *, row_number() OVER (PARTITION BY rid ORDER BY row_hash) AS rank FROM every) r JOIN grown g ON g.region_id = r.rid WHERE rank <= g.k",
)


def _absorbed(s, d):
    """A sample of most rows takes in the rest, new regions among it."""
    df = hashed(tagging.tag_records(line(s, d), TINY)).withColumn("region_id", regions.region_id())
    return lifted.build(line(s, d).where(_OLD), TINY, 200, PARAMS).absorb(df.where(f"NOT ({_OLD})"))


QUERIES["lifted_absorb"] = lambda s, d: _absorbed(s, d).rows.select("row_hash", "region_id", "n", "k")
SQL["lifted_absorb"] = _GROWN.select("SELECT row_hash, rid AS region_id, n, k FROM gdrawn")
QUERIES["lifted_absorb_estimates"] = lambda s, d: estimate.estimate(_absorbed(s, d).rows, TINY).select("qid", "e", F.round("est", 2).alias("answer"))
SQL["lifted_absorb_estimates"] = oracle.answers(_GROWN, TINY, "gdrawn", "scale", "ans").select("SELECT qid, e, round(answer, 2) AS answer FROM ans")


# Baselines

_H = row_hash("lineitem", 42, "duckdb")
_U = f"(({_H} + 0.5) / {float(1 << 60)!r})"
QUERIES["uniform_fixed"] = lambda s, d: baselines.uniform(line(s, d), budget(line(s, d))).rows.select("row_hash")
SQL["uniform_fixed"] = f"SELECT {_H} AS row_hash FROM lineitem ORDER BY 1 LIMIT {K_SQL}"
QUERIES["uniform_bernoulli"] = lambda s, d: baselines.uniform_bernoulli(line(s, d), 0.05).rows.select("row_hash", "scale")
SQL["uniform_bernoulli"] = f"SELECT {_H} AS row_hash, 20.0::DOUBLE AS scale FROM lineitem WHERE {_U} < 0.05"


@query("SELECT 500 AS n, 500 AS of_the_relation FROM lineitem LIMIT 1")
def uniform_reservoir(s, d):
    """How many rows a reservoir of 500 holds, and how many of them are the relation's (the rows themselves vary by partition)."""
    got = settle(baselines.reservoir(line(s, d), 500))
    return got.agg(F.count("*").alias("n")).withColumn("of_the_relation", F.lit(got.join(line(s, d).select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"), ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"], "left_semi").count()))


_USES = " + ".join(f"CASE WHEN {q.where} THEN 1 ELSE 0 END" for q in SEL.queries)
QUERIES["weighted_poisson"] = lambda s, d: baselines.weighted(line(s, d), SEL, budget(line(s, d))).rows.select("row_hash", F.round("scale", 6).alias("scale"))
SQL["weighted_poisson"] = f"WITH t AS (SELECT {_H} AS row_hash, ({_USES})::DOUBLE AS f FROM lineitem), p AS (SELECT row_hash, {K_SQL} * f / (SELECT sum(f) FROM t) AS p FROM t WHERE f > 0) SELECT row_hash, round(1 / p, 6) AS scale FROM p WHERE p > (row_hash + 0.5) / {float(1 << 60)!r}"
QUERIES["weighted_fixed"] = lambda s, d: baselines.weighted(line(s, d), SEL, budget(line(s, d)), "fixed").rows.select("row_hash")
SQL["weighted_fixed"] = f"WITH t AS (SELECT {_H} AS row_hash, {_USES} AS f FROM lineitem) SELECT row_hash FROM t WHERE f > 0 ORDER BY -ln(1 - (row_hash + 0.5) / {float(1 << 60)!r}) / f, row_hash LIMIT {K_SQL}"
_SKEWED = f"[{','.join(map(str, zipf_values(2.0)))}][({row_hash('lineitem', 7, 'duckdb')} % {CELLS})::INT + 1]::BIGINT"


def _split_sql(ko: int, k: int = 400) -> str:
    """Outliers by trying every split of ko between both ends; a weighted sample of the rest."""
    return f"""
WITH t AS (SELECT {_H} AS h, ({_USES})::DOUBLE AS f, {_SKEWED} AS v FROM lineitem),
tot AS (SELECT count(*) AS n, sum(v)::DOUBLE AS s, sum(v::DOUBLE ** 2) AS q FROM t),
lo AS (SELECT *, sum(v::DOUBLE) OVER (ORDER BY r) AS s, sum(v::DOUBLE ** 2) OVER (ORDER BY r) AS q FROM (SELECT h, v, row_number() OVER (ORDER BY v, h) AS r FROM t) WHERE r <= {ko}),
hi AS (SELECT *, sum(v::DOUBLE) OVER (ORDER BY r) AS s, sum(v::DOUBLE ** 2) OVER (ORDER BY r) AS q FROM (SELECT h, v, row_number() OVER (ORDER BY v DESC, h DESC) AS r FROM t) WHERE r <= {ko}),
cut AS (SELECT i FROM range({ko} + 1) x(i) LEFT JOIN lo ON lo.r = i LEFT JOIN hi ON hi.r = {ko} - i, tot
  ORDER BY (tot.q - coalesce(lo.q, 0) - coalesce(hi.q, 0)) / (n - {ko}) - ((tot.s - coalesce(lo.s, 0) - coalesce(hi.s, 0)) / (n - {ko})) ** 2, i LIMIT 1),
o AS (SELECT h FROM lo, cut WHERE r <= i UNION SELECT h FROM hi, cut WHERE r <= {ko} - i),
m AS (SELECT *, h IN (SELECT h FROM o) AS out FROM t),
p AS (SELECT h, out, CASE WHEN out THEN 1 ELSE ({k} - (SELECT count(*) FROM m WHERE out)) * f / (SELECT sum(f) FROM m WHERE NOT out) END AS p FROM m WHERE out OR f > 0)
SELECT h AS row_hash, round(1 / p, 6) AS scale FROM p WHERE out OR p > (h + 0.5) / {float(1 << 60)!r}"""


for _s in (25, 50, 75):
    QUERIES[f"outlier_split_{_s}"] = lambda s, d, share=_s: baselines.outlier_split(with_skewed_price(line(s, d), 2.0), SEL, 400, "skewed_cents", share / 100).rows.select("row_hash", F.round("scale", 6).alias("scale"))
    SQL[f"outlier_split_{_s}"] = _split_sql(4 * _s)
_CELLS = f"[{','.join(map(str, zipf_values(2.0)))}]"
QUERIES["skewed_price"] = lambda s, d: with_skewed_price(line(s, d), 2.0).groupBy("skewed_cents").agg(F.count("*").alias("n"))
SQL["skewed_price"] = f"SELECT {_CELLS}[({row_hash('lineitem', 7, 'duckdb')} % {CELLS})::INT + 1]::BIGINT AS skewed_cents, count(*) AS n FROM lineitem GROUP BY 1"


def _lattice_sql(kind: str) -> str:
    shares = {"house": ["n / (SELECT sum(n) FROM g)"], "senate": ["1.0 / (SELECT count(*) FROM g)"]}
    shares["basic"] = shares["house"] + shares["senate"]
    shares["all"] = shares["basic"] + ["n / sum(n) OVER (PARTITION BY l_returnflag) / (SELECT count(DISTINCT l_returnflag) FROM g)", "n / sum(n) OVER (PARTITION BY l_linestatus) / (SELECT count(DISTINCT l_linestatus) FROM g)"]
    own = ", ".join(f"({x})::DOUBLE" for x in shares[kind])
    return f"WITH g AS (SELECT l_returnflag, l_linestatus, count(*)::DOUBLE AS n FROM lineitem GROUP BY 1, 2), s AS (SELECT *, greatest({own}) AS share FROM g) SELECT l_returnflag, l_linestatus, round(share / (SELECT sum(share) FROM s) * 300, 5) AS k_raw FROM s"


for _kind in ("all", "house", "senate", "basic"):
    QUERIES[f"lattice_{_kind}"] = lambda s, d, kind=_kind: baselines.lattice_allocation(line(s, d), ["l_returnflag", "l_linestatus"], 300, kind).select("l_returnflag", "l_linestatus", F.round("k_raw", 5).alias("k_raw"))
    SQL[f"lattice_{_kind}"] = _lattice_sql(_kind)
QUERIES["lattice_sample"] = lambda s, d: estimate.estimate(tagging.tag_records(baselines.grouping_lattice(line(s, d), ["l_returnflag", "l_linestatus"], 300).rows, GROUPS), GROUPS).select("qid", "e", F.round("est", 2).alias("answer"))
_LATTICE = oracle.tagged(GROUPS).add(raw_shares=_lattice_sql("all").replace("round(share / (SELECT sum(share) FROM s) * 300, 5)", "share / (SELECT sum(share) FROM s) * 300").replace("SELECT l_returnflag, l_linestatus, share", "SELECT l_returnflag, l_linestatus, n, share"), weighed="SELECT concat_ws('|', l_returnflag, l_linestatus) AS region_id, n::BIGINT AS n, k_raw ** 2 AS alpha FROM raw_shares")
SQL["lattice_sample"] = oracle.answers(oracle.drawn(oracle.allocation(_LATTICE, "300", source="weighed"), region="concat_ws('|', l_returnflag, l_linestatus)"), GROUPS, "drawn", "scale", "ans").select("SELECT qid, e, round(answer, 2) AS answer FROM ans")


@query("SELECT round(var_pop(l_extendedprice) / 3000, 4) AS variance FROM lineitem")
def uniform_variance(s, d):
    """Squared error of a mean from 3,000 uniform rows."""
    return s.createDataFrame([(round(estimate.uniform_variance(line(s, d), "l_extendedprice", 3000), 4),)], "variance double")


# Errors

_ERR = oracle.answers(oracle.answers(oracle.drawn(oracle.allocation(oracle.alpha(GROUPED, PARAMS), K_SQL)), GROUPED, "tagged", "1", "truth"), GROUPED, "drawn", "scale", "est").add(err="SELECT qid, avg(abs(t.answer - coalesce(x.answer, 0)) / t.answer) AS rel, avg(((t.answer - coalesce(x.answer, 0)) / t.answer) ** 2) AS sq, count(*) AS groups FROM truth t LEFT JOIN est x USING (qid, e) GROUP BY qid")


def _errors(s, d):
    df = line(s, d)
    est = estimate.estimate(lifted.build(df, GROUPED, budget(df), PARAMS).rows, GROUPED)
    return estimate.query_errors(estimate.align(estimate.exact(tagging.tag_records(df, GROUPED), GROUPED), est))


QUERIES["err_groupby"] = lambda s, d: _errors(s, d).select("qid", F.round("rel_err", 6).alias("rel_err"), F.round("sq_err", 6).alias("sq_err"), "groups")
SQL["err_groupby"] = _ERR.select("SELECT qid, round(rel, 6) AS rel_err, round(sq, 6) AS sq_err, groups FROM err")
QUERIES["err_workload"] = lambda s, d: estimate.workload_errors(_errors(s, d), GROUPED).select(*[F.round(c, 6).alias(c) for c in ("l1", "mse", "rmse", "linf")])
SQL["err_workload"] = _ERR.select("SELECT round(avg(rel), 6) AS l1, round(avg(sq), 6) AS mse, round(sqrt(avg(sq)), 6) AS rmse, round(max(rel), 6) AS linf FROM err")
QUERIES["ci_coverage"] = lambda s, d: estimate.coverage(estimate.exact(tagging.tag_records(line(s, d), SUM), SUM), estimate.intervals(lifted.build(line(s, d), SUM, budget(line(s, d)), PARAMS).rows, SUM)).select("qid", "covered", F.round(F.col("width") / 1e6, 2).alias("width"))
SQL["ci_coverage"] = oracle.answers(_CI, SUM, "tagged", "1", "truth").select("SELECT qid, avg((answer BETWEEN lo AND hi)::INT::DOUBLE) AS covered, round(avg(hi - lo) / 1e6, 2) AS width FROM ci JOIN truth USING (qid, e) GROUP BY qid")

# Tuning and experiments

QUERIES["grid_surface"] = lambda s, d: tuning.surface(line(s, d), *SEL.split_half(), budget(line(s, d)), tuning.grid(5, 5))
for _how in ("grid", "random", "kfold"):
    QUERIES[f"tune_{_how}"] = lambda s, d, how=_how: s.createDataFrame([(how, p.delta, p.gamma) for p in [tuning.tune(line(s, d), SEL, 500, how, tries=9)[0]]], "method string, delta double, gamma double")
# Fewer queries and fractions than the functions' defaults (100 queries, fractions from 0.1 to 10 %), which run for minutes each;
# skew, overlap and workload sizes keep their whole range. The README lists what is reduced.
_SMALL = {"q": 16, "seeds": (1, 2)}
for _name, _how in {
    "fractions_count": _SMALL | {"fractions": (0.01, 0.1)}, "fractions_sum": _SMALL | {"fractions": (0.01, 0.1)}, "groups_only": _SMALL | {"fractions": (0.01, 0.1)},
    "overlap": _SMALL, "skew": _SMALL, "summary_against_lifted": _SMALL, "workload_size": {}, "warehouse": _SMALL | {"fractions": (0.05,)},
    "pruning": _SMALL, "outlier_shares": _SMALL, "bias": {"seeds": range(1, 11)}, "coverage": {}, "build_times": {"q": 16}, "tag_stores": {}, "star_at_equal_space": {"seeds": (1, 2)}, "answer_times": {},
}.items():
    QUERIES[f"experiment_{_name}"] = lambda s, d, f=getattr(experiments, _name), how=_how: f(s, d, **how)

# Front end and surrounding operators


@query("SELECT l_returnflag, count(*)::DOUBLE AS answer, false AS approximate FROM lineitem WHERE l_tax > 0.04 GROUP BY l_returnflag")
def sql_exact_fallback(s, d):
    return rewrite.approx_sql(s, "SELECT l_returnflag, COUNT(*) FROM lineitem WHERE l_tax > 0.04 GROUP BY l_returnflag", io.Catalog(), {"lineitem": line(s, d)})


@query(oracle.drawn(_ALLOC).select(f"SELECT l_returnflag, round(sum({CENTS['price']} * scale) / 100, 2) AS answer, true AS approximate FROM drawn WHERE l_tax > 0.04 GROUP BY 1"))
def sql_on_sample(s, d):
    catalog, df = io.Catalog(), line(s, d)
    catalog.register("lineitem", lifted.build(df, SEL, budget(df), PARAMS), CENTS)
    return rewrite.approx_sql(s, "SELECT l_returnflag, SUM(price) FROM lineitem WHERE l_tax > 0.04 GROUP BY l_returnflag", catalog, {"lineitem": df}, CENTS).withColumn("answer", F.round(F.col("answer") / 100, 2))


@query(f"SELECT fn, pred, count(*)::INT AS uses FROM ({_LOG_SQL}) GROUP BY fn, pred")
def workload_from_log(s, d):
    """The queries folded from a log with a text for every row of lineitem, and how often each is used."""
    log = _log(s, d)
    lines = log.count()
    return s.createDataFrame([(q.agg.fn, q.where, round(q.weight * lines)) for q in Workload.from_log(log, CENTS).queries], "fn string, pred string, uses int")


@query("SELECT c_custkey AS a, s_suppkey AS b FROM customer JOIN supplier ON c_custkey <= 15 * s_suppkey + s_nationkey AND 15 * s_suppkey <= c_custkey + c_nationkey")
def op_interval_join(s, d):
    """Customers and suppliers whose stretches of the customers' keys overlap: a nation's number is a stretch's length."""
    a = s.read.parquet(f"{d}/customer.parquet").select(F.col("c_custkey").alias("a"), F.col("c_custkey").alias("alo"), (F.col("c_custkey") + F.col("c_nationkey")).alias("ahi"))
    b = s.read.parquet(f"{d}/supplier.parquet").select(F.col("s_suppkey").alias("b"), (15 * F.col("s_suppkey")).alias("blo"), (15 * F.col("s_suppkey") + F.col("s_nationkey")).alias("bhi"))
    return relational.interval_join(a, b, ("alo", "ahi"), ("blo", "bhi"), 32).select("a", "b")


@query("SELECT event_id, (SELECT max_by(value, (ts, event_id)) FROM events p WHERE p.user_id = e.user_id AND p.ts <= e.ts AND p.event_type = 'purchase') AS last_purchase FROM events e WHERE event_type = 'click'")
def op_asof_join(s, d):
    events = s.read.parquet(f"{d}/events.parquet")
    bought = events.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max_by("value", "event_id").alias("last_purchase"))
    return relational.asof_join(events.where("event_type = 'click'").select("event_id", "user_id", "ts"), bought, "ts", "user_id", "last_purchase").select("event_id", "last_purchase")


@query("SELECT l_orderkey, l_linenumber, l_extendedprice FROM lineitem ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber LIMIT 50")
def op_top_k(s, d):
    return relational.top_k(line(s, d), [F.desc("l_extendedprice"), "l_orderkey", "l_linenumber"], 50).select("l_orderkey", "l_linenumber", "l_extendedprice")


@query(f"SELECT l_returnflag, h AS row_hash FROM (SELECT l_returnflag, {_H} AS h, row_number() OVER (PARTITION BY l_returnflag ORDER BY {_H}) AS r FROM lineitem) WHERE r <= 100")
def op_salted_bottom_k(s, d):
    return relational.salted_bottom_k(hashed(line(s, d)).select("l_returnflag", "row_hash").withColumn("k", F.lit(100)), "l_returnflag", "row_hash").select("l_returnflag", "row_hash")


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def op_cube(s, d):
    return line(s, d).cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("SELECT n, sum(n) OVER (ORDER BY l_shipdate)::BIGINT AS s FROM (SELECT l_shipdate, count(*) AS n FROM lineitem GROUP BY 1)")
def op_prefix_sum(s, d):
    days = line(s, d).groupBy("l_shipdate").agg(F.count("*").alias("n"))
    return merge.prefix_sum(days, ["l_shipdate"], "n", "s").select("n", "s")


@query("SELECT (props->>'$.k')::BIGINT AS k, count(*) AS n FROM events GROUP BY 1")
def op_json_props(s, d):
    return io.parse_props(s.read.parquet(f"{d}/events.parquet")).groupBy("k").agg(F.count("*").alias("n"))


DOCS = Workload((AggQuery(1, "n_chars > 1000", ("lang",), relation="documents"), AggQuery(2, "source = 'src1'", relation="documents")), {}).normalised()


@query(oracle.answers(oracle.tagged(DOCS, "SELECT doc_id, source, lang, n_chars FROM documents", relation="documents"), DOCS, "tagged", "1", "ans").select("SELECT qid, e, answer FROM ans"))
def facts_documents(s, d):
    """Another fact table, with room for every stratum."""
    df = s.read.parquet(f"{d}/documents.parquet").select("doc_id", "source", "lang", "n_chars")
    return estimate.estimate(lifted.build(df, DOCS, 10**9, PARAMS, relation="documents").rows, DOCS).select("qid", "e", F.col("est").alias("answer"))


# Streaming


def _stream(s, d):
    return windows.source(s, f"{d}/events.parquet*")


def _drained(s, df, mode="complete"):
    return windows.drain(df, f"{_temp(s)}/stream", mode)


def _arriving(s, d):
    """The events in four files, a part of the first stretch's rows only with the last."""
    return windows.source(s, windows.arrivals(s.read.parquet(f"{d}/events.parquet"), f"{_temp(s)}/arrivals", "event_id % 20 = 0"))


# What the watermark leaves: rows of the first quarter of time that come with the last file are too late.
_IN_TIME = "SELECT * FROM (SELECT *, floor(4 * (floor(epoch(ts)) - (SELECT floor(epoch(min(ts))) FROM events)) / (SELECT floor(epoch(max(ts))) - floor(epoch(min(ts))) FROM events)) AS part_no FROM events) WHERE NOT (part_no = 0 AND event_id % 20 = 0)"


@query(f"SELECT ts::DATE::VARCHAR AS day, event_type, count(*) AS n, sum(round(value * 100)::BIGINT)::BIGINT AS cents FROM ({_IN_TIME}) GROUP BY 1, 2")
def stream_late_rows(s, d):
    """Daily counts over several batches: state is carried from batch to batch, and rows that come after the watermark are dropped."""
    rows = _drained(s, windows.tumbling(_arriving(s, d)), "update")
    last = rows.groupBy("window", "event_type").agg(F.max_by(F.struct("n", "cents"), "batch").alias("x"))
    return last.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "x.n", "x.cents")


@query(f"SELECT event_id FROM (SELECT event_id, row_number() OVER (PARTITION BY event_type ORDER BY {row_hash('events', 42, 'duckdb')}) AS r FROM events) WHERE r <= 50")
def stream_bottom_k_batches(s, d):
    """The sample of a stream that comes in four batches is that of all its rows."""
    path = _temp(s)
    return windows.bottom_k(_arriving(s, d), 50, f"{path}/sample", f"{path}/log").select("event_id")


@query("SELECT user_id, count(*) AS n, sum(value_cents)::BIGINT AS cents FROM (SELECT user_id, round(value * 100)::BIGINT AS value_cents FROM events) GROUP BY user_id")
def stream_totals_batches(s, d):
    """Totals by user over four batches, without a watermark: no row is dropped."""
    rows = _arriving(s, d).groupBy("user_id").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))
    return _drained(s, rows, "complete")


@query("SELECT ts::DATE::VARCHAR AS day, event_type, count(*) AS n, sum(round(value * 100)::BIGINT)::BIGINT AS cents FROM events GROUP BY 1, 2")
def stream_tumbling(s, d):
    return _drained(s, windows.tumbling(_stream(s, d))).select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n", "cents")


@query("SELECT (ts::DATE - o)::DATE::VARCHAR AS day, count(*) AS n FROM events, (VALUES (0), (1)) t(o) GROUP BY 1")
def stream_sliding(s, d):
    return _drained(s, windows.sliding(_stream(s, d))).select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n")


@query("SELECT count(DISTINCT event_id) AS n FROM events")
def stream_without_repeats(s, d):
    return _drained(s, windows.without_repeats(_stream(s, d)), "append").agg(F.count("*").alias("n"))


@query(f"SELECT event_id FROM (SELECT event_id, row_number() OVER (PARTITION BY event_type ORDER BY {row_hash('events', 42, 'duckdb')}) AS r FROM events) WHERE r <= 50")
def stream_bottom_k(s, d):
    path = _temp(s)
    return windows.bottom_k(_stream(s, d), 50, f"{path}/sample", f"{path}/log").select("event_id")


@query("SELECT count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def stream_interval_join(s, d):
    left, right = _stream(s, d).where("event_type = 'click'"), _stream(s, d).where("event_type = 'purchase'")
    return _drained(s, windows.within(left, right), "append").agg(F.count("*").alias("n"))


@query("SELECT user_id, count(*) AS n FROM (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOURS THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, g")
def stream_session(s, d):
    return _drained(s, windows.session(_stream(s, d))).select("user_id", "n")


@query("SELECT event_type, upper(event_type) AS label, count(*) AS n FROM events GROUP BY ALL")
def stream_static_join(s, d):
    names = s.read.parquet(f"{d}/events.parquet").select("event_type").distinct().withColumn("label", F.upper("event_type"))
    return _drained(s, windows.with_static(_stream(s, d), names, "event_type").groupBy("event_type", "label").agg(F.count("*").alias("n")))


@query("SELECT deltas, n, round((0.5 + 0.5 * i / greatest(1, deltas - 1))::DOUBLE, 9) AS delta, round((0.5 * j / 3)::DOUBLE, 9) AS gamma FROM (SELECT *, unnest(range(deltas)) AS i FROM (SELECT l_linenumber AS deltas, count(*) AS n FROM lineitem GROUP BY 1)), range(4) b(j)")
def op_grid_udtf(s, d):
    """The table function joined laterally to the line numbers of lineitem, each a grid's side length, with their rows."""
    sides = line(s, d).where("l_linenumber is not null").groupBy(F.col("l_linenumber").alias("deltas")).agg(F.count("*").alias("n"))
    met = sides.lateralJoin(tuning.grid_udtf()(F.col("deltas").outer(), F.lit(4)))
    return met.select("deltas", "n", F.round("delta", 9).alias("delta"), F.round("gamma", 9).alias("gamma"))


_DRAWN = random.Random(5).choices(SEL.queries, [q.weight for q in SEL.queries])[0]


@query(f"SELECT inside, count(*) AS n, count_if(u < CASE WHEN inside THEN 0.9 ELSE 0.01 END)::BIGINT AS drawn FROM (SELECT ({_DRAWN.where}) AS inside, ({hash60(f'cast({row_hash("lineitem", 5, "duckdb")} as varchar)', 'duckdb')} % 1000003 + 0.5) / 1000003 AS u FROM lineitem) GROUP BY inside")
def lift_draw_query(s, d):
    """One random query of the lifted workload: how many records it keeps of the known query and takes in beside it."""
    got = draw_query(line(s, d), SEL, PARAMS, "lineitem", 5)
    return got.groupBy(F.expr(_DRAWN.where).alias("inside")).agg(F.count("*").alias("n"), F.count_if("drawn").alias("drawn"))


@query()
def model_simulation(s, d):
    """The modelled error beside the observed one over random queries and samples, for the regions of one query."""
    w = Workload(TINY.queries[:1], CENTS)
    own = allocate.allocate(model.alpha(_regions(s, d, w), w, PARAMS).persist(), 60).orderBy("region_id").collect()
    seen = model.simulate_mse([r.n for r in own], [r.k for r in own], [r.region_id != "" for r in own], PARAMS, 5000)
    return s.createDataFrame([(sum(r.alpha / r.k for r in own), seen)], "modelled double, observed double")


@query(_ERR.add(w="SELECT qid, 0.25::DOUBLE / sqrt(greatest(sq, 1e-12)) AS w FROM err").select("SELECT qid, round(w / (SELECT sum(w) FROM w), 6) AS weight FROM w"))
def objective_l1(s, d):
    """Weights after one step towards mean absolute error."""
    sq = {r.qid: r.sq_err for r in _errors(s, d).collect()}
    return s.createDataFrame([(q.qid, round(q.weight, 6)) for q in model.weights_for_l1(sq, GROUPED).queries], "qid int, weight double")


@query()
def objective_l1_rounds(s, d):
    """The modelled mean root error as weights follow it for six rounds; it ends no higher than it began."""
    _, trace = model.refine_l1(_regions(s, d), SEL, budget(line(s, d)), PARAMS, 6)
    if trace[-1] > trace[0] * (1 + 1e-9):
        raise AssertionError(trace)
    return s.createDataFrame(list(enumerate(trace)), "round_no int, objective double")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    from sampleforge import queries_relational

    return QUERIES | queries_relational.QUERIES


def oracle_sql() -> dict[str, str]:
    from sampleforge import queries_relational

    return SQL | queries_relational.SQL
