"""Worked examples with known answers, and the invariants of the methods."""

import itertools
import math

import pytest
from pyspark.sql import functions as F

from sampleforge.functions import columns
from sampleforge.operators import allocate, baselines, estimate, lifted, merge, model, regions, summary
from sampleforge.operators.draw import draw
from sampleforge.operators.lifting import LiftParams, log_prob, log_prob_single
from sampleforge.operators.tagging import tag_records
from sampleforge.plans.workload import Agg, AggQuery, Workload, from_queries

columns.ROW_KEYS |= {"ladder": "cast(c as string)", "revenue": "cast(product_id as string)", "values": "cast(v as string)", "pairs": "concat_ws('|', a, b, i)"}
W2 = Workload((AggQuery(1, "c between 10 and 50"), AggQuery(2, "c between 40 and 70")), {"c": "c"})
S2 = Workload((AggQuery(1, "c between 10 and 50", agg=Agg("sum", "c")), AggQuery(2, "c between 40 and 70", agg=Agg("sum", "c"))), {"c": "c"})
TAGS = ["0001", "0001,0002", "0002", ""]


@pytest.fixture(scope="module")
def ladder(spark):
    return spark.createDataFrame([(10 * k,) for k in range(1, 10)], "c int").persist()


@pytest.fixture(scope="module")
def found(ladder):
    return regions.find_regions(tag_records(ladder, W2), W2).persist()


def by_tag(df, *cols):
    got = {r["tag"] if "tag" in r else r["region_id"]: r for r in df.collect()}
    return [[got[t][c] for t in TAGS] for c in cols]


def test_uniform_pair_estimates(spark):
    rows = [(1, 10.0), (2, 10.0), (3, 10.0), (4, 1000.0)]
    w = Workload((AggQuery(1, "true", agg=Agg("sum", "revenue")),), {"revenue": "revenue"})
    got, errors = {}, []
    for pair in itertools.combinations(rows, 2):
        sample = spark.createDataFrame([(*r, 2.0) for r in pair], "product_id int, revenue double, scale double")
        est = estimate.estimate(tag_records(sample, w), w).first()["est"]
        got[est] = got.get(est, 0) + 1
        errors.append(((est - 1030) / 1030) ** 2)
    assert got == {40.0: 3, 2020.0: 3} and sum(errors) / 6 == pytest.approx(0.92383825)


def test_regions_and_importance(found):
    n, y = by_tag(found, "n", "y_c")
    assert n == [3, 2, 2, 2] and y == [60, 90, 130, 170]
    f = regions.with_frequency(found, W2)
    own = f.withColumn("ci", regions.importance()).withColumn("s1", regions.importance("sum", "c")).withColumn("s2", regions.importance("sum", "c", 2))
    assert by_tag(own, "f", "ci", "s1", "s2") == [[0.5, 1, 0.5, 0], [2.25, 4, 1, 0], [1800, 8100, 8450, 0], [900, 8100, 4225, 0]]
    assert [r.tag for r in regions.prune_regions(f, 2).collect()] == ["0001,0002", "0001"]
    assert regions.region_bound(2, 9) == 4 and found.count() <= 4


@pytest.mark.parametrize(("w", "params", "alpha", "k_raw", "k", "mse"), [
    (W2, LiftParams(0.9, 0.1), [0.04096077, 0.01820479, 0.01820479, 0.01820479], [2, 4 / 3, 4 / 3, 4 / 3], [2, 1, 1, 2], 0.06144116),
    (W2, LiftParams(0.9, 0.01), [0.0229931, 0.02224392, 0.0144716, 0.00244683], [1.933532, 1.901772, 1.533949, 0.630746], None, 0.03690165),
    (S2, LiftParams(0.9, 0.1), [0.0092673, 0.02085142, 0.04350482, 0.07439581], [0.8, 1.2, 1.733333, 2.266667], [1, 1, 2, 2], 0.08688092),
])
def test_allocation(found, w, params, alpha, k_raw, k, mse):
    own = model.alpha(found, w, params).persist()
    assert by_tag(own, "alpha")[0] == pytest.approx(alpha, rel=1e-5)
    raw = allocate.closed_form(own, 6)
    assert by_tag(raw, "k_raw")[0] == pytest.approx(k_raw, rel=1e-5)
    assert model.approx_mse(raw.withColumn("k", F.col("k_raw"))) == pytest.approx(mse, rel=1e-5)
    dense = model.alpha_dense([r.asDict() for r in found.collect()], w, params, None if w is W2 else "c")
    assert by_tag(own, "alpha")[0] == pytest.approx([dense[t] for t in TAGS], rel=1e-9)
    got = by_tag(allocate.allocate(own, 6), "k")[0]
    assert sum(got) == 6 and all(1 <= x <= n for x, n in zip(got, (3, 2, 2, 2), strict=True))
    if k:
        assert sorted(got) == sorted(k)
    best = allocate.allocate_exact([(r.region_id, r.n, r.alpha) for r in own.collect()], 6)
    cost = lambda a: sum(dense[t] / x for t, x in zip(TAGS, a, strict=True))
    assert cost(got) == pytest.approx(cost([best[t] for t in TAGS]))
    for method in ("systematic",):
        assert abs(sum(by_tag(allocate.integers(allocate.capped(own, 6), 6, method=method), "k")[0]) - 6) <= 1


def test_model_corners(found):
    even = model.alpha(found, W2, LiftParams(0.5, 0.5))
    assert by_tag(allocate.closed_form(even, 9), "k_raw")[0] == pytest.approx([3, 2, 2, 2])
    twice = Workload(tuple(AggQuery(q.qid, q.where, weight=7.0) for q in W2.queries), W2.measures)
    a, b = (by_tag(model.alpha(found, w, LiftParams()), "alpha")[0] for w in (W2, twice))
    assert a == pytest.approx(b)
    assert LiftParams(1, 0).regime() == "identical" and sum(by_tag(model.alpha(found, W2, LiftParams(1, 0)), "alpha")[0]) > 0
    assert [LiftParams(*p).regime() for p in ((1, 0.5), (0.5, 0), (0.5, 0.5), (0.9, 0.1))] == ["supersets", "subsets", "unrestricted", "between"]
    with pytest.raises(ValueError):
        LiftParams(0.4, 0.1)


def test_summary_cases(ladder, found):
    exact = {(r.qid): r.exact for r in estimate.exact_from_regions(found, W2).collect()}
    assert exact == {1: 5, 2: 4}
    a = summary.build_summary(ladder, W2, 4, relation="ladder")
    assert a.case == "A" and a.guarantee is None and {r.qid: r.est for r in summary.answer(a, W2).collect()} == exact
    b = summary.build_summary(ladder, W2, 2, relation="ladder")
    assert {r.tag: pytest.approx(r.rep_count) for r in b.rows.collect()} == {"0001,0002": 4, "0001": 1}
    natural = {r.qid: r.est for r in summary.answer(summary.build_summary(ladder, W2, 2, "natural", relation="ladder"), W2).collect()}
    assert sum(0.5 * ((natural[q] - exact[q]) / exact[q]) ** 2 for q in exact) == pytest.approx(0.125)
    s = summary.build_summary(ladder, S2, 2, freq_power=2, relation="ladder")
    kept = {r.tag: r.rep_c for r in s.rows.collect()}
    assert {r.qid: r.est for r in summary.answer(s, S2).collect()} == pytest.approx({1: 150, 2: 220})
    assert set(kept) in ({"0001,0002", "0002"}, {"0001,0002", "0001"})
    two = found.where("tag in ('0001,0002', '0001')")
    values = lambda df: {r.region_id: r.x for r in df.collect()}
    assert values(summary.fit_values(two, found, S2, "c")) == pytest.approx({"0001,0002": 220, "0001": -70})
    assert values(summary.fit_values_distributed(two, found, W2, None)) == pytest.approx({"0001,0002": 4, "0001": 1}, rel=1e-3)
    with pytest.warns(UserWarning, match="not converged"):
        summary.fit_values_distributed(two, found, W2, None, rounds=2)
    assert a.rows.columns == ["region_id", "tag", "rep", "rep_count"] and summary.build_summary(ladder, W2, 4, relation="ladder", columns="all").rows.columns[-1] == "rep_c"
    with pytest.warns(UserWarning, match="outside"):
        assert summary.answer(a, Workload((AggQuery(9, "c > 85"),), W2.measures)).count() == 0
    with pytest.warns(UserWarning, match="no error bound"):
        assert summary.answer_other(a, AggQuery(9, "c >= 10")).first()["est"] == 9


def test_allocation_holds_beyond_the_driver_bound(spark, found):
    """The cluster's bisection gives what the driver's heap gives, however many rows have to move."""
    import random

    rnd = random.Random(3)
    for rows, k in (([(f"r{i:03d}", rnd.randrange(1, 400), rnd.random() * 10 ** rnd.randrange(0, 5)) for i in range(300)], 900), ([(f"r{i:03d}", 3 if i else 100_000, 1e-9 if i else 1e9) for i in range(300)], 50_000), ([(f"r{i:03d}", 5, 0.0 if i % 2 else 1.0) for i in range(40)], 150)):
        strata = spark.createDataFrame(rows, "region_id string, n long, alpha double")
        near, far = ({r.region_id: r.k for r in allocate.allocate(strata, k, driver_strata=most).collect()} for most in (10**6, 5))
        worth = lambda got: sum(a / max(1, got[i]) for i, _, a in rows)  # noqa: E731, B023
        assert sum(near.values()) == sum(far.values()) == min(k, sum(n for _, n, _ in rows)) and worth(near) == pytest.approx(worth(far))
        assert all(0 <= far[i] <= n for i, n, _ in rows) and all(near[i] == far[i] for i, _, a in rows if a > 0)
        off = [{r.region_id: r.k for r in allocate.allocate(strata, k, method="systematic", driver_strata=most).collect()} for most in (10**6, 5)]
        assert off[0] == off[1] and abs(sum(off[0].values()) - k) <= 1


def test_merged_coefficients(spark, found):
    hosts = {"0001": 0.193747, "0001,0002": 0.202275, "0002": 0.148964}
    for host, want in hosts.items():
        mapping = spark.createDataFrame([(t, host if t == "" else t) for t in TAGS], "region_id string, stratum string")
        got = {r.region_id: r.alpha for r in merge.merged_strata(found, mapping, W2, LiftParams(0.9, 0.1)).collect()}
        assert got[host] == pytest.approx(want, rel=1e-4)


def test_prefix_sum_crosses_ranges(spark):
    df = spark.range(1000).selectExpr("id", "id % 7 as v")
    got = [r.s for r in merge.prefix_sum(df, ["id"], "v", "s").orderBy("id").collect()]
    assert got == list(itertools.accumulate(k % 7 for k in range(1000)))


def test_simulation_matches_the_model():
    args = [300, 200, 200, 200], [12, 10, 10, 8], [True, True, False, False], LiftParams(0.9, 0.05)
    assert model.simulate_mse(*args, draws=20000) == pytest.approx(0.0066206, rel=0.06)
    assert model.simulate_mse(*args, draws=20000, replacement=False) < model.simulate_mse(*args, draws=20000)


def test_query_distribution(spark):
    df = spark.createDataFrame([(k,) for k in range(1, 5)], "id int")
    w, p = Workload((AggQuery(1, "id in (3, 4)"),)), LiftParams(0.9, 0.1)
    total = sum(math.exp(log_prob_single(len(s & {3, 4}), len({3, 4} - s), len(s - {3, 4}), len({1, 2} - s), p)) for n in range(5) for s in map(set, itertools.combinations(range(1, 5), n)))
    assert total == pytest.approx(1) and math.exp(log_prob(df, "id in (3, 4)", w, p)) == pytest.approx(0.6561)


def test_baselines(spark, ladder):
    df = spark.createDataFrame([(a, b, i) for a, b, n in (("A", "x", 6), ("A", "y", 2), ("B", "x", 1), ("B", "y", 1)) for i in range(n)], "a string, b string, i int")
    got = {(r.a, r.b): (r.share, r.k_raw) for r in baselines.lattice_allocation(df, ["a", "b"], 4).collect()}
    assert [got[x][0] for x in (("A", "x"), ("A", "y"), ("B", "x"), ("B", "y"))] == pytest.approx([2.4, 4 / 3, 1, 1])
    assert [got[x][1] for x in (("A", "x"), ("A", "y"), ("B", "x"), ("B", "y"))] == pytest.approx([1.674419, 0.930233, 0.697674, 0.697674], rel=1e-5)
    for kind, want in (("house", 2.4), ("senate", 1.0)):
        assert {(r.a, r.b): r.share for r in baselines.lattice_allocation(df, ["a", "b"], 4, kind).collect()}[("A", "x")] == pytest.approx(want)
    p = {r.c: r.p for s in range(8) for r in baselines.weighted(ladder, W2, 3, relation="ladder", seed=s).rows.collect()}
    assert {p[c] for c in p if c <= 30 or c > 50} <= {1 / 3} and {p[c] for c in p if c in (40, 50)} <= {2 / 3} and p and not any(c > 70 for c in p)
    assert baselines.weighted(ladder, W2, 3, "fixed", "ladder").rows.count() == 3
    v = spark.createDataFrame([(x,) for x in (-90.0, 1.0, 2.0, 3.0, 100.0)], "v double")
    w = Workload((AggQuery(1, "true", agg=Agg("sum", "v")),), {"v": "v"})
    split = baselines.outlier_split(v, w, 4, "v", relation="values")
    assert {r.v for r in split.rows.where("scale = 1").collect()} >= {-90.0, 100.0} and baselines.outliers_of([-90, 1, 2, 3, 100], 2) == [-90, 100]
    assert baselines.uniform(ladder, 4, "ladder").rows.count() == 4 and baselines.reservoir(ladder, 4).count() == 4


def test_repeated_outliers_stay_what_they_are(spark):
    rows = [1.0, 2.0, 3.0, 2.0, 1.0, 2.0, 100.0, 100.0, -90.0, -90.0]
    v = spark.createDataFrame([(x,) for x in rows], "v double")
    w = Workload((AggQuery(1, "true", agg=Agg("sum", "v")),), {"v": "v"})
    for k in (8, 6, 20):
        kept = [r.v for r in baselines.outlier_split(v, w, k, "v", relation="values").rows.where("scale = 1").collect()]
        assert kept.count(100.0) == 2 and kept.count(-90.0) in (0, 2) and len(kept) <= 10


def test_collapsed_strata_have_a_spread(spark):
    w = Workload((AggQuery(1, "z > 0", agg=Agg("sum", "z")),), {"z": "z"})
    rows = spark.createDataFrame([(10.0, "0001", "a", 4, 1), (4.0, "0001", "b", 5, 1), (0.0, "", "c", 2, 1), (7.0, "0001", "d", 1, 1)], "z double, tag string, region_id string, n long, k long")
    got = {s: estimate.intervals(rows, w, singleton=s).first() for s in ("zero", "model", "collapse")}
    totals = [40.0, 20.0, 0.0]  # the three strata sampled by one row out of several stand together
    spread = 3 / 2 * (sum(t * t for t in totals) - sum(totals) ** 2 / 3)
    assert {x.est for x in got.values()} == {67.0} and got["zero"].stderr == 0 < got["model"].stderr
    assert got["collapse"].stderr ** 2 == pytest.approx(spread)


def test_intervals(spark):
    w = Workload((AggQuery(1, "z > 0", agg=Agg("sum", "z")),), {"z": "z"})
    rows = spark.createDataFrame([(10.0, "0001", "s", 4, 2), (0.0, "", "s", 4, 2)], "z double, tag string, region_id string, n long, k long")
    got = estimate.intervals(rows, w).first()
    assert got.est == 20 and got.stderr**2 == pytest.approx(200)


def test_draw_is_the_full_ranking(spark):
    rows = spark.range(5000).selectExpr("concat('s', id % 3) as region_id", f"{columns.hash60('cast(id as string)')} as row_hash", "id")
    strata = rows.groupBy("region_id").agg(F.count("*").alias("n")).withColumn("k", F.when(F.col("region_id") == "s0", 5).when(F.col("region_id") == "s1", 1000).otherwise(0).cast("long"))
    got = {(r.region_id, r.row_hash) for r in draw(rows, strata).collect()}
    want = set()
    for name, k in (("s0", 5), ("s1", 1000)):
        want |= {(name, h) for h in sorted(r.row_hash for r in rows.where(F.col("region_id") == name).collect())[:k]}
    assert got == want == {(r.region_id, r.row_hash) for r in draw(rows.repartition(7), strata, broadcast_rows=0).collect()}


@pytest.mark.parametrize("how", ["tag_order", "none"])
def test_grown_relation_keeps_new_regions(spark, ladder, how):
    """Rows of regions that the sample has never seen are estimated, whether or not strata were merged."""
    from sampleforge.operators.regions import region_id

    old, new = ladder.where("c <= 40"), ladder.where("c > 40")
    first = lifted.build(old, W2, 3 if how == "none" else 1, LiftParams(0.9, 0.1), merge_how=how, relation="ladder")
    tagged = lifted.with_hash(tag_records(new, W2), "ladder", 42).withColumn("region_id", region_id())
    grown = first.absorb(tagged)
    got = grown.rows.collect()
    assert sum(r.scale for r in got) == pytest.approx(9) and sum(r.n for r in grown.strata.collect()) == 9
    assert {"0002", ""} <= {r.tag for r in got}


@pytest.mark.parametrize("how", ["tag_order", "nearest", "residual"])
def test_merging_leaves_no_record_out(ladder, how):
    sample = lifted.build(ladder, W2, 3, LiftParams(0.9, 0.1), merge_how=how, relation="ladder")
    assert sample.rows.count() == 3 and sum(r.k for r in sample.strata.collect()) == 3
    assert sum(r.n for r in sample.strata.where("k > 0").collect()) == 9  # each record can be drawn, so n / k estimates are unbiased


def test_small_budget_and_exact_strata(ladder):
    whole = lifted.build(ladder, W2, 100, relation="ladder")
    assert {r.scale for r in whole.rows.collect()} == {1.0} and whole.rows.count() == 9
    exact = {r.qid: r.est for r in estimate.estimate(lifted.build(ladder, W2, 5, relation="ladder").rows, W2).collect()}
    assert exact == {1: 5, 2: 4}  # a stratum per region answers the workload's own counts exactly


def test_sample_guards(ladder):
    assert lifted.build(ladder, Workload((), {}), 3, relation="ladder").rows.count() == 3
    assert lifted.build(ladder.limit(0), W2, 3, relation="ladder").rows.count() == 0
    with pytest.raises(ValueError):
        Workload((AggQuery(1, weight=0),))
    assert lifted.build(ladder, S2, 6, h=2, relation="ladder").rows.count() == 6


def test_workload_folding(spark):
    lines = spark.createDataFrame([("select count(*) from lineitem where l_tax > 0.02",), ("select  count(*) from lineitem where l_tax > 0.02",), ("SELECT l_returnflag, SUM(price) FROM lineitem GROUP BY l_returnflag",), ("",)], "value string")
    w = Workload.from_log(lines, {"price": "l_extendedprice"})
    assert sorted((q.agg.fn, round(q.weight, 4), q.group_by) for q in w.queries) == [("count", 0.6667, ()), ("sum", 0.3333, ("l_returnflag",))]
    assert Workload.from_json(w.to_json()) == w and w.mirror(spark).count() == 2
    assert len(from_queries([AggQuery(1), AggQuery(2), AggQuery(3, "x")]).queries) == 2
    halves = w.split_half()
    assert [len(h.queries) for h in halves] == [1, 1]
