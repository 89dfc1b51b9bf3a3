"""What the findings of round 2 asked for."""

import pytest

SF = "/root/testdata/sf0.001"


def same(a, b):
    return sorted(map(str, a.collect())) == sorted(map(str, b.collect()))


@pytest.mark.parametrize("z", [1.0, 2.5])
def test_facts_of_a_sweep_are_those_written_for_one_skew(spark, z):
    from sampleforge.plans import experiments as x

    got, want = x.Ground(spark, SF).facts(z), x.facts(spark, SF, z)
    columns = [c for c in want.columns if c in got.columns]
    assert {"skewed_cents", "l_partkey", "l_suppkey", *x.COLUMNS, *x.GROUPS} <= set(columns)
    assert same(got.select(columns), want.select(columns))


def test_sweep_over_skew_writes_no_facts(spark, monkeypatch):
    """experiment_skew and experiment_summary_against_lifted: lineitem is hashed once, not once for every skew."""
    from sampleforge.plans import experiments as x

    def facts(*_):
        raise AssertionError("facts written for one skew")

    monkeypatch.setattr(x, "facts", facts)
    rows = x.skew(spark, SF, q=4, zs=(2.0,), fraction=0.1).collect()
    assert {r.method for r in rows} == set(x.ALL) and all(r.x == 2.0 and r.l1 >= 0 for r in rows)
    pair = {r.method: r for r in x.summary_against_lifted(spark, SF, q=4, fraction=0.5, zs=(2.0,)).collect()}
    assert pair["summary"].l1 == pytest.approx(0, abs=1e-9) and pair["lifted"].queries == 2


def test_held_codes_give_the_same_tags(spark):
    from sampleforge.operators.tagging import tag_records, with_codes
    from sampleforge.queries import GROUPED, line

    df = line(spark, SF)
    assert same(tag_records(with_codes(df, ("l_returnflag", "l_linestatus")), GROUPED).select("tag"), tag_records(df, GROUPED).select("tag"))


def reads_its_table(spark, tmp_path, name, table):
    """The query equals its SQL on a table and on a third of it, and the two results differ: they come from its rows."""
    import __spark_entry__ as entry
    import duckdb

    part = str(tmp_path / "third")
    tables = ("lineitem", "customer", "supplier")
    con = duckdb.connect()
    (tmp_path / "third").mkdir()
    for t in tables:
        con.sql(f"copy (select * from '{SF}/{t}.parquet' using sample {'33%' if t == table else '100%'} (bernoulli, 7)) to '{part}/{t}.parquet' (format parquet)")
    seen = []
    for d in (SF, part):
        for t in tables:
            con.sql(f"create or replace view {t} as select * from '{d}/{t}.parquet'")
        got, want = entry.queries()[name](spark, d).toPandas(), con.sql(entry.oracle_sql()[name]).df()
        columns = sorted(want.columns)
        assert sorted(got.columns) == columns
        key = lambda df: sorted(map(str, df[columns].astype(object).itertuples(index=False)))  # noqa: B023, E731
        assert key(got) == key(want)
        seen.append(key(got))
    assert seen[0] and seen[0] != seen[1]


def test_lift_regimes_reads_lineitem(spark, tmp_path):
    reads_its_table(spark, tmp_path, "lift_regimes", "lineitem")


def test_op_grid_udtf_reads_lineitem(spark, tmp_path):
    reads_its_table(spark, tmp_path, "op_grid_udtf", "lineitem")


def test_op_interval_join_reads_customer(spark, tmp_path):
    reads_its_table(spark, tmp_path, "op_interval_join", "customer")


def test_workload_from_log_reads_lineitem(spark, tmp_path):
    reads_its_table(spark, tmp_path, "workload_from_log", "lineitem")


def test_workload_halves_reads_lineitem(spark, tmp_path):
    reads_its_table(spark, tmp_path, "workload_halves", "lineitem")


@pytest.mark.parametrize("k", [10**6, 15])
def test_summary_of_regions_at_hand(spark, k):
    """experiment_summary_against_lifted: no representative rows, which are sorted for; the answers are those of build_summary."""
    from sampleforge.operators import regions, summary, tagging
    from sampleforge.queries import SEL, line

    df = line(spark, SF)
    got = summary.summarise(regions.find_regions(tagging.tag_records(df, SEL), SEL), SEL, k)
    assert "rep" not in got.rows.columns
    assert same(summary.answer(got, SEL), summary.answer(summary.build_summary(df, SEL, k), SEL))


def odd_tables(tmp_path):
    """lineitem with nulls in keys, groups and hashed parts, and with keys that no dimension has."""
    import duckdb

    con, out = duckdb.connect(), str(tmp_path / "odd")
    (tmp_path / "odd").mkdir()
    odd = {"l_partkey": "when i % 7 = 0 then null when i % 11 = 0 then 10000000 + i else l_partkey", "l_suppkey": "when i % 13 = 0 then null else l_suppkey"}
    odd |= {"l_returnflag": "when i % 5 = 0 then null else l_returnflag", "l_shipdate": "when i % 17 = 0 then null else l_shipdate", "l_extendedprice": "when i % 19 = 0 then null else l_extendedprice"}
    con.sql(f"copy (select * exclude (i) replace ({', '.join(f'case {x} end as {c}' for c, x in odd.items())}) from (select *, row_number() over () as i from '{SF}/lineitem.parquet')) to '{out}/lineitem.parquet' (format parquet)")
    for t in ("part", "supplier"):
        con.sql(f"copy (select * from '{SF}/{t}.parquet') to '{out}/{t}.parquet' (format parquet)")
    return out


@pytest.mark.parametrize(("z", "odd"), [(1.0, True), (2.5, False)])
def test_counted_rows_give_the_samples_of_tagged_rows(spark, tmp_path, z, odd):
    """experiment_summary_against_lifted: bounds, regions and samples of a sweep's rows are those of the tagged relation."""
    from sampleforge.operators import lifted
    from sampleforge.operators.lifting import LiftParams
    from sampleforge.plans import experiments as x

    sf, params, seen = odd_tables(tmp_path) if odd else SF, LiftParams(0.99, 0.01), []

    def make(at):
        seen.append(at)
        return x.generate(x.COUNTS, 80, bounds=at).split_half()[0]  # 40 queries: two words of flags

    df = x.Ground(spark, sf).facts(z)
    train = make(x.bounds(df))
    tagged = x._tagged(df, {"train": train}, (1, 2))
    want, got = lifted.stratify_tagged(tagged, train), x.CountGround(spark, sf).strata(z, make, (1, 2))
    assert seen[0] == seen[1] and got.meta == want.meta
    columns = ["region_id", "tag", "n"]
    assert same(got.cells.select(columns), want.cells.select(columns))
    for k in (30, want.meta["regions"] + 200, want.meta["rows"]):  # strata merged, each with rows, the relation itself
        many = lifted.pick_many(got, lifted.weigh(got, params), k, params, (1, 2))
        for s, sample in zip((1, 2), many, strict=True):
            one, columns = lifted.pick(want, lifted.weigh(want, params), k, params, seed=s), ["tag", "region_id", "row_hash", "scale"]
            assert same(sample.rows.select(columns), one.rows.select(columns)) and sample.meta == one.meta


def test_rows_near_the_bound_that_fall_short_are_scanned_for(spark):
    """experiment_summary_against_lifted: a stratum with too few rows under its bound is drawn from all of its rows."""
    from pyspark.sql import functions as F

    from sampleforge.operators import draw

    rows = spark.range(20_000).select(F.when(F.col("id") % 2 == 0, "a").otherwise("b").alias("region_id"), (F.lit(draw.SPACE // 2) + F.col("id")).alias("row_hash"))
    strata = spark.createDataFrame([("a", 10_000, 5), ("b", 10_000, 9_990)], "region_id string, n long, k long")
    got = draw.draw(rows, strata, near=rows.where("region_id = 'b'"))
    assert same(got, draw.draw(rows, strata)) and got.count() == 9_995


@pytest.mark.parametrize(("n", "k"), [(10**6, 1), (10**6, 60_000), (10**9, 1), (100, 60), (100, 100), (10**6, 990_000)])
def test_digits_of_the_bound_leave_no_row_out(spark, n, k):
    from sampleforge.operators import draw

    part, digits = spark.createDataFrame([(n, k)], "n long, k long").select(draw.share(), draw.share_digits()).first()
    last = int(part * float(draw.SPACE)) - 1
    assert f"{last:015x}" <= digits and (digits == "g" or int(digits, 16) < part * draw.SPACE + 10**4)


def test_sweep_of_counts_writes_no_tagged_relation(spark, monkeypatch):
    """experiment_summary_against_lifted: no skew writes a row for every row of lineitem, or a number for every hash."""
    from sampleforge.plans import experiments as x

    def tagged(*_):
        raise AssertionError("a tag and hashes written for every row")

    monkeypatch.setattr(x, "_tagged", tagged)
    pair = {r.method: r for r in x.summary_against_lifted(spark, SF, q=4, fraction=0.5, zs=(2.0,)).collect()}
    assert pair["summary"].l1 == pytest.approx(0, abs=1e-9) and pair["lifted"].queries == 2


@pytest.mark.parametrize("hot", [2, 100])
def test_steps_of_repeated_passages_leave_no_files(spark, hot):
    """op6_repeated_passages: shuffle files and tables of finished steps are gone before the texts meet their cuts."""
    import random
    from pathlib import Path

    from sampleforge.functions.tables import shared_root
    from sampleforge.llm import suffix_levels

    def shuffled():
        dirs = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirsString()
        return {f: f.stat().st_size for d in dirs for f in Path(d).rglob("shuffle_*.data")}

    def tables():
        return set(Path(shared_root(spark).removeprefix("file:")).glob("suffix*/*"))

    rnd = random.Random(3)
    words = ["".join(rnd.choices("abcdefgh", k=6)) for _ in range(3000)]
    base = [" ".join(rnd.choices(words, k=300)) for _ in range(50)]
    docs = [(k, f"{rnd.choice(words)} {base[k % 50]} {rnd.choice(words)}") for k in range(200)]
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    files, there, conf = shuffled(), tables(), spark.conf.get(key)
    _, spans = suffix_levels.removed(spark.createDataFrame(docs, "doc_id long, text string"), suffix_levels.Levels(hot=hot))
    left = {f: n for f, n in shuffled().items() if f not in files}
    assert sum(left.values()) < 20_000, left  # what single counts leave; the texts have 420,000 bytes
    assert sorted(p.name[4:] for p in tables() - there) == ["copies", "spans"]
    assert spark.conf.get(key) == conf
    assert spans.count() == 150
