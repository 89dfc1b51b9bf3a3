"""The driver's contract, a few queries against DuckDB, and the parts the golden tests leave out."""

import importlib
import sys

import duckdb
import pytest

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


@pytest.fixture(scope="module")
def entry():
    return importlib.import_module("__spark_entry__")


def test_names_match(entry):
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_flagship(spark, entry):
    rows = entry.entry(spark).collect()
    assert rows and all(r.rel_err is not None for r in rows)


@pytest.mark.parametrize("name", ["tag_list", "tag_intervals", "tag_star", "regions_gb", "alpha_sum", "lattice_all", "weighted_poisson", "op_asof_join", "op_interval_join", "stream_tumbling", "sql_exact_fallback", "facts_documents"])
def test_queries_equal_sql(spark, entry, con, name):
    got, want = entry.queries()[name](spark, SF).toPandas(), con.sql(entry.oracle_sql()[name]).df()
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    key = lambda df: sorted(map(str, df[columns].astype(object).itertuples(index=False)))
    assert key(got) == key(want)


def test_samples_survive_storage_and_partitioning(spark, tmp_path):
    from sampleforge.operators import lifted
    from sampleforge.plans import rewrite
    from sampleforge.queries import CENTS, TINY, line
    from sampleforge.sources import io

    df = line(spark, SF)
    sample = lifted.build(df, TINY, 200)
    io.save_sample(sample, str(tmp_path / "s"))
    again = io.load_sample(spark, str(tmp_path / "s"))
    key = lambda s: sorted((r.row_hash, r.k) for r in s.rows.collect())
    assert key(again) == key(sample) and again.meta["k"] == 200
    assert key(lifted.build(df.repartition(7), TINY, 200)) == key(sample)
    catalog = io.Catalog()
    catalog.register("lineitem", again, CENTS)
    total = rewrite.approx_sql(spark, "SELECT COUNT(*) FROM lineitem", catalog, {}).first()
    assert total.approximate and total.answer == pytest.approx(df.count())


def test_import_without_training_data_operators(monkeypatch):
    """Without the subpackage the entry module still imports and lists the engine's queries."""
    find = importlib.util.find_spec
    monkeypatch.setattr(importlib.util, "find_spec", lambda name, *a: None if name.startswith("sampleforge.llm") or name == "corpus_pipeline" else find(name, *a))
    monkeypatch.delitem(sys.modules, "__spark_entry__", raising=False)
    entry = importlib.import_module("__spark_entry__")
    assert "tag_list" in entry.queries() and not any(n.startswith("op1_") or n == "pipeline" for n in entry.queries())
    monkeypatch.delitem(sys.modules, "__spark_entry__", raising=False)
