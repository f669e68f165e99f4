"""Every query with a check in SQL gives the rows that DuckDB gives; the others give the same rows twice."""

import math
import os

import duckdb
import pytest

from privmine.queries import load_all

SF = "/root/testdata/sf0.001"
QUERIES, SQL = load_all()
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Slow ones: two runs of each experiment take minutes.
ONCE = {k for k in QUERIES if k.startswith("q_w")} | {"q_compare", "q_usefulness"}


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


def shown(value):
    if isinstance(value, float):
        return "nan" if math.isnan(value) else repr(round(value, 6) + 0.0)
    return str(value)


def table(rows, names, columns):
    at = [names.index(c) for c in columns]
    return sorted(tuple(shown(r[i]) for i in at) for r in rows)


@pytest.mark.parametrize("name", sorted(SQL))
def test_against_duckdb(spark, duck, name):
    df = QUERIES[name](spark, SF)
    columns = sorted(df.columns)
    found = duck.execute(SQL[name])
    names = [d[0] for d in found.description]
    assert sorted(names) == columns
    assert table(df.collect(), df.columns, columns) == table(found.fetchall(), names, columns)


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_runs_and_repeats(spark, name):
    if name in ONCE and not os.environ.get("SLOW"):
        pytest.skip("an experiment of many runs; SLOW=1 runs it")
    first = QUERIES[name](spark, SF)
    rows = table(first.collect(), first.columns, sorted(first.columns))
    if name not in ONCE:
        again = QUERIES[name](spark, SF)
        assert rows == table(again.collect(), again.columns, sorted(again.columns))


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_no_cut_singletons_count_long_rows_whole(spark, tmp_path):
    con = duckdb.connect()
    con.execute("create table part as select k as p_partkey, 'brand ' || k as p_brand, 'type' as p_type, 1 as p_size from range(25) r(k)")
    con.execute("create table lineitem as select o as l_orderkey, k as l_partkey, k as l_suppkey from range(300) a(o), range(25) r(k) where k < o % 26")
    for t in ("part", "lineitem"):
        con.execute(f"copy {t} to '{tmp_path}/{t}.parquet' (format parquet)")
    found = QUERIES["q_no_cut_singletons"](spark, str(tmp_path)).select("itemset", "noisy").collect()
    assert sorted(map(tuple, found)) == sorted(con.execute(f"select itemset, noisy from ({SQL['q_no_cut_singletons']})").fetchall())


def tables_read(spark, monkeypatch, name):
    """The given tables that a query opens through Spark."""
    from privmine.queries import mining, private, surface
    from privmine.sources import io, standins

    read, load = set(), io.load

    def opened(spark, sf_dir, table, *columns):
        read.add(table)
        return load(spark, sf_dir, table, *columns)

    for module in (mining, private, surface, standins):
        monkeypatch.setattr(module, "load", opened, raising=False)
    assert QUERIES[name](spark, SF).count() > 0
    return read


def test_q_eps_bound_reads_a_table(spark, monkeypatch):
    read = tables_read(spark, monkeypatch, "q_eps_bound")
    assert {"lineitem"} <= read


def test_q_eps_sufficient_reads_a_table(spark, monkeypatch):
    read = tables_read(spark, monkeypatch, "q_eps_sufficient")
    assert {"lineitem"} <= read


def test_q_itemset_space_reads_a_table(spark, monkeypatch):
    read = tables_read(spark, monkeypatch, "q_itemset_space")
    assert {"lineitem"} <= read


def test_q_estimates_reads_a_table(spark, monkeypatch):
    read = tables_read(spark, monkeypatch, "q_estimates")
    assert {"lineitem", "part"} <= read


def test_q_cutoffs_reads_a_table(spark, monkeypatch):
    read = tables_read(spark, monkeypatch, "q_cutoffs")
    assert {"lineitem", "part"} <= read


def test_q_rho_bound_reads_a_table(spark, monkeypatch):
    read = tables_read(spark, monkeypatch, "q_rho_bound")
    assert {"lineitem"} <= read


def test_q_sensitivity_bound_reads_a_table(spark, monkeypatch):
    read = tables_read(spark, monkeypatch, "q_sensitivity_bound")
    assert {"lineitem"} <= read


def test_q_geometric_noise_reads_a_table(spark, monkeypatch):
    read = tables_read(spark, monkeypatch, "q_geometric_noise")
    assert {"orders"} <= read


def test_q_policy_caps_reads_a_table(spark, monkeypatch):
    read = tables_read(spark, monkeypatch, "q_policy_caps")
    assert {"lineitem"} <= read


def test_q_sql_functions_reads_a_table(spark, monkeypatch):
    read = tables_read(spark, monkeypatch, "q_sql_functions")
    assert {"orders"} <= read


def test_q_sql_posterior_reads_a_table(spark, monkeypatch):
    read = tables_read(spark, monkeypatch, "q_sql_posterior")
    assert {"lineitem"} <= read


def test_q_sql_recursive_reads_a_table(spark, monkeypatch):
    read = tables_read(spark, monkeypatch, "q_sql_recursive")
    assert {"lineitem", "part"} <= read
