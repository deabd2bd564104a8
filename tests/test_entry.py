"""The entry module, and every query of the engine against its SQL on the smallest tables."""

import __spark_entry__
import duckdb
import pytest
from annoprop import queries

NAMES = ["default_j4_k5", "defaultall_j1_k5", "custom_empty_output", "union_mixed_schemes", "basis_three_way", "basis_counts", "containment_matrix", "agg_max_ties", "asof_events", "density_count", "provenance_two_steps", "published_unoptimized_j1_k3", "everywhere_union_mixed", "sql_text_translation", "chosen_cells", "running_maximum", "window_ranks", "files_and_views", "sinks_read_back", "factored_read_back", "large_sets_long", "annotated_by_hand", "levels_summarized", "stream_tumbling", "stream_session"]


def test_entry(spark):
    df = __spark_entry__.entry(spark)
    assert df.count() == 10 and df.columns[:2] == ["s_name", "s_name__anns"]


def test_registry():
    found, sql = __spark_entry__.queries(), __spark_entry__.oracle_sql()
    assert set(sql) <= set(found) and set(queries.QUERIES) <= set(found)
    assert set(queries.QUERIES) <= set(sql)


@pytest.mark.parametrize("name", NAMES)
def test_against_sql(spark, sf, name):
    con = duckdb.connect()
    for t in queries.ATTRS:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = queries.QUERIES[name](spark, sf)
    columns = sorted(df.columns)
    want = con.sql(queries.ORACLES[name])
    assert sorted(want.columns) == columns
    rows = want.select(", ".join(f'"{c}"' for c in columns)).fetchall()
    assert sorted(map(repr, map(tuple, df.select(*columns).collect()))) == sorted(map(repr, rows))


def test_except_meets_whole_tables(spark, sf):
    test_against_sql(spark, sf, "except_left")
    got = {r["k"] for r in queries.QUERIES["except_left"](spark, sf).collect()}
    filled = {r["l_orderkey"] for r in spark.read.parquet(f"{sf}/lineitem.parquet").collect()}
    assert got and got == {r["o_orderkey"] for r in spark.read.parquet(f"{sf}/orders.parquet").collect()} - filled


def test_grid_is_registered():
    cells = {f"{c}_j{j}_k{k}" for c in ("sql", "default", "defaultall") for j in range(5) for k in (1, 3, 5)}
    cells |= {f"{c}_d{p}" for c in cells if not c.startswith("sql") for p in (30, 100)}
    assert len(cells) == 105 and cells <= set(queries.QUERIES) and cells <= set(queries.ORACLES)


@pytest.mark.parametrize("name", ["sql_j3_k1", "default_j1_k3_d30", "defaultall_j0_k5_d100"])
def test_grid_against_sql(spark, sf, name):
    test_against_sql(spark, sf, name)


def test_saved_sets_move_with_no_tuple(spark, sf, monkeypatch):
    from annoprop.plans import factored

    def never(_):
        raise AssertionError("a tuple was given its sets as arrays")

    monkeypatch.setattr(factored.Factored, "materialized", never)
    test_against_sql(spark, sf, "factored_read_back")


@pytest.mark.parametrize("name", ["basis_counts", "containment_matrix", "equivalence_matrix"])
def test_symbolic_results_stand_beside_given_tables(spark, sf, name):
    assert queries.QUERIES[name](spark, sf).inputFiles()
    test_against_sql(spark, sf, name)
