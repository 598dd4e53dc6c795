"""Queries against their SQL on the smallest tables; two algebraic routes to the same rows."""

from pathlib import Path

import pytest

import __spark_entry__
from letterlink.plans import oracles, workloads

duckdb = pytest.importorskip("duckdb")

CHECKED = ["sentence_split", "pair_mi", "gap_scores", "gap_scores_arrow_plan", "runs_t05", "parser_units", "parser_units_fewest", "undefined_by_category", "unknown_words", "event_pair_mi", "op_asof_event_model", "op_session_sentences", "op_pivot_types", "pairs_in_runs", "digit_oversegmentation", "undefined_outcome", "undefined_lengths", "parser_augmented", "entropy_segments", "op_sliding_event_pairs"]


@pytest.fixture(scope="module")
def database(sf_dir):
    con = duckdb.connect()
    for p in Path(sf_dir).glob("*.parquet"):
        con.execute(f"create view {p.stem} as select * from read_parquet('{p}')")
    return con


def rows(columns, values):
    order = sorted(range(len(columns)), key=lambda k: columns[k])
    return sorted(tuple("null" if r[k] is None else f"{r[k]:.5f}" if isinstance(r[k], float) else str(r[k]) for k in order) for r in values)


@pytest.mark.parametrize("name", CHECKED)
def test_query_says_what_its_sql_says(spark, database, sf_dir, name):
    df = workloads.QUERIES[name](spark, sf_dir)
    found = database.execute(oracles.SQL[name])
    names = [d[0] for d in found.description]
    assert sorted(df.columns) == sorted(names)
    assert rows(df.columns, [tuple(r) for r in df.collect()]) == rows(names, found.fetchall())


def test_every_experiment_has_sql_and_all_sql_a_query():
    assert set(workloads.QUERIES) == set(oracles.SQL)
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_flagship(spark):
    got = __spark_entry__.entry(spark)
    assert got.columns == ["seq", "n"] and got.count() > 0


def test_only_the_entry_module_knows_the_optional_parts():
    root = Path(__file__).resolve().parents[1] / "letterlink"
    for p in root.rglob("*.py"):
        if "llm" not in p.relative_to(root).parts:
            assert "letterlink.llm" not in p.read_text()
