"""The driver's contract, and a few registered queries against their SQL."""

import duckdb
import pytest

import __spark_entry__ as entry
from formharvest.tables import NAMES

SF = "/root/testdata/sf0.001"


def test_contract(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert entry.entry(spark).count() == 184


def test_core_does_not_need_the_training_data_operators():
    from formharvest import registry

    assert len(registry.queries()) > 100 and not any(n.startswith("op") for n in registry.queries())


@pytest.mark.parametrize("name", ["estimate_w2", "answer_any_w3", "segment_pages", "stop_grid_w1", "flag_confusion_w10", "decision_suite_w12", "pair_productivity_w8", "rel_interval_failures", "stream_session_events", "stream_state_users", "paginate_w2b_10", "logical_page_w2b"])
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in NAMES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    df = entry.queries()[name](spark, SF)
    want = con.sql(entry.oracle_sql()[name])
    assert sorted(df.columns) == sorted(want.columns)
    order = [df.columns.index(c) for c in want.columns]
    key = lambda r: repr([round(v, 4) if isinstance(v, float) else v for v in r])
    assert sorted(key([r[i] for i in order]) for r in df.collect()) == sorted(key(r) for r in want.fetchall())
