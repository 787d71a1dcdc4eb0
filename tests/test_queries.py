"""Every registered query against its DuckDB twin on the smallest tables."""

from __future__ import annotations

import os

import duckdb
import pytest

from phrasecat import registry

SF = "/root/testdata/sf0.001"
QUERIES, ORACLES = registry.queries(), registry.oracle_sql()
#: runs at the published settings, whose functions test_plans_and_streams.py holds at a short one
LONG = {
    "exp_ticket_silhouettes", "exp_page_silhouettes", "exp_cut_sweep", "exp_log_group_table", "exp_log_rare_class", "exp_log_accuracy", "exp_convergence", "pipeline_annotation",
    "exp_document_categories", "exp_order_ticket_priorities", "exp_near_copies", "exp_embedding_categories", "exp_stage_costs", "improvement_ratio", "best_k",
    "gibbs_blocked_topics", "no_switch_topics",
}


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    c.sql("SET timezone = 'UTC'")
    for f in os.listdir(SF):
        c.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SF}/{f}'")
    return c


def plain(v):
    if hasattr(v, "isoformat"):
        return v.replace(tzinfo=None).isoformat()
    return float(v) if isinstance(v, (int, float)) and not isinstance(v, bool) else v


def rows(names, table):
    order = sorted(range(len(names)), key=lambda i: names[i])
    return sorted(repr(tuple(plain(r[i]) for i in order)) for r in table)


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_equals_its_twin(spark, duck, name):
    got, want = QUERIES[name](spark, SF), duck.sql(ORACLES[name])
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got.columns, got.collect()) == rows(want.columns, want.fetchall())


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLES) - LONG))
def test_runs(spark, name):
    assert QUERIES[name](spark, SF).count() > 0
