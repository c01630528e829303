"""Driver contract, sampled: registered queries equal their SQL twins on the smallest tables."""

import math

import duckdb
import pytest

import __spark_entry__ as E
from labelreach.queries import core, surroundings
from labelreach.sources.tables import NAMES

PICKED = ["mask_cross", "mask_wide", "wide_graph", "contract_wide", "bfs_memory_wide", "degrees", "graph_page_links", "graph_trade_net", "greedy_mis_id", "contract_set", "prune_round_id", "reach_batch_page_links", "reach_cones", "two_hop_query", "methods_agree", "sweep_blocks", "exp5_case", "event_prev_asof", "events_within_minutes", "sql_functions", "udtf_reach_from", "stream_previous_event", "stream_edge_buffer", "io_saved_index", "fn_map", "fn_string", "fn_date"]


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in NAMES:
        c.sql(f"CREATE VIEW {t} AS FROM '{sf}/{t}.parquet'")
    return c


def plain(x):
    if x is None or (isinstance(x, float) and math.isnan(x)):
        return "null"
    return f"{x:.6g}" if isinstance(x, float) else str(x).replace(" 00:00:00", "")


def test_names():
    assert set(core.SQL) <= set(core.QUERIES) and set(surroundings.SQL) <= set(surroundings.QUERIES)
    assert set(E.oracle_sql()) <= set(E.queries())


def test_entry(spark):
    rows = E.entry(spark).collect()
    assert len(rows) == 40 and {r["reachable"] for r in rows} == {True, False}


@pytest.mark.parametrize("name", PICKED)
def test_query_equals_twin(spark, sf, con, name):
    got = E.queries()[name](spark, sf)
    want = con.sql(E.oracle_sql()[name])
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    assert sorted(tuple(plain(r[c]) for c in columns) for r in got.collect()) == sorted(tuple(map(plain, r)) for r in want.project(", ".join(f'"{c}"' for c in columns)).fetchall())


@pytest.mark.parametrize("name", ["closure_pairs", "frontier", "graph_paper12", "io_edge_json", "io_edge_list", "io_triples", "path_label", "path_posexplode"])
def test_query_reads_a_given_table(spark, sf, con, name):
    test_query_equals_twin(spark, sf, con, name)
    assert any(t in E.oracle_sql()[name] for t in NAMES)
    with pytest.raises(Exception, match="(?i)path_not_found|does not exist"):
        E.queries()[name](spark, f"{sf}/none").collect()
