"""Registered queries against their SQL on the smallest tables, by value."""

import math

import duckdb
import pytest

from cubeforge import queries as core

PLACE = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"
NAMES = [
    "cube_w02", "cube_w04", "cube_w09", "cube_w11", "answer_w07", "answer_w14", "size_exact_w", "size_dense_w", "size_monotone_repair", "next_up", "served_counts",
    "benefit_pairs_points", "best_triple_step1", "prune_bound_pairs", "pairwise_trace_count", "pairwise_trace_points", "recommended_limits", "dag_reduced", "optimal_small",
    "worked_example_best", "pruned_count_example", "dag6_paths", "sat_cover_small", "set_cover_small", "pairwise_condition_triples", "slice_w07_two_nations", "route_plan",
    "rollup_equals_build", "refresh_delta_equals_rebuild", "join_asof_last_purchase", "join_interval_events", "agg_cube_small", "win_range_months", "fn_bit", "udtf_subsets",
    "stream_cube_refresh", "stream_dedup", "we_k_event_type", "wd_lang_toxic_quality", "sink_cube_parquet",
]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES.split():
        con.sql(f"create view {t} as select * from '{PLACE}/{t}.parquet'")
    return con


def plain(x):
    if isinstance(x, float):
        return None if math.isnan(x) else round(x, 9)
    return x


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_its_sql(spark, duck, name):
    got = core.queries()[name](spark, PLACE)
    rel = duck.sql(core.oracle_sql()[name])
    columns = sorted(got.columns)
    assert columns == sorted(rel.columns)
    order = [rel.columns.index(c) for c in columns]
    want = sorted((tuple(plain(r[i]) for i in order) for r in rel.fetchall()), key=str)
    assert sorted((tuple(plain(r[c]) for c in columns) for r in got.collect()), key=str) == want


def test_every_sql_has_a_query():
    assert set(core.oracle_sql()) <= set(core.queries())


def fewer_tables(tmp_path):
    """The smallest tables with a log of one query type (w05, of which nothing else derives) and a fact of one line status."""
    import pathlib

    con = duckdb.connect()
    for t in TABLES.split():
        rows = {"events": "where cast(json_extract_string(props, '$.k') as int) % 17 = 4", "lineitem": "where l_linestatus = (select min(l_linestatus) from lineitem)"}.get(t, "")
        con.sql(f"create view {t} as select * from '{PLACE}/{t}.parquet'")
        con.sql(f"copy (select * from {t} {rows}) to '{pathlib.Path(tmp_path) / t}.parquet' (format parquet)")
    return str(tmp_path)


@pytest.mark.parametrize("name", ["closures", "derives_edges", "fn_bit", "fn_array", "dag_reduced", "dag6_paths"])
def test_queries_follow_their_tables(spark, tmp_path, name):
    """Queries that once made their rows up: the result changes with the table."""
    place = fewer_tables(tmp_path)
    whole, less = (sorted(map(tuple, core.queries()[name](spark, p).collect()), key=str) for p in (PLACE, place))
    assert whole != less
    if name in ("closures", "fn_bit", "fn_array"):
        assert [r[0] for r in less] == ["w05"] and len(whole) == 17


@pytest.mark.parametrize("name", ["closures", "derives_edges", "fn_array", "answering_cube_q"])
def test_moved_query_equals_its_sql(spark, duck, name):
    test_query_equals_its_sql(spark, duck, name)
