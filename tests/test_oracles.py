"""A sample of the registered queries against their DuckDB twins; the driver compares all."""

import os

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
SAMPLE = ["q_map_trail", "q_scan_exclusive", "q_global_scan", "q_geom_clip", "q_retire_level", "q_bq_empty_leaves", "q_rt_split_prices", "q_rp_split_prices", "q_winged_edge", "q_faces", "q_join_brute_r5", "q_nearest_rail", "q_overlay_except", "q_cost_join", "q_session", "q_props_json"]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for f in os.listdir(SF):
        c.execute(f"create view {f.split('.')[0]} as select * from '{SF}/{f}'")
    return c


def plain(rows):
    return sorted(([round(v, 6) if isinstance(v, float) else v for v in r] for r in rows), key=str)


@pytest.mark.parametrize("name", SAMPLE)
def test_query_equals_its_twin(spark, duck, name):
    df = entry.queries()[name](spark, SF)
    cols = sorted(df.columns)
    got = duck.execute(entry.oracle_sql()[name])
    names = [d[0] for d in got.description]
    assert sorted(names) == cols
    assert plain([r[c] for c in cols] for r in df.collect()) == plain([r[names.index(c)] for c in cols] for r in got.fetchall())


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
