"""Worked examples, the oracle comparison on the smallest tables, and the driver's contract."""

import duckdb
import pytest

from chronoagg import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def rows_of(df):
    cols = sorted(df.columns)
    return sorted((tuple(str(r[c]) for c in cols) for r in df.select(*cols).collect()))


def oracle(sql, sf):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    r = con.sql(sql)
    order = sorted(range(len(r.columns)), key=lambda i: r.columns[i])
    return sorted(r.columns), sorted(tuple(str(x[i]) for i in order) for x in r.fetchall())


EXAMPLES = [n for n in registry.QUERIES if n.startswith("ex_")]
SOME = ["hold_by_flag", "ship_all_aggs", "hold_closed", "customer_state_open", "syn10_sum_bucket8_absorb", "syn10_count_bucket15", "syn30_sum_parallel_p4_adaptive", "syn10_max_parallel_p4", "syn10_max_twoheap", "hold_max_dyadic", "hold_dense_array_sum_avg", "hold_cube_flag_status", "temporal_except", "asof_event_load", "stream_constant_intervals", "udtf_temporal_agg", "replication_by_buckets", "tree_nodes", "global_meta", "local_meta"]


@pytest.mark.parametrize("name", EXAMPLES + SOME)
def test_against_sql(spark, sf, name):
    df = registry.QUERIES[name](spark, sf)
    cols, want = oracle(registry.SQL[name], sf)
    assert sorted(df.columns) == cols
    assert rows_of(df) == want


def test_many_event_types(spark, sf, tmp_path):
    path = f"{tmp_path}/events.parquet"
    duckdb.sql(f"COPY (SELECT * REPLACE (printf('t%03d', (event_id % 120)::INT) AS event_type) FROM '{sf}/events.parquet' ORDER BY event_id LIMIT 240) TO '{path}' (FORMAT parquet)")
    con = duckdb.connect()
    con.sql(f"CREATE VIEW events AS SELECT * FROM '{path}'")
    assert con.sql("SELECT count(DISTINCT event_type) FROM events").fetchall()[0][0] > 100
    r = con.sql(registry.SQL["events_type_map"])
    order = sorted(range(len(r.columns)), key=lambda i: r.columns[i])
    assert rows_of(registry.QUERIES["events_type_map"](spark, str(tmp_path))) == sorted(tuple(str(x[i]) for i in order) for x in r.fetchall())


def test_contract(spark):
    import __spark_entry__ as e

    assert e.entry(spark).limit(1).count() == 1
    assert set(e.oracle_sql()) <= set(e.queries())
    assert set(registry.QUERIES) <= set(e.queries())
