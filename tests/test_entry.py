import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"


def test_sql_belongs_to_queries():
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", ["q_rank_refine", "q_label_full", "q_net_batch", "q_join_interval", "q_agg_cube", "q_win_frames", "q_stream_session"])
def test_query_equals_its_sql(spark, name):
    con = duckdb.connect()
    for table in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM read_parquet('{SF}/{table}.parquet')")
    got = entry.queries()[name](spark, SF)
    cols = sorted(got.columns)
    show = lambda v: f"{v:.6f}" if isinstance(v, float) else str(v)
    mine = sorted(tuple(show(r[c]) for c in cols) for r in got.collect())
    sql = con.execute(entry.oracle_sql()[name])
    names = [x[0] for x in sql.description]
    assert mine == sorted(tuple(show(r[names.index(c)]) for c in cols) for r in sql.fetchall())


def test_entry_has_rows(spark):
    assert entry.entry(spark).count() > 0
