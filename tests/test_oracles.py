"""Every query that has a SQL twin gives the same rows in both engines."""

import pytest
from conftest import same_rows

from isotrek.queries import ORACLES, QUERIES


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_same_as_sql(spark, duck, sf_dir, name):
    got = QUERIES[name](spark, sf_dir).toPandas()
    for c in got.columns:
        if str(got[c].dtype).startswith("datetime"):
            got[c] = got[c].astype("datetime64[us]")
    want = duck.sql(ORACLES[name]).df()
    for c in want.columns:
        if str(want[c].dtype).startswith("datetime"):
            want[c] = want[c].astype("datetime64[us]")
    same_rows(got, want)


#: Queries on networks, places and hours that are read off the records.
SEEN = "dist_all_pairs dist_range lane_adjacency lane_locate lane_segments net_adjacency net_cells param_grid sql_lattice_path straight_distances two_hop_labels".split()


@pytest.mark.parametrize("name", SEEN)
def test_sparse_records(spark, tmp_path, name):
    """Cells and hours without records, records without a cell or off the lattice: the answer follows the given table."""
    import duckdb

    con = duckdb.connect()
    con.sql("CREATE VIEW all_ AS SELECT * FROM '/root/testdata/sf0.01/events.parquet'")
    odd = "" if name == "sql_lattice_path" else """ UNION ALL SELECT -1, ts, user_id, event_type, value, CASE event_id % 3 WHEN 0 THEN NULL WHEN 1 THEN '{"k": 130}' ELSE '{"k": -7}' END FROM all_ WHERE event_id < 9 AND hour(ts) % 4 > 0"""
    con.sql(f"COPY (SELECT * FROM all_ WHERE CAST(regexp_extract(props, '[0-9]+') AS INT) % 7 > 1 AND hour(ts) % 4 > 0{odd}) TO '{tmp_path}/events.parquet'")
    con.sql(f"COPY (SELECT * FROM '/root/testdata/sf0.01/supplier.parquet') TO '{tmp_path}/supplier.parquet'")
    for t in ("events", "supplier"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{tmp_path}/{t}.parquet'")
    got, want = QUERIES[name](spark, str(tmp_path)).toPandas(), con.sql(ORACLES[name]).df()
    same_rows(got, want)
    con.sql("CREATE OR REPLACE VIEW events AS SELECT * FROM all_")
    assert len(want) and not want.sort_values(list(want)).reset_index(drop=True).equals(con.sql(ORACLES[name]).df().sort_values(list(want)).reset_index(drop=True))


def test_queries_without_sql_run(spark, sf_dir):
    for name in sorted(set(QUERIES) - set(ORACLES)):
        assert QUERIES[name](spark, sf_dir).count() > 0, name


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
