"""Registered queries against their SQL at the smallest size."""

import duckdb
import pytest

import __spark_entry__ as entry
from tempagg import registry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"
CHECKED = sorted(n for n in registry.oracle_sql() if n.startswith(("op_", "ord_", "sn_", "st_", "ta_span", "ta_distinct")) and n != "st_recorded_count" or n in ("cost_nodes_list", "cost_scans", "ta_tenure_max_by", "ta_tenure_bool", "ta_as_known", "ta_plane_price_size", "ta_attach_valid", "ta_fulfil_sweep_count", "ta_fulfil_multi", "ta_tenure_region", "ta_slice_1997", "ta_value_coalesced", "ta_attach"))


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES.split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def plain(rows, columns):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted((tuple(round(r[i], 6) if isinstance(r[i], float) else r[i] for i in order) for r in rows), key=lambda r: tuple((x is None, str(x)) for x in r))


@pytest.mark.parametrize("name", CHECKED)
def test_query(spark, duck, name):
    got = registry.queries()[name](spark, SF)
    want = duck.sql(registry.oracle_sql()[name])
    assert plain(got.collect(), got.columns) == plain(want.fetchall(), want.columns)


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_stream_of_many_splits(spark, duck, tmp_path):
    import pyarrow.parquet as pq

    pq.write_table(duck.sql("SELECT * FROM events ORDER BY ts").arrow().read_all(), tmp_path / "events.parquet", row_group_size=40)
    before = {c: spark.conf.get(c) for c in ("spark.sql.files.maxPartitionBytes", "spark.sql.files.openCostInBytes")}
    try:
        spark.conf.set("spark.sql.files.maxPartitionBytes", "3000")
        spark.conf.set("spark.sql.files.openCostInBytes", "0")
        got = registry.queries()["st_dwell_batch_equiv"](spark, str(tmp_path))
        rows = got.collect()
    finally:
        for c, v in before.items():
            spark.conf.set(c, v)
    want = duck.sql(registry.oracle_sql()["st_dwell_batch_equiv"])
    assert plain(rows, got.columns) == plain(want.fetchall(), want.columns)
