"""Queries whose data were made up follow the given tables."""

import duckdb
import pytest

import __spark_entry__ as entry

#: Query and the table that it reads.
READS = {"csv_json_roundtrip": "customer", "source_regions": "supplier", "instance_region_sums": "customer", "mirror_corners": "supplier", "inverse_slabs": "supplier", "rewritten_trio": "customer", "worlds_table1": "customer"}


@pytest.mark.parametrize("name", READS)
def test_results_follow_the_table(spark, tmp_path, name):
    table, seen = READS[name], []
    for part in (0, 1):
        path = tmp_path / str(part)
        path.mkdir()
        con = duckdb.connect()
        con.execute(f"COPY (SELECT * FROM '/root/testdata/sf0.01/{table}.parquet' WHERE {'s_suppkey' if table == 'supplier' else 'c_custkey'} % 2 = {part}) TO '{path}/{table}.parquet' (FORMAT parquet)")
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{path}/{table}.parquet'")
        seen.append(sorted(tuple(r) for r in entry.queries()[name](spark, str(path)).collect()))
        assert seen[-1] == sorted(con.execute(entry.oracle_sql()[name]).fetchall())
    assert seen[0] and seen[0] != seen[1]
