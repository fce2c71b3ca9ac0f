import glob
import os

import duckdb
import pytest

from nested_boxes.llm import queries


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_operator_equals_sql(spark, name):
    """Same rows as the SQL twin, on a whole given table with exact and near copies, repeated passages and license lines."""
    folder, con = "/root/testdata/sf0.01", duckdb.connect()
    for p in glob.glob(f"{folder}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    want = con.execute(queries.ORACLES[name])
    names = [c[0] for c in want.description]
    got = queries.queries()[name](spark, folder)
    assert sorted(names) == sorted(got.columns)
    assert sorted(map(str, (tuple(r) for r in got.select(*names).collect()))) == sorted(map(str, want.fetchall()))
