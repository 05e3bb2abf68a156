"""Every query against its SQL on the smallest tables; patterns on those whose window their SQL has."""

from pathlib import Path

import duckdb
import pytest

from sensorspark import workloads
from verify_oracles import rows_of

NAMES = sorted(workloads.ORACLES)
PLACES = {"small": "/root/testdata/sf0.001", "middle": "/root/testdata/sf0.01"}


def folder_of(name: str) -> str:
    return PLACES["middle" if name.startswith("pat_") else "small"]


@pytest.fixture(scope="module")
def tables():
    found = {}
    for place in PLACES.values():
        con = found[place] = duckdb.connect()
        con.execute("SET TimeZone='UTC'")
        for f in Path(place).glob("*.parquet"):
            con.execute(f"CREATE VIEW {f.stem} AS SELECT * FROM '{f}'")
    return found


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, tables, name):
    place = folder_of(name)
    got = workloads.QUERIES[name](spark, place).toArrow()
    ref = tables[place].sql(workloads.ORACLES[name]).to_arrow_table()
    assert sorted(got.column_names) == sorted(ref.column_names)
    assert rows_of(got) == rows_of(ref)
