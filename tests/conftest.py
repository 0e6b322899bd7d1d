import os
import sys
from pathlib import Path

import pytest

HOME = Path(__file__).resolve().parent.parent
sys.path.insert(0, str(HOME))
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, [str(HOME), os.environ.get("PYTHONPATH", "")]))

DATA = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    from distagg.session import session

    return session("test")


@pytest.fixture(scope="session")
def sf():
    return DATA


@pytest.fixture(scope="session")
def duck(sf):
    import duckdb

    con = duckdb.connect()
    for f in os.listdir(sf):
        con.sql(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{sf}/{f}'")
    return con


def bag(rows):
    """Rows as a sorted list of texts, time zones off."""
    return sorted(str([v.replace(tzinfo=None) if hasattr(v, "tzinfo") else v for v in r]) for r in rows)


@pytest.fixture(scope="session")
def same(spark, sf, duck):
    def compare(query, sql):
        table = query(spark, sf).toArrow()
        names = sorted(table.column_names)
        found = duck.sql(sql)
        columns = found.columns
        assert sorted(columns) == names
        order = [columns.index(n) for n in names]
        assert bag(zip(*(table.column(n).to_pylist() for n in names))) == bag([r[i] for i in order] for r in found.fetchall())

    return compare
