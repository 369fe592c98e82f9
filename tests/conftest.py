from __future__ import annotations

import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

from gapmine.session import local_session  # noqa: E402

SF_DIR = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark():
    return local_session(4, partitions=4, spark__driver__memory="4g")


@pytest.fixture(scope="session")
def sf_dir():
    return SF_DIR


@pytest.fixture(scope="session")
def duck():
    import duckdb

    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF_DIR}/{t}.parquet'")
    return con


def canonical(rows: list[tuple]) -> list[tuple]:
    """Rows as sorted text tuples; numbers to nine digits."""

    def text(v):
        if v is None or v != v:
            return "null"
        if isinstance(v, bool):
            return str(v)
        if isinstance(v, (int, float)) or type(v).__name__ == "Decimal":
            return f"{float(v):.9g}"
        return str(v)

    return sorted(tuple(text(v) for v in r) for r in rows)


@pytest.fixture(scope="session")
def agree(duck):
    """Asserts that a DataFrame and an SQL text give the same rows and column names."""

    def check(df, sql: str) -> None:
        result = duck.execute(sql)
        names = [c[0] for c in result.description]
        assert sorted(df.columns) == sorted(names)
        order = sorted(names)
        want = [tuple(r[names.index(c)] for c in order) for r in result.fetchall()]
        got = [tuple(r[c] for c in order) for r in df.collect()]
        assert canonical(got) == canonical(want)

    return check
