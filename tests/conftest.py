import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))

TINY = "/root/testdata/sf0.001"
SMALL = "/root/testdata/sf0.01"


@pytest.fixture(scope="session")
def spark():
    from graphcarve.session import local_session

    session = local_session("4", 4, "tests")
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def tiny():
    return TINY


@pytest.fixture(scope="session")
def small():
    return SMALL


@pytest.fixture(scope="session")
def duck():
    """Rows of a statement over the tables of a folder, with the names of its columns."""
    import duckdb

    def run(folder: str, sql: str):
        con = duckdb.connect()
        con.execute("SET timezone = 'UTC'")
        for f in Path(folder).glob("*.parquet"):
            con.execute(f"CREATE VIEW {f.stem} AS SELECT * FROM '{f}'")
        got = con.execute(sql)
        names = [d[0] for d in got.description]
        return names, got.fetchall()

    return run


@pytest.fixture(scope="session")
def same(duck):
    """Whether a frame and a statement have the same columns and rows."""

    def shown(v):
        if isinstance(v, bool) or v is None:
            return str(v)
        return repr(float(v)) if isinstance(v, (int, float)) else str(v)

    def check(df, folder: str, sql: str) -> None:
        names, rows = duck(folder, sql)
        assert sorted(names) == sorted(df.columns)
        order = sorted(names)
        mine = sorted(tuple(shown(r[c]) for c in order) for r in df.collect())
        theirs = sorted(tuple(shown(r[names.index(c)]) for c in order) for r in rows)
        assert mine == theirs

    return check
