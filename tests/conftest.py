import duckdb
import pytest

from framewise.session import local_session

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark():
    return local_session(8, "6g", 4)


@pytest.fixture(scope="session")
def small():
    return "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def duck(small):
    con = duckdb.connect()
    for name in TABLES:
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{small}/{name}.parquet'")
    return con


def rows_of(frame) -> list:
    """Rows as sorted text, numbers alike whatever their width."""

    def plain(v):
        if isinstance(v, bool) or v is None:
            return v
        if hasattr(v, "item"):
            v = v.item()
        return float(v) if isinstance(v, (int, float)) else v

    columns = sorted(frame.columns)
    values = frame[columns].astype(object)
    values = values.where(values.notna(), None)
    return sorted(repr(tuple(map(plain, r))) for r in values.itertuples(index=False, name=None))
