import pytest

from binflow.session import build_session

DATA = "/root/testdata"


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    s = build_session("local[4]", 4, **{"spark.driver.memory": "4g", "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"})
    s.sparkContext.setCheckpointDir(str(tmp_path_factory.mktemp("checkpoints")))
    yield s


@pytest.fixture(scope="session")
def sf():
    return f"{DATA}/sf0.001"


@pytest.fixture(scope="session")
def duck(sf):
    import duckdb

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def same_rows(got, want, digits=None):
    """Order-insensitive comparison of two pandas frames."""
    assert sorted(got.columns) == sorted(want.columns)
    cols = sorted(got.columns)

    def rows(df):
        return sorted(repr([None if x is None or x != x else (round(x, digits) if digits and isinstance(x, float) else (x.item() if hasattr(x, "item") else x)) for x in r]) for r in df[cols].itertuples(index=False))

    assert rows(got) == rows(want)
