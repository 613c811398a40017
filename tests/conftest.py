import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


@pytest.fixture(scope="session")
def spark():
    from waypoint.session import local_session, ship

    session = local_session("4", 4)
    session.sparkContext.setLogLevel("ERROR")
    return ship(session)


@pytest.fixture(scope="session")
def compare(spark):
    """Sorted rows of a query and of its SQL over the same tables."""
    import duckdb
    import numpy as np
    import pandas as pd

    def cell(v):
        if pd.isna(v):
            return None
        return float(v) if isinstance(v, (float, np.floating)) else int(v) if isinstance(v, (int, np.integer)) else str(v)

    def rows(frame, columns):
        return sorted((tuple(cell(v) for v in r) for r in frame[columns].itertuples(index=False)), key=str)

    def check(query, sql, sf_dir="/root/testdata/sf0.01", extra=()):
        con = duckdb.connect()
        for table in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"):
            con.sql(f"CREATE VIEW {table} AS SELECT * FROM read_parquet('{sf_dir}/{table}.parquet')")
        want = con.sql(sql).df()
        got = query(spark, sf_dir).toPandas()
        assert sorted(set(got.columns) - set(extra)) == sorted(want.columns)
        columns = sorted(want.columns)
        assert rows(got, columns) == rows(want, columns)

    return check
