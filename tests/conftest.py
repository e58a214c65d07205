import os
import sys
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parents[1]
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"
DATA = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    s = SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "4g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    s.sparkContext.setLogLevel("ERROR")
    yield s


@pytest.fixture(scope="session")
def data():
    return DATA


@pytest.fixture(scope="session")
def duck():
    import duckdb

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{DATA}/{t}.parquet')")
    return con


def _same(df, con, sql):
    """Rows of both sides as sorted lists, columns by name, floats rounded."""
    cur = con.execute(sql)
    names = sorted(c[0] for c in cur.description)
    assert names == sorted(df.columns)
    theirs = [dict(zip([c[0] for c in cur.description], r)) for r in cur.fetchall()]
    flat = lambda v: round(v, 6) if isinstance(v, float) else v
    key = lambda rows: sorted((tuple(flat(r[n]) for n in names) for r in rows), key=lambda t: [(x is None, str(x)) for x in t])
    return key([r.asDict() for r in df.collect()]), key(theirs)


@pytest.fixture(scope="session")
def same():
    return _same
