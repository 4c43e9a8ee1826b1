"""Every query with an oracle against DuckDB, over the smallest tables."""

import importlib.util
import os
from decimal import Decimal

import duckdb
import pytest

import kbforge.workloads as w

SF = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


#: Queries without rows on so little data.
EMPTY: set[str] = set()


@pytest.fixture(scope="module")
def db():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


def plain(x):
    return round(x, 6) if isinstance(x, float) else float(x) if isinstance(x, Decimal) else x


@pytest.mark.parametrize("name", sorted(w.REGISTRY.oracles))
def test_query_equals_sql(spark, db, name):
    df = w.REGISTRY.queries[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=repr)
    cur = db.execute(w.REGISTRY.oracles[name])
    names = [x[0] for x in cur.description]
    assert sorted(names) == cols
    at = [names.index(c) for c in cols]
    assert got or name in EMPTY, "no rows: this compares nothing"
    assert got == sorted((tuple(plain(r[i]) for i in at) for r in cur.fetchall()), key=repr)


def test_entry_module():
    import __spark_entry__ as e

    q, o = e.queries(), e.oracle_sql()
    assert set(o) <= set(q) and len(q) > 100
    assert ("pipeline" in q) == (importlib.util.find_spec("corpus_pipeline") is not None)


def test_import_needs_no_session():
    import subprocess
    import sys

    done = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()))"], capture_output=True, text=True, cwd=os.path.dirname(os.path.dirname(os.path.abspath(__file__))), check=True)
    assert int(done.stdout.split()[-1]) > 100
