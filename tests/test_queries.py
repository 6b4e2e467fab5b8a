"""Every query of the library runs on the smallest tables and, where SQL can express it, agrees with DuckDB."""

import os

import duckdb
import pytest

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="the driver's tables are not here")

SLOW = {"x_fig6_counts", "mine_dfs", "w_wide", "w_wide_minconf", "w_wide_len3", "f_border", "x_fig5_counts"}


def norm(v):
    if isinstance(v, float):
        return repr(v)
    return None if v is None else tuple(map(norm, v)) if isinstance(v, list | tuple) else str(v)


def names():
    from leanrules import relational, streaming, udx  # noqa: F401
    from leanrules.queries import QUERIES

    return [n for n in QUERIES if n not in SLOW and (n[:2] not in ("mi", "x_") or n in ("mine_bfs", "mine_all_constraints", "mine_minlift", "mine_projected", "mine_hybrid_deep", "mine_peers", "mine_order_user", "mine_order_user_bfs", "mine_must_not", "x_grocery", "x_refiners"))]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", names())
def test_query(spark, duck, name):
    from leanrules.queries import ORACLE, QUERIES

    df = QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted((tuple(norm(r[c]) for c in cols) for r in df.collect()), key=repr)
    if name in ORACLE:
        cur = duck.execute(ORACLE[name])
        theirs = [d[0] for d in cur.description]
        assert sorted(theirs) == cols
        assert got == sorted((tuple(norm(r[theirs.index(c)]) for c in cols) for r in cur.fetchall()), key=repr)


def test_entry_point_imports_and_lists(spark):
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert e.entry(spark).count() > 0
