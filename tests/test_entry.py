"""Registered queries against their SQL on the smallest tables."""

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SLOW = {"w_sim12", "sim_topk", "sweep_k", "w_sensitivity", "rank_l2", "rank_l3"}
QUERIES, SQL = entry.queries(), entry.oracle_sql()


def canon(rows):
    norm = lambda v: None if v is None else round(float(v), 5) + 0.0 if isinstance(v, float) else int(v) if isinstance(v, (bool, int)) else str(v)
    return sorted((tuple(norm(x) for x in r) for r in rows), key=repr)


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", [n for n in QUERIES if n in SQL and n not in SLOW and not n.startswith(("op", "pipeline", "w_"))])
def test_matches_sql(spark, duck, name):
    df = QUERIES[name](spark, SF)
    columns = sorted(df.columns)
    got = [tuple(r[c] for c in columns) for r in df.collect()]
    res = duck.execute(SQL[name])
    names = [x[0] for x in res.description]
    assert sorted(names) == columns
    want = [tuple(dict(zip(names, r, strict=True))[c] for c in columns) for r in res.fetchall()]
    assert canon(got) == canon(want)


def test_entry(spark):
    assert entry.entry(spark).columns == ["rank", "function", "score", "pct"]
