"""Every registered query of the engine against DuckDB, at the smallest scale factor."""

import datetime
import math

import duckdb
import pytest

from rulenet.queries import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def plain(v):
    return None if isinstance(v, float) and math.isnan(v) else v.replace(tzinfo=None) if isinstance(v, datetime.datetime) else v


def rows(columns, data):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted((tuple(plain(r[i]) for i in order) for r in data), key=repr)


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, duck, name):
    got = QUERIES[name](spark, SF)
    data = [tuple(r) for r in got.collect()]
    if name not in ORACLES:
        assert data
        return
    cur = duck.execute(ORACLES[name])
    columns = [d[0] for d in cur.description]
    want = cur.fetchall()
    assert sorted(columns) == sorted(got.columns)
    assert rows(got.columns, data) == rows(columns, want)


def test_w24_takes_the_first_name_of_many_ties(spark, tmp_path):
    from rulenet import queries

    html = "".join(f'<a href="h{i:04}">x</a>' for i in range(2000))
    spark.createDataFrame([(1, "u", html)], "page_id long, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    assert [tuple(r) for r in queries.QUERIES["w24_link_retrieve"](spark, str(tmp_path)).collect()] == [(1, "h0000", 0)]
