"""Every registered query against its SQL on the smallest tables."""

from __future__ import annotations

import math

import duckdb
import pytest

from skewroute.queries import ALL
from skewroute.queries.relational import TABLES

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    return c


def plain(x):
    if isinstance(x, float):
        return "nan" if math.isnan(x) else float(f"{x:.9g}")
    if isinstance(x, (list, tuple)):
        return tuple(map(plain, x))
    return float(f"{float(x):.9g}") if type(x).__name__ == "Decimal" else x


@pytest.mark.parametrize("name", sorted(n for n in ALL if not n.startswith(("monte", "fig_quadratic_", "fig_stddev_dist"))))
def test_query(spark, con, name):
    fn, sql = ALL[name]
    df = fn(spark, SF)
    rows = sorted(repr(tuple(map(plain, r))) for r in df.collect())
    if sql is None:
        assert df.columns
        return
    got = con.execute(sql)
    names = [d[0] for d in got.description]
    assert sorted(names) == sorted(df.columns)
    order = [names.index(c) for c in df.columns]
    assert rows == sorted(repr(tuple(plain(r[i]) for i in order)) for r in got.fetchall())


@pytest.fixture(scope="module")
def far(spark, tmp_path_factory):
    """Events whose ids reach 5,994,000, as those of a large table do."""
    folder = str(tmp_path_factory.mktemp("far"))
    duckdb.execute(f"COPY (SELECT * REPLACE (event_id * 6000 AS event_id) FROM read_parquet('{SF}/events.parquet')) TO '{folder}/events.parquet' (FORMAT parquet)")
    return folder


@pytest.mark.parametrize("name", ["summary_error", "explicit_map_loads", "learning_modes"])
def test_large_positions(spark, far, name):
    fn, sql = ALL[name]
    df = fn(spark, far)
    rows = sorted(repr(tuple(map(plain, r))) for r in df.collect())
    if sql is None:
        assert len(rows) == 3 and df.where("mean_error BETWEEN 0 AND bound").count() == 3
        return
    with duckdb.connect() as c:
        c.execute(f"CREATE VIEW events AS SELECT * FROM read_parquet('{far}/events.parquet')")
        got = c.execute(sql)
        order = [[d[0] for d in got.description].index(x) for x in df.columns]
        assert rows == sorted(repr(tuple(plain(r[i]) for i in order)) for r in got.fetchall())


def test_array_functions_on_awkward_vectors(spark, tmp_path):
    """Zeros with a sign, the float next to 0.4, nulls, short and empty lists."""
    f = "embeddings.parquet"
    vectors = [[-1e-7, 1e-7, -0.0], [0.4], [0.3, -0.4], [0.40000004], [0.0078125, -0.0078125, 0.1234565, 9.0], [None, 0.5], [None, -0.5], [None], [], None, [2.5e-7, -2.5e-7, -2.6e-7], [1e9, -1e9, 1e-40], [0.29, -0.57, 0.01]]
    with duckdb.connect() as c:
        c.execute("CREATE TABLE embeddings (vec_id BIGINT, embedding FLOAT[], label INTEGER)")
        for i, v in enumerate(vectors):
            c.execute("INSERT INTO embeddings VALUES (?, ?, 0)", [i, v])
        c.execute(f"COPY embeddings TO '{tmp_path / f}' (FORMAT parquet)")
        fn, sql = ALL["fn_array_hof"]
        got = c.execute(sql)
        names = [d[0] for d in got.description]
        want = sorted(repr(tuple(map(plain, r))) for r in got.fetchall())
    df = fn(spark, str(tmp_path))
    assert df.columns == names and want == sorted(repr(tuple(map(plain, r))) for r in df.collect())
