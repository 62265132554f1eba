"""Comparison of a registered query with its SQL in DuckDB."""

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connection(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


def rows(frame):
    frame = frame[sorted(frame.columns)].copy()
    for c in frame.columns:
        if str(frame[c].dtype).startswith("float"):
            frame[c] = frame[c].astype(float).round(6)
        elif str(frame[c].dtype).startswith("datetime"):
            frame[c] = frame[c].astype("datetime64[us]")
    return sorted(map(tuple, frame.astype(str).to_numpy().tolist()))


def same(spark, sf_dir, query, sql):
    left = query(spark, sf_dir).toPandas()
    right = connection(sf_dir).sql(sql).df()
    assert sorted(left.columns) == sorted(right.columns)
    assert rows(left) == rows(right)
