"""Compares a query with its SQL in DuckDB."""

import os

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def run_sql(sql, sf_dir):
    c = duckdb.connect(config={"memory_limit": "2GB", "max_temp_directory_size": "1GB"})
    for t in TABLES:
        if os.path.exists(path := f"{sf_dir}/{t}.parquet"):
            c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path}'")
    result = c.execute(sql)
    return [d[0] for d in result.description], result.fetchall()


def _value(v):
    return round(v, 6) if isinstance(v, float) else v


def assert_same(df, sql, sf_dir):
    names, want = run_sql(sql, sf_dir)
    assert sorted(df.columns) == sorted(names)
    order = sorted(range(len(names)), key=lambda i: names[i])
    a = sorted((tuple(_value(r[i]) for i in order) for r in want), key=str)
    b = sorted((tuple(_value(r[c]) for c in sorted(names)) for r in df.collect()), key=str)
    assert a == b
