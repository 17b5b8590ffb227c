"""Side-by-side comparison of a query with its DuckDB oracle."""

import math

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"


def plain(value):
    if isinstance(value, float):
        return None if math.isnan(value) else round(value, 6) + 0.0
    if hasattr(value, "tolist"):
        value = value.tolist()
    return [plain(v) for v in value] if isinstance(value, (list, tuple)) else value


def rows_of(columns, order, rows):
    at = [columns.index(c) for c in order]
    return sorted(([plain(r[i]) for i in at] for r in rows), key=str)


def compare(spark, sf, run, sql):
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in TABLES.split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = run(spark, sf)
    ours = df.collect()
    found = con.execute(sql)
    names = [c[0] for c in found.description]
    assert sorted(names) == sorted(df.columns)
    assert rows_of(df.columns, sorted(names), ours) == rows_of(names, sorted(names), found.fetchall())
