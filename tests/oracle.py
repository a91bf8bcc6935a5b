"""Compare a query with its SQL in DuckDB on the same tables."""

import decimal

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(v):
    return (int(v) if v == v.to_integral_value() else float(v)) if isinstance(v, decimal.Decimal) else v


def assert_matches(spark, query, sql, sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    df = query(spark, sf_dir)
    rel = con.sql(sql)
    names = sorted(df.columns)
    assert names == sorted(rel.columns)
    at = [rel.columns.index(c) for c in names]
    ours = sorted(repr(tuple(plain(r[c]) for c in names)) for r in df.collect())
    theirs = sorted(repr(tuple(plain(r[i]) for i in at)) for r in rel.fetchall())
    assert ours == theirs
