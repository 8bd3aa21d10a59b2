"""Holding a query against its SQL."""

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connect(sf_dir):
    c = duckdb.connect()
    c.sql("SET TimeZone = 'UTC'")
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return c


def value(v):
    return round(v, 6) if isinstance(v, float) else v


def rows_of(df):
    names = sorted(df.columns)
    return names, sorted((tuple(value(r[n]) for n in names) for r in df.collect()), key=repr)


def rows_of_sql(c, sql):
    r = c.sql(sql)
    at = sorted(range(len(r.columns)), key=lambda j: r.columns[j])
    return sorted(r.columns), sorted((tuple(value(x[j]) for j in at) for x in r.fetchall()), key=repr)
