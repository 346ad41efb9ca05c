"""Compare a registered query with its DuckDB answer."""

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def duck(sf_dir):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return c


def plain(v):
    if isinstance(v, float):
        return round(v, 6)
    return int(v) if type(v).__name__ == "Decimal" else v


def same(df, relation):
    names = sorted(df.columns)
    assert names == sorted(relation.columns)
    at = [relation.columns.index(c) for c in names]
    got = sorted(repr(tuple(plain(v) for v in r)) for r in df.select(*names).collect())
    want = sorted(repr(tuple(plain(r[i]) for i in at)) for r in relation.fetchall())
    assert got == want
