"""Compares a query with its SQL in DuckDB."""

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(v):
    if hasattr(v, "item"):
        v = v.item()
    if isinstance(v, float):
        return None if v != v else round(v, 5) + 0.0
    return v


def both(df, sql, sf_dir):
    """The rows of either side, with columns by name."""
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    cursor = con.execute(sql)
    names = [c[0] for c in cursor.description]
    rows = cursor.fetchall()
    columns = sorted(df.columns)
    assert sorted(names) == columns
    at = [names.index(c) for c in columns]
    key = lambda r: tuple(map(str, r))
    theirs = sorted((tuple(plain(r[i]) for i in at) for r in rows), key=key)
    ours = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=key)
    return ours, theirs
