"""Compare a Spark result with DuckDB's for the same tables."""

import math

import duckdb

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def duck(sf_dir: str):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf_dir}/{t}.parquet')")
    return con


def _plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else v
    return str(v) if v is not None and not isinstance(v, (int, bool, str)) else v


def rows_of_spark(df):
    cols = sorted(df.columns)
    return cols, sorted((tuple(_plain(r[c]) for c in cols) for r in df.collect()), key=repr)


def rows_of_duck(con, sql):
    got = con.execute(sql)
    names = [c[0] for c in got.description]
    order = sorted(range(len(names)), key=lambda i: names[i])
    return [names[i] for i in order], sorted((tuple(_plain(r[i]) for i in order) for r in got.fetchall()), key=repr)


def difference(df, con, sql, tol=0.0):
    """An empty string if both agree."""
    a, x = rows_of_spark(df)
    b, y = rows_of_duck(con, sql)
    if a != b:
        return f"columns {a} and {b}"
    if len(x) != len(y):
        return f"{len(x)} and {len(y)} rows; {x[:2]} {y[:2]}"
    for p, q in zip(x, y, strict=True):
        for u, v in zip(p, q, strict=True):
            if u != v and not (isinstance(u, float) and isinstance(v, (int, float)) and abs(u - v) <= tol):
                return f"{p} and {q}"
    return ""
