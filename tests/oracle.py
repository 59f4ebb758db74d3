"""Compare a query with its DuckDB SQL on the same tables."""

import os

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def rows(cursor_rows, columns, order):
    at = [columns.index(c) for c in order]

    def plain(v):
        if isinstance(v, float) and v != v:
            return None
        return v

    return sorted((tuple(plain(r[i]) for i in at) for r in cursor_rows), key=repr)


def compare(spark, sf, name, query, sql):
    con = duckdb.connect()
    for t in TABLES:
        if os.path.exists(f"{sf}/{t}.parquet"):
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    df = query(spark, sf)
    done = con.execute(sql)
    columns = [d[0] for d in done.description]
    want = rows(done.fetchall(), columns, sorted(columns))
    assert sorted(df.columns) == sorted(columns), name
    got = rows([tuple(r) for r in df.collect()], df.columns, sorted(columns))
    assert len(got) == len(want), name
    for a, b in zip(got, want, strict=True):
        assert all(x == y or (isinstance(x, (int, float)) and isinstance(y, (int, float)) and abs(x - y) < 1e-9) for x, y in zip(a, b, strict=True)), (name, a, b)
