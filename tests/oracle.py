"""Compare a query with its SQL in DuckDB, regardless of row order."""

from __future__ import annotations

import os

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(x):
    if isinstance(x, float):
        return round(x, 6) + 0.0
    if isinstance(x, (list, tuple)):
        return tuple(plain(v) for v in x)
    if hasattr(x, "tolist"):
        return plain(x.tolist())
    return x


def sql_rows(sf: str, sql: str) -> tuple[list[str], list[tuple]]:
    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    for t in TABLES:
        path = f"{sf}/{t}.parquet"
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path + '/*.parquet' if os.path.isdir(path) else path}'")
    cur = con.execute(sql)
    names = [d[0] for d in cur.description]
    return names, cur.fetchall()


def same(df, sf: str, sql: str) -> int:
    names, want = sql_rows(sf, sql)
    assert sorted(names) == sorted(df.columns), (sorted(names), sorted(df.columns))
    order = sorted(names)
    pick = [names.index(c) for c in order]
    w = sorted((tuple(plain(r[i]) for i in pick) for r in want), key=repr)
    g = sorted((tuple(plain(r[c]) for c in order) for r in df.collect()), key=repr)
    assert len(g) == len(w), (len(g), len(w))
    bad = [(a, b) for a, b in zip(g, w, strict=True) if a != b]
    assert not bad, bad[:3]
    return len(g)
