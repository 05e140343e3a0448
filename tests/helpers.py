"""Brute force and data paths for the tests."""

from __future__ import annotations

import os

SMALL, MIDDLE = "/root/testdata/sf0.001", "/root/testdata/sf0.01"


def closure(pairs) -> dict[int, int]:
    """Smallest vertex of each component, by search."""
    near: dict[int, set[int]] = {}
    for a, b in pairs:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    label: dict[int, int] = {}
    for start in sorted(near):
        if start in label:
            continue
        todo = [start]
        while todo:
            x = todo.pop()
            if x not in label:
                label[x] = start
                todo += near[x]
    return label


def duck(sf_dir: str):
    import duckdb

    con = duckdb.connect()
    for name in os.listdir(sf_dir):
        con.execute(f"CREATE VIEW {name.removesuffix('.parquet')} AS SELECT * FROM '{sf_dir}/{name}'")
    return con


def agrees(df, sql: str, sf_dir: str) -> bool:
    """Same names, and same rows in any order."""
    found = duck(sf_dir).sql(sql)
    names = sorted(found.columns)
    assert names == sorted(df.columns)
    at = [found.columns.index(n) for n in names]
    tidy = lambda v: round(v, 9) if isinstance(v, float) else v
    want = sorted((tuple(tidy(r[i]) for i in at) for r in found.fetchall()), key=repr)
    got = sorted((tuple(tidy(r[n]) for n in names) for r in df.collect()), key=repr)
    return got == want
