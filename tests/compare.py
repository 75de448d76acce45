"""Runs registered queries beside their SQL and compares rows exactly."""

from __future__ import annotations

import os
from collections import Counter
from pathlib import Path

import duckdb


def tables(sf_dir: str) -> duckdb.DuckDBPyConnection:
    con = duckdb.connect()
    for p in Path(sf_dir).glob("*.parquet"):
        source = f"{p}/*.parquet" if os.path.isdir(p) else p
        con.execute(f"create view {p.stem} as select * from '{source}'")
    return con


def assert_same(df, sql: str, con: duckdb.DuckDBPyConnection) -> None:
    found = con.execute(sql)
    names = [d[0] for d in found.description]
    rows = found.fetchall()
    assert sorted(df.columns) == sorted(names)
    order = [names.index(c) for c in df.columns]
    ours, theirs = Counter(map(tuple, df.collect())), Counter(tuple(r[k] for k in order) for r in rows)
    assert ours == theirs, (list((ours - theirs).items())[:3], list((theirs - ours).items())[:3])
