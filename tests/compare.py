"""Runs a registered query and its SQL on the same tables and compares the rows as multisets."""

from __future__ import annotations

import glob
import math
import os

import duckdb


def duck(sf_dir: str) -> duckdb.DuckDBPyConnection:
    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    for path in glob.glob(f"{sf_dir}/*.parquet"):
        name = os.path.basename(path)[: -len(".parquet")]
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM read_parquet('{path + '/*.parquet' if os.path.isdir(path) else path}')")
    return con


def plain(value):
    if isinstance(value, float):
        return None if math.isnan(value) else float(f"{value:.9g}")
    if hasattr(value, "item"):
        return plain(value.item())
    return tuple(plain(x) for x in value) if isinstance(value, (list, tuple)) else value


def rows_of(columns, rows) -> list:
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted((tuple(plain(r[i]) for i in order) for r in rows), key=lambda r: tuple((x is not None, str(x)) for x in r))


def differences(df, sql: str, sf_dir: str) -> list:
    """The first rows that differ, as (ours, oracle's); an empty list if all agree."""
    con = duck(sf_dir)
    found = con.execute(sql)
    names = [d[0] for d in found.description]
    theirs, ours = rows_of(names, found.fetchall()), rows_of(df.columns, [tuple(r) for r in df.collect()])
    if sorted(names) != sorted(df.columns):
        return [(sorted(df.columns), sorted(names))]
    if len(ours) != len(theirs):
        only = [r for r in ours if r not in set(theirs)][:2], [r for r in theirs if r not in set(ours)][:2]
        return [(len(ours), len(theirs)), only]
    return [(a, b) for a, b in zip(ours, theirs, strict=True) if a != b][:5]
