"""Runs queries beside their DuckDB twins on one of the given scales."""

from __future__ import annotations

import math
from pathlib import Path

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def duck(sf_dir: str):
    con = duckdb.connect()
    for t in TABLES:
        path = Path(sf_dir) / f"{t}.parquet"
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path if path.is_file() else f'{path}/*.parquet'}'")
    return con


def _plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else float(f"{v:.9g}") + 0.0
    if hasattr(v, "as_tuple"):
        return float(v)
    return bool(v) if type(v).__name__ == "bool" else v


def rows_of(columns: list[str], rows) -> list[tuple]:
    order = sorted(range(len(columns)), key=columns.__getitem__)
    return sorted((tuple(_plain(r[i]) for i in order) for r in rows), key=repr)


def differences(spark, con, name: str, query, text: str, sf_dir: str) -> str:
    """Empty if both sides agree; else what differs first."""
    df = query(spark, sf_dir)
    ours = rows_of(df.columns, df.collect())
    rel = con.execute(text)
    columns = [c[0] for c in rel.description]
    if sorted(columns) != sorted(df.columns):
        return f"{name}: columns {sorted(df.columns)} and {sorted(columns)}"
    theirs = rows_of(columns, rel.fetchall())
    if len(ours) != len(theirs):
        return f"{name}: {len(ours)} and {len(theirs)} rows"
    bad = [(a, b) for a, b in zip(ours, theirs) if a != b]
    return f"{name}: {len(bad)} of {len(ours)} rows differ, first {bad[0]}" if bad else ""
