"""Compares a query with its SQL by row multiset and column names."""

from __future__ import annotations

from decimal import Decimal
from pathlib import Path

import duckdb


def connection(folder: Path):
    con = duckdb.connect()
    for f in folder.glob("*.parquet"):
        con.execute(f"CREATE VIEW {f.stem} AS SELECT * FROM '{f}'")
    return con


def _plain(v):
    return int(v) if isinstance(v, Decimal) and v == int(v) else float(v) if isinstance(v, Decimal) else v


def rows(found, columns: list[str]) -> list[tuple]:
    order = [columns.index(c) for c in sorted(columns)]
    return sorted((tuple(_plain(r[i]) for i in order) for r in found), key=repr)


def compare(spark, con, folder: Path, query, sql: str) -> None:
    df = query(spark, str(folder))
    want = con.execute(sql)
    columns = [c[0] for c in want.description]
    assert sorted(columns) == sorted(df.columns)
    assert rows(df.collect(), df.columns) == rows(want.fetchall(), columns)
