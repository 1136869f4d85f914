"""Compares registered queries with their SQL in DuckDB: python -m tests.oracle [sf_dir] [name ...]."""

from __future__ import annotations

import hashlib
import sys
import time
from pathlib import Path

import duckdb
import pandas as pd


def connect(sf_dir: str) -> duckdb.DuckDBPyConnection:
    con = duckdb.connect()
    for path in sorted(Path(sf_dir).glob("*.parquet")):
        con.execute(f"CREATE VIEW {path.stem} AS SELECT * FROM read_parquet('{path}')")
    return con


def _text(value) -> str:
    if value is None or value is pd.NaT or value is pd.NA or (isinstance(value, float) and value != value):
        return "∅"
    if isinstance(value, bool):
        return str(value).lower()
    if isinstance(value, float):
        return f"{value:.6g}" if abs(value) > 1e-12 else "0"
    if hasattr(value, "item"):
        return _text(value.item())
    return str(value)


def digest(frame: pd.DataFrame) -> tuple[int, list[str], str]:
    columns = sorted(frame.columns)
    rows = sorted("|".join(_text(v) for v in row) for row in frame[columns].astype(object).itertuples(index=False, name=None))
    return len(rows), columns, hashlib.md5("\n".join(rows).encode()).hexdigest()


def same(spark_frame: pd.DataFrame, sql_frame: pd.DataFrame) -> str:
    a, b = digest(spark_frame), digest(sql_frame)
    if a == b:
        return ""
    return f"rows {a[0]} and {b[0]}" if a[0] != b[0] else f"columns {a[1]} and {b[1]}" if a[1] != b[1] else "values differ"


def main(sf_dir: str, names: list[str]) -> int:
    import __spark_entry__ as entry
    from tests.session import session

    spark, con = session(), connect(sf_dir)
    oracles, bad = entry.oracle_sql(), 0
    for name, query in entry.queries().items():
        if names and not any(name == n or name.startswith(n) for n in names):
            continue
        began = time.time()
        try:
            frame = query(spark, sf_dir).toPandas()
            said = same(frame, con.sql(oracles[name]).df()) if name in oracles else f"rows only: {len(frame)}"
        except Exception as error:  # noqa: BLE001
            said = f"{type(error).__name__}: {str(error)[:600]}"
        bad += bool(said) and not said.startswith("rows only")
        print(f"{time.time() - began:6.1f} s  {name}: {said or f'equal, {len(frame)} rows'}", flush=True)
    return bad


if __name__ == "__main__":
    arguments = sys.argv[1:] or ["/root/testdata/sf0.01"]
    sys.exit(main(arguments[0], arguments[1:]))
