"""Compares queries with their SQL in DuckDB: python tests/oracle_check.py SF_DIR NAME..."""

from __future__ import annotations

import math
import sys
import time
from pathlib import Path

import duckdb

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connect(sf_dir: str) -> duckdb.DuckDBPyConnection:
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    return con


def _plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 6) + 0.0
    return v


def rows_of(names: list[str], rows) -> list[tuple]:
    order = sorted(range(len(names)), key=lambda i: names[i])
    return sorted((tuple(_plain(r[i]) for i in order) for r in rows), key=repr)


def difference(spark, con, sf_dir: str, query, sql: str) -> str:
    """Empty if query and SQL give the same rows; else what differs."""
    df = query(spark, sf_dir)
    got = rows_of(df.columns, [tuple(r) for r in df.collect()])
    cur = con.execute(sql)
    names = [c[0] for c in cur.description]
    want = rows_of(names, cur.fetchall())
    if sorted(df.columns) != sorted(names):
        return f"columns {sorted(df.columns)} and {sorted(names)}"
    if got != want:
        odd = next(((a, b) for a, b in zip(got, want, strict=False) if a != b), None)
        return f"{len(got)} and {len(want)} rows; first difference {str(odd)[:400]}"
    return ""


def main(sf_dir: str, names: list[str]) -> int:
    import __spark_entry__ as e
    from tests.conftest import session

    spark, con, bad = session(), connect(sf_dir), 0
    queries, oracles = e.queries(), e.oracle_sql()
    for n in names or list(queries):
        began = time.time()
        try:
            if n in oracles:
                said = difference(spark, con, sf_dir, queries[n], oracles[n])
            else:
                said = f"-- rows only: {queries[n](spark, sf_dir).count()}"
        except Exception as x:  # noqa: BLE001
            said = f"{type(x).__name__}: {str(x)[:600]}"
        bad += bool(said) and not said.startswith("--")
        print(f"{n}: {said or 'equal'} ({time.time() - began:.1f} s)", flush=True)
    return bad


if __name__ == "__main__":
    sys.exit(min(1, main(sys.argv[1], sys.argv[2:])))
