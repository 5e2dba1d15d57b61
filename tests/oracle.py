"""Runs DuckDB SQL over a data folder and compares rows, whatever their order."""

import glob
import os

import duckdb


def rows(sql: str, folder: str) -> tuple[list[str], list[tuple]]:
    con = duckdb.connect()
    for path in glob.glob(f"{folder}/*.parquet"):
        files = f"{path}/*.parquet" if os.path.isdir(path) else path
        con.sql(f"create view {os.path.basename(path)[:-8]} as select * from '{files}'")
    got = con.sql(sql)
    names = sorted(got.columns)
    return names, sorted(got.project(", ".join(f'"{n}"' for n in names)).fetchall(), key=repr)


def same(df, sql: str, folder: str) -> None:
    names, want = rows(sql, folder)
    assert sorted(df.columns) == names
    assert sorted((tuple(r) for r in df.select(*[f"`{n}`" for n in names]).collect()), key=repr) == want
