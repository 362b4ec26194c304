"""Rows of a Spark frame against rows of DuckDB SQL on the same tables."""

import math

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def _plain(x):
    if x is None or isinstance(x, float) and math.isnan(x):
        return "null"
    return f"{float(x):.10g}" if isinstance(x, (int, float)) and not isinstance(x, bool) else str(x)


def differences(frame, sql, sf_dir):
    """Rows that only one side has; column names must agree."""
    con = duckdb.connect()
    for name in TABLES:
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{sf_dir}/{name}.parquet'")
    got = con.execute(sql)
    names = [c[0] for c in got.description]
    assert sorted(names) == sorted(frame.columns)
    theirs = sorted(tuple(map(_plain, r)) for r in got.fetchall())
    ours = sorted(tuple(map(_plain, r)) for r in frame.select(*names).collect())
    return sorted(set(ours) ^ set(theirs))[:5] or ([] if len(ours) == len(theirs) else [(len(ours), len(theirs))])
