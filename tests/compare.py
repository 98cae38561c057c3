"""Runs queries() next to oracle_sql() on one of the given table sets: python tests/compare.py [NAME...]."""

import math
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def canonical(v):
    if isinstance(v, float):
        return None if math.isnan(v) else round(v, 6) + 0.0
    if isinstance(v, (list, tuple)):
        return tuple(canonical(x) for x in v)
    if isinstance(v, dict):
        return tuple((k, canonical(x)) for k, x in sorted(v.items()))
    if hasattr(v, "asDict"):
        return canonical(v.asDict())
    return v


def rows_of(columns, rows):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted((tuple(canonical(r[i]) for i in order) for r in rows), key=repr)


def compare(spark, con, name, query, sql, sf_dir):
    df = query(spark, sf_dir)
    got = rows_of(df.columns, df.collect())
    cur = con.execute(sql)
    columns = [c[0] for c in cur.description]
    want = rows_of(columns, cur.fetchall())
    if sorted(df.columns) != sorted(columns):
        return f"columns {sorted(df.columns)} != {sorted(columns)}"
    if got != want:
        odd = next((i for i, (a, b) in enumerate(zip(got, want)) if a != b), min(len(got), len(want)))
        return f"rows {len(got)} {len(want)}; first unlike: {got[odd:odd + 1]} {want[odd:odd + 1]}"
    return f"ok {len(got)}"


def connect(sf_dir):
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        path = f"{sf_dir}/{t}.parquet"
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path}{'/*.parquet' if os.path.isdir(path) else ''}'")
    return con


if __name__ == "__main__":
    import __spark_entry__ as e

    from strandex.session import local_session

    sf = os.environ.get("SF_DIR", "/root/testdata/sf0.01")
    spark, con = local_session(8), connect(sf)
    q, o = e.queries(), e.oracle_sql()
    print("queries", len(q), "oracles", len(o))
    for n in sys.argv[1:] or sorted(q):
        t = time.time()
        try:
            said = compare(spark, con, n, q[n], o[n], sf) if n in o else f"rows only {q[n](spark, sf).count()}"
        except Exception as x:  # noqa: BLE001
            said = f"ERROR {type(x).__name__} {str(x)[:600]}"
        print(f"{n}: {said} ({time.time() - t:.1f} s)", flush=True)
