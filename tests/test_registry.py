"""Every registered query of the core runs, and equals its DuckDB SQL row by row."""

import datetime
import decimal
import math
import os
from concurrent.futures import ThreadPoolExecutor

import duckdb
import pytest

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(v):
    """Values of both engines in one form."""
    if isinstance(v, bool) or v is None:
        return v
    if isinstance(v, decimal.Decimal):
        v = float(v) if v % 1 else int(v)
    if isinstance(v, float):
        return "nan" if math.isnan(v) else float(f"{v:.9g}")
    if isinstance(v, int):
        return float(f"{v:.9g}") if abs(v) < 1 << 24 else v
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None).isoformat()
    if isinstance(v, (list, tuple)):
        return tuple(plain(x) for x in v)
    if isinstance(v, dict):
        return tuple(sorted((str(k), plain(x)) for k, x in v.items()))
    return bytes(v) if isinstance(v, (bytes, bytearray)) else str(v) if not isinstance(v, (str,)) else v


def table_rows(names, rows):
    order = sorted(range(len(names)), key=lambda i: names[i])
    return [names[i] for i in order], sorted((tuple(plain(r[i]) for i in order) for r in rows), key=repr)


def differing(spark, sf, names=None, threads=6):
    """{query: why} of the queries that raise or differ from their SQL, and the number of those that were compared."""
    import __spark_entry__ as e
    from learned_postings.plans import registry

    queries = {k: v for k, v in registry.QUERIES.items() if names is None or k in names}
    oracle = e.oracle_sql()
    con = duckdb.connect()
    con.execute("set timezone = 'UTC'")
    for t in TABLES:
        con.execute(f"create view {t} as select * from read_parquet('{sf}/{t}.parquet')")

    def one(name):
        try:
            df = queries[name](spark, sf)
            got = table_rows(df.columns, [tuple(r) for r in df.collect()])
            if name not in oracle:
                return name, None if got[0] else "no columns"
            c = con.cursor().execute(oracle[name])
            want = table_rows([x[0] for x in c.description], c.fetchall())
            if got[0] != want[0]:
                return name, f"columns {got[0]} against {want[0]}"
            if len(got[1]) != len(want[1]):
                return name, f"{len(got[1])} rows against {len(want[1])}"
            bad = [(x, y) for x, y in zip(got[1], want[1]) if x != y]
            return name, f"{len(bad)} rows differ, first {bad[0]}" if bad else None
        except Exception as x:  # noqa: BLE001
            return name, f"{type(x).__name__}: {str(x)[:600]}"

    with ThreadPoolExecutor(threads) as pool:
        result = dict(pool.map(one, queries))
    return {k: v for k, v in result.items() if v}, len(set(queries) & set(oracle))


@pytest.mark.parametrize("sf", [os.environ.get("REGISTRY_SF_DIR", "/root/testdata/sf0.001")])
def test_queries_equal_their_sql(spark, sf):
    bad, compared = differing(spark, sf)
    assert not bad
    assert compared > 180
