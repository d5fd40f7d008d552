"""Runs queries beside their SQL, as the driver does."""

import math

import duckdb

from planpress.sources.workloads import TABLES


def connect(sf_dir):
    c = duckdb.connect()
    c.execute("SET TimeZone='UTC'")
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf_dir}/{t}.parquet')")
    return c


def plain(v):
    import datetime
    from decimal import Decimal

    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 9)
    if isinstance(v, Decimal):
        return str(v)
    if isinstance(v, (bytes, bytearray)):
        return bytes(v).hex()
    if isinstance(v, (list, tuple)):
        return tuple(plain(x) for x in v)
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None).isoformat()
    return v


def rows_of(columns, rows):
    order = sorted(range(len(columns)), key=lambda k: columns[k])
    return sorted((tuple(plain(r[k]) for k in order) for r in rows), key=repr)


def differ(spark, sf_dir, query, sql, c=None):
    """None where both give the same columns and rows."""
    c = c or connect(sf_dir)
    df = query(spark, sf_dir)
    mine = rows_of(df.columns, [tuple(r) for r in df.collect()])
    rel = c.execute(sql)
    names = [d[0] for d in rel.description]
    other = rows_of(names, rel.fetchall())
    if sorted(df.columns) != sorted(names):
        return f"columns {df.columns} {names}"
    if mine != other:
        odd = [x for x in mine if x not in set(other)][:2], [x for x in other if x not in set(mine)][:2]
        return f"{len(mine)} {len(other)} rows; {odd}"
    return None
