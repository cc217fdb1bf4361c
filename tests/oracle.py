"""Holding a query against DuckDB, by column names, types and sorted rows."""

import duckdb
import pandas as pd

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def duck(sf_dir: str, sql: str) -> pd.DataFrame:
    db = duckdb.connect()
    db.execute("SET TimeZone = 'UTC'")
    for t in TABLES:
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return db.sql(sql).df()


def rows(df: pd.DataFrame) -> list[str]:
    df = df[sorted(df.columns)]
    plain = df.astype(object).where(df.notna(), None)
    return sorted(str(tuple(int(v) if isinstance(v, float) and v.is_integer() else v for v in r)) for r in plain.itertuples(index=False))


def differs(spark, query, sql: str, sf_dir: str) -> str:
    """Empty if both agree."""
    got, want = query(spark, sf_dir).toPandas(), duck(sf_dir, sql)
    if sorted(got.columns) != sorted(want.columns):
        return f"columns {sorted(got.columns)} and {sorted(want.columns)}"
    a, b = rows(got), rows(want)
    if a != b:
        return f"{len(a)} and {len(b)} rows; only here {[x for x in a if x not in set(b)][:2]}; only there {[x for x in b if x not in set(a)][:2]}"
    return ""
