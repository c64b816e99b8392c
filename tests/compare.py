"""Run registered queries beside their SQL on DuckDB and compare rows: python -m tests.compare SF_DIR [NAME...]"""

from __future__ import annotations

import datetime
import sys
import time
from collections import Counter
from decimal import Decimal

import duckdb
from pyspark.sql import SparkSession

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(x):  # noqa: ANN001, ANN201
    if isinstance(x, float):
        return float(f"{x:.9g}")
    if isinstance(x, Decimal):
        return int(x) if x == int(x) else float(x)
    if isinstance(x, datetime.datetime):
        return x.replace(tzinfo=None).isoformat()
    return x


def rows_of(columns: list[str], rows: list[tuple]) -> Counter:
    order = sorted(range(len(columns)), key=lambda k: columns[k])
    return Counter(tuple(plain(r[k]) for k in order) for r in rows)


def database(sf_dir: str) -> duckdb.DuckDBPyConnection:
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf_dir}/{t}.parquet')")
    return con


def differs(spark: SparkSession, con: duckdb.DuckDBPyConnection, sf_dir: str, query, oracle: str) -> str:  # noqa: ANN001
    df = query(spark, sf_dir)
    got = rows_of(df.columns, [tuple(r) for r in df.collect()])
    ref = con.execute(oracle)
    names = [c[0] for c in ref.description]
    want = rows_of(names, ref.fetchall())
    if sorted(names) != sorted(df.columns):
        return f"columns {sorted(df.columns)} against {sorted(names)}"
    return "" if got == want else f"{sum((got - want).values())} rows too many, {sum((want - got).values())} missing: {list(got - want)[:2]} {list(want - got)[:2]}"


if __name__ == "__main__":
    import __spark_entry__ as entry

    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "6g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    found, oracle, con = entry.queries(), entry.oracle_sql(), database(sys.argv[1])
    for name in sys.argv[2:] or [n for n in found if not n.startswith(("op", "pipeline"))]:
        began = time.time()
        try:
            said = differs(spark, con, sys.argv[1], found[name], oracle[name]) if name in oracle else f"rows {found[name](spark, sys.argv[1]).count()}"
        except Exception as e:  # a report goes on with the next query
            said = f"ERROR {str(e)[:300]}"
        print(name, f"{time.time() - began:.1f}", said or "same", flush=True)
