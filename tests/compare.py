"""Run queries on Spark and their oracles on DuckDB and compare, as the driver does."""

from __future__ import annotations

import math
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def session(cores: int = 8):
    from pyspark.sql import SparkSession

    spark = SparkSession.builder.master(f"local[{cores}]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def duck(sf_dir: str):
    import duckdb

    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


def plain(x):
    if isinstance(x, float):
        return "nan" if math.isnan(x) else round(x, 6) + 0.0
    if hasattr(x, "isoformat"):
        return x.isoformat()
    if type(x).__name__ == "Decimal":
        return float(x) if x != int(x) else int(x)
    if isinstance(x, (list, tuple)):
        return tuple(plain(y) for y in x)
    return x


def normal(names, rows):
    order = sorted(range(len(names)), key=lambda k: names[k])
    return [names[k] for k in order], sorted((tuple(plain(r[k]) for k in order) for r in rows), key=repr)


def compare(spark, con, name, sf_dir, queries, oracles) -> str:
    df = queries[name](spark, sf_dir)
    got = normal(df.columns, [tuple(r) for r in df.collect()])
    if name not in oracles:
        return f"rows {len(got[1])}"
    rel = con.sql(oracles[name])
    want = normal(rel.columns, rel.fetchall())
    if got[0] != want[0]:
        return f"DIFF columns {got[0]} {want[0]}"
    if got[1] != want[1]:
        a, b = set(map(repr, got[1])), set(map(repr, want[1]))
        return f"DIFF rows {len(got[1])} {len(want[1])}; only spark {sorted(a - b)[:2]}; only duckdb {sorted(b - a)[:2]}"
    return f"equal {len(got[1])}"


def main(names: list[str], sf_dir: str = "/root/testdata/sf0.01") -> int:
    import __spark_entry__ as e

    spark, con, queries, oracles = session(), duck(sf_dir), e.queries(), e.oracle_sql()
    bad = 0
    for name in queries:
        if names and not any(name == n or n.endswith("*") and name.startswith(n[:-1]) for n in names):
            continue
        t = time.time()
        try:
            said = compare(spark, con, name, sf_dir, queries, oracles)
        except Exception as error:  # noqa: BLE001
            said = f"ERROR {type(error).__name__} {str(error)[:300]}"
        bad += said.startswith(("DIFF", "ERROR"))
        print(f"{name}: {said} ({time.time() - t:.1f} s)", flush=True)
    print("bad", bad)
    return bad


if __name__ == "__main__":
    sys.exit(bool(main(sys.argv[1:])))
