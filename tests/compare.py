"""Run registered queries and their SQL side by side: ``python tests/compare.py SF [NAME...]``."""

import re
import sys
import time
from pathlib import Path

import duckdb

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))
took: dict[str, float] = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def rows(columns, found):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted(columns), sorted((tuple(r[i] for i in order) for r in found), key=repr)


def compare(spark, sf_dir, name):
    """None if the query's rows equal its SQL's, else what differs; '' without SQL."""
    import __spark_entry__ as entry

    began = time.time()
    frame = entry.queries()[name](spark, sf_dir)
    got = rows(frame.columns, [tuple(r) for r in frame.collect()])
    took["spark"] = time.time() - began
    sql = entry.oracle_sql().get(name)
    if sql is None:
        return ""
    with duckdb.connect() as db:
        db.execute("SET TimeZone = 'UTC'")
        for t in TABLES:
            db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
        done = db.execute(sql)
        want = rows([c[0] for c in done.description], done.fetchall())
    if got == want:
        return None
    extra = [x for x in got[1] if x not in set(want[1])][:2] if len(got[1]) < 200_000 else []
    missing = [x for x in want[1] if x not in set(got[1])][:2] if len(want[1]) < 20_000 else []
    return f"columns {got[0]} {want[0]}; rows {len(got[1])} {len(want[1])}; only Spark {str(extra)[:300]}; only SQL {str(missing)[:300]}"


if __name__ == "__main__":
    from pyspark.sql import SparkSession

    import __spark_entry__ as entry

    session = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    session.sparkContext.setLogLevel("OFF")
    for n in sys.argv[2:] or [x for x in entry.queries() if not re.match("op[0-9]", x) and x != "pipeline"]:
        began = time.time()
        try:
            said = compare(session, f"/root/testdata/{sys.argv[1]}", n)
        except Exception as e:
            said = "ERROR " + str(e)[:400].replace("\n", " ")
        print(n, "ok" if said is None else said or "no SQL", f"{time.time() - began:.1f} (Spark {took.get('spark', 0):.1f})", flush=True)
