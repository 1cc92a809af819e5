"""Paths over a customer, counted by kind: what the SQL gives, with no embedding made."""

from collections import Counter

import pytest

from edgemine import workloads


def test_paths_of_three_edges_are_counted_not_made(spark, tmp_path, monkeypatch):
    duckdb = pytest.importorskip("duckdb")
    customers = [(c, "AB"[c % 2]) for c in range(6)]  # the last has no order
    orders = [(o, o % 5 if o < 30 else 4, "123"[o % 3 if o % 5 else 0], "OF"[o % 2 if o % 5 else 0]) for o in range(36)] + [(50, 77, "1", "O"), (51, None, "1", "O"), (52, 77, "1", "O")]
    lines = [(o, n, "ARN"[((o or 0) + n) % 3 if (o or 0) % 4 else 0], "FO"[n % 2]) for o in (*range(33), 50, 51, 52, 99, None) for n in range(1, 2 + (o or 0) % 6)]
    columns = "l_orderkey long, l_linenumber int, l_returnflag string, l_linestatus string"
    more = ("0L l_partkey", "0L l_suppkey", "0D l_quantity", "0D l_extendedprice", "0D l_discount", "0D l_tax", "date'2024-01-01' l_shipdate")
    frames = {
        "customer": spark.createDataFrame(customers, "c_custkey long, c_mktsegment string"),
        "orders": spark.createDataFrame(orders, "o_orderkey long, o_custkey long, o_orderpriority string, o_orderstatus string"),
        "lineitem": spark.createDataFrame(lines, columns).selectExpr("*", *more),
    }
    db = duckdb.connect()
    for name, df in frames.items():
        df.write.parquet(f"{tmp_path}/{name}.parquet")
        db.execute(f"CREATE VIEW {name} AS SELECT * FROM read_parquet('{tmp_path}/{name}.parquet/*.parquet')")
    monkeypatch.setattr(workloads, "extend", None)
    got = workloads.queries()["path3_order_forest"](spark, str(tmp_path))
    asked = db.execute(workloads.PATH3_SQL)
    assert got.columns == [d[0] for d in asked.description]
    want = Counter(asked.fetchall())
    assert Counter(map(tuple, got.collect())) == want and len(want) > 50
