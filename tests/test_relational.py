"""Relational operators against DuckDB."""

import duckdb

from tierules.operators import relational

SF = "/root/testdata/sf0.001"


def test_asof_carries_earlier_values_forward(spark):
    run, sql = relational.QUERIES["op_asof_earlier"]
    db = duckdb.connect()
    db.execute(f"CREATE VIEW orders AS SELECT * FROM '{SF}/orders.parquet'")
    want = db.execute(sql).fetchall()
    got = [tuple(r) for r in run(spark, SF).select("o_orderkey", "k", "ts", "price").collect()]
    assert len(got) == db.execute("SELECT count(*) FROM orders").fetchone()[0]
    key = lambda r: (r[0], r[1], str(r[2]), str(r[3]))
    assert sorted(map(key, got)) == sorted(map(key, want))
    assert sum(r[3] is not None for r in got) > len(got) / 2


def test_strictly_leaves_out_the_same_time(spark):
    left = spark.createDataFrame([("a", 1), ("a", 2), ("a", 3)], "k string, ts int")
    history = spark.createDataFrame([("a", 1, 10), ("a", 2, 20)], "k string, ts int, v int")
    for strictly, want in ((False, [10, 20, 20]), (True, [None, 10, 20])):
        rows = relational.asof_attribute(left, history, "k", "ts", "v", strictly).orderBy("ts").collect()
        assert [r["v"] for r in rows] == want
