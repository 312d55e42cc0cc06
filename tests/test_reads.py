"""Queries count the tables they are given, not what an earlier query left behind."""

import shutil

import duckdb
import pytest

from tierules import explore, queries
from tierules.model import Network, NetworkSpec

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem".split()
ANEW = "base_cuboid baseline_conf_then_filter metric_conviction metric_laplace metric_leverage side_restriction topk_unlimited lattice_walk".split()


def answers(spark, sf, name):
    """The rows of a query and of its SQL, as sorted texts."""
    db = duckdb.connect()
    for t in TABLES:
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = queries.queries()[name](spark, sf)
    columns = sorted(df.columns)
    answer = db.execute(queries.oracle_sql()[name])
    names = [d[0] for d in answer.description]
    assert sorted(names) == columns
    want = sorted(tuple(str(dict(zip(names, r))[c]) for c in columns) for r in answer.fetchall())
    return sorted(tuple(str(r[c]) for c in columns) for r in df.collect()), want


@pytest.mark.parametrize("name", ANEW)
def test_changed_tables_are_counted_anew(spark, tmp_path, name):
    sf = str(tmp_path)
    for t in TABLES:
        shutil.copy(f"{SF}/{t}.parquet", sf)
    before, want = answers(spark, sf, name)
    assert before == want
    # every line of an order twice, but for those of some parts
    more = f"SELECT * FROM '{SF}/lineitem.parquet' UNION ALL SELECT * FROM '{SF}/lineitem.parquet' WHERE l_partkey % 3 <> 0"
    (tmp_path / "lineitem.parquet").unlink()
    duckdb.sql(f"COPY ({more}) TO '{sf}/lineitem.parquet' (FORMAT parquet)")
    after, want = answers(spark, sf, name)
    assert after == want and after != before


def test_walk_counts_what_edges_have(spark):
    nodes = spark.createDataFrame([(1, "a", "x"), (2, "b", "x"), (3, None, "x"), (4, "c", None)], "node_id long, A string, B string")
    edges = spark.createDataFrame([(1, 2, "w"), (1, 2, "w"), (1, 3, "v"), (3, 4, None), (2, 9, "w")], "src long, dst long, W string")
    spec = NetworkSpec(("A", "B"), ("W",), frozenset({"A", "B"}))
    got = {r["path"]: (r["visit"], r["patterns"], r["edges"]) for r in explore.walked(Network(nodes, edges, spec)).collect()}
    # B has fewer values, so it is added last; the edge to an unknown node is none
    assert len(got) == 31 and [got[p] for p in ("r:B", "r:A", "r:A r:B", "w:W")] == [(1, 1, 3), (2, 2, 3), (3, 1, 2), (4, 2, 3)]
    assert got["l:A l:B w:W r:A r:B"] == (31, 1, 2)
    # all ends unknown: every set is still visited
    none = explore.walked(Network(nodes, edges.where("dst = 9"), spec)).collect()
    assert sorted(r["visit"] for r in none) == list(range(1, 32)) and {(r["patterns"], r["edges"]) for r in none} == {(0, 0)}


def test_sub_masks_of_the_lines_of_orders(spark, tmp_path):
    lines = "VALUES (1, 'A', 'F'), (1, 'N', 'F'), (2, 'R', NULL), (3, 'A', 'F'), (3, 'N', 'F'), (9, 'R', 'O')"
    for t in TABLES:
        shutil.copy(f"{SF}/{t}.parquet", tmp_path)
    for t, rows in (("orders", "SELECT unnest([1, 2, 3, 4]) AS o_orderkey"), ("lineitem", f"SELECT * FROM ({lines}) t(l_orderkey, l_returnflag, l_linestatus)")):
        (tmp_path / f"{t}.parquet").unlink()
        duckdb.sql(f"COPY ({rows}) TO '{tmp_path}/{t}.parquet' (FORMAT parquet)")
    got, want = answers(spark, str(tmp_path), "op_udtf_submasks")
    # orders 1 and 3 have A, N and F, order 2 has R, order 4 has no line; columns are mask, n, size, sub
    assert got == want == sorted([("11", "2", str(x.bit_count()), str(x)) for x in (0, 1, 2, 3, 8, 9, 10, 11)] + [("4", "1", "1", "4"), ("4", "1", "0", "0"), ("0", "1", "0", "0")])
