"""Registered queries against their DuckDB twins on the smallest tables, and helpers that no query shows."""

import random

import duckdb
import pytest
from pyspark.sql import functions as F

from tierules import inventory, queries
from tierules.cuboid import base
from tierules.encode import INLINE_VALUES
from tierules.functions.surface import entropy_of
from tierules.model import Network, NetworkSpec
from tierules.operators import relational
from tierules.plans.mine import mine
from tierules.sources import files

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHECKED = """confidence_pairs nhp_two_homophily nhp_partial_beta trivial_rules metric_lift support_single support_r base_cuboid layout_edge_list layout_target_side layout_targets_of
net_nearest_edges net_neardup_edges prep_bands prep_induce prep_text_synonyms prep_text_levels prep_listed source_round_trip sink_bucketed op_join_strategies op_udaf_entropy op_udtf_submasks
op_sql_surface op_asof_attribute op_range_band stream_topk stream_late_rows stream_dedup audience lattice_walk compare_pair side_restriction""".split()  # fmt: skip


@pytest.fixture(scope="module")
def db():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, db, name):
    df = queries.queries()[name](spark, SF)
    columns = sorted(df.columns)
    # a limit around the SQL must not matter
    answer = db.execute(f"SELECT * FROM ({queries.oracle_sql()[name]}) LIMIT 1000000")
    names = [d[0] for d in answer.description]
    assert sorted(names) == columns
    want = sorted(tuple(str(dict(zip(names, r))[c]) for c in columns) for r in answer.fetchall())
    assert sorted(tuple(str(r[c]) for c in columns) for r in df.collect()) == want


def test_every_inventory_query_is_registered():
    added = {}
    inventory.register(lambda name, query, sql=None: added.update({name: sql}), None)
    assert set(added) <= set(queries.queries()) and {n for n, sql in added.items() if sql} <= set(queries.oracle_sql())


def test_wide_domains_are_joined(spark):
    rng = random.Random(1)
    values = [f"v{i:03}" for i in range(INLINE_VALUES + 40)]
    nodes = spark.createDataFrame([(i, rng.choice(values), rng.choice("xy")) for i in range(400)], "node_id long, A string, B string")
    edges = spark.createDataFrame([(rng.randrange(400), rng.randrange(400), rng.choice(values)) for _ in range(500)], "src long, dst long, W string")
    cube = base(Network(nodes, edges, NetworkSpec(("A", "B"), ("W",), frozenset("A"))))
    left, right = nodes.select(F.col("node_id").alias("src"), F.col("A").alias("a")), nodes.select(F.col("node_id").alias("dst"), F.col("B").alias("b"))
    want = {f"(A:{r['a']}) -[W:{r['W']}]-> (B:{r['b']})": r["n"] for r in edges.join(left, "src").join(right, "dst").groupBy("a", "W", "b").agg(F.count("*").alias("n")).collect()}
    for local_rows in (0, 10**6):
        got = {r["rule"]: r["supp"] for r in mine(cube, 1, 0.0, None, generality=False, keep_trivial=True, lhs_attrs=("A",), rhs_attrs=("B",), dynamic=False, local_rows=local_rows).collect()}
        assert {k: n for k, n in got.items() if k in want} == want


def test_files_keep_nulls_and_awkward_values(spark, tmp_path):
    nodes = spark.createDataFrame([(1, 'a "b", c\\d', None), (2, None, "é"), (3, " ", "x"), (4, "", " y ")], "node_id long, A string, B string")
    edges = spark.createDataFrame([(1, 2, "w"), (2, 3, None)], "src long, dst long, W string")
    net = Network(nodes, edges, NetworkSpec(("A", "B"), ("W",), frozenset()))
    for fmt in ("parquet", "orc", "json", "csv"):
        files.write_network(net, f"{tmp_path}/{fmt}", fmt)
        again = files.read_network(spark, f"{tmp_path}/{fmt}", net.spec, fmt)
        for a, b in ((again.nodes, nodes), (again.edges, edges)):
            assert sorted(map(tuple, a.select(*b.columns).collect()), key=str) == sorted(map(tuple, b.collect()), key=str), fmt
    files.write_rules(nodes, f"{tmp_path}/rules", "json", "B")
    assert spark.read.json(f"{tmp_path}/rules").count() == 4


def test_sample_and_entropy(spark):
    edges = spark.range(20_000).select(F.col("id").alias("src"), (F.col("id") * 7).alias("dst"))
    n = relational.sample_edges(edges, 0.25).count()
    assert 4_500 < n < 5_500 and n == relational.sample_edges(edges.repartition(7), 0.25).count()
    counts = spark.createDataFrame([("a", 1), ("a", 1), ("a", 2), ("b", 5), ("c", 0)], "k string, n long")
    assert {r["k"]: r["e"] for r in counts.groupBy("k").agg(entropy_of()("n").alias("e")).collect() if r["k"] != "c"} == {"a": 1.5, "b": 0.0}
