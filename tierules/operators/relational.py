"""Relational operators around the miner: as-of, range, roll-up, bands, running shares, set differences, JSON."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def asof_attribute(left: DataFrame, history: DataFrame, key: str, ts: str, value: str, strictly: bool = False) -> DataFrame:
    """left with the latest value of history at or before ts, per key; strictly=True leaves out history at ts itself.

    Both tables go through one sort per key; the value is carried forward, so no pair is ever formed.
    """
    a = left.withColumn("_is_left", F.lit(True)).withColumn("_value", F.lit(None).cast(history.schema[value].dataType))
    b = history.select(key, ts, F.col(value).alias("_value"))
    both = a.unionByName(b.withColumn("_is_left", F.lit(False)), allowMissingColumns=True)
    line = Window.partitionBy(key).orderBy(ts, F.col("_is_left") != F.lit(strictly)).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn(value, F.last("_value", ignorenulls=True).over(line)).where("_is_left").drop("_is_left", "_value")


def band_join(df: DataFrame, col: str, bands: DataFrame) -> DataFrame:
    """df with the label of the band [lo, hi) of its value; bands is a small table(lo, hi, label)."""
    return df.join(F.broadcast(bands), (F.col(col) >= F.col("lo")) & (F.col(col) < F.col("hi")), "left").drop("lo", "hi")


def rollup_counts(df: DataFrame, *cols: str) -> DataFrame:
    """Counts by every prefix of cols; level is the number of columns rolled up."""
    return df.rollup(*cols).agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level"))


def cube_counts(df: DataFrame, *cols: str) -> DataFrame:
    return df.cube(*cols).agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level"))


def bands_by_ntile(df: DataFrame, by: str, order, n: int) -> DataFrame:
    return df.withColumn("tile", F.ntile(n).over(Window.partitionBy(by).orderBy(*order)))


def trailing_sum(df: DataFrame, key: str, ts: str, value: str, seconds: int) -> DataFrame:
    """Sum of value over the last `seconds` of the same key, the row's own included."""
    line = Window.partitionBy(key).orderBy(F.unix_micros(F.col(ts).cast("timestamp"))).rangeBetween(-seconds * 1_000_000, 0)
    return df.withColumn("trailing", F.sum(value).over(line))


def json_field(col: str, path: str, kind: str) -> Column:
    return F.get_json_object(col, f"$.{path}").cast(kind)


def lost_rows(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.exceptAll(b)


def link_within(df: DataFrame, key: str, ts: str, row_id: str, seconds: int) -> DataFrame:
    """Successive rows of a key that are at most `seconds` apart."""
    line = Window.partitionBy(key).orderBy(ts, row_id)
    at = F.unix_micros(F.col(ts).cast("timestamp"))
    gap = F.lead(at).over(line) - at
    return df.select(F.col(row_id).alias("src"), F.lead(row_id).over(line).alias("dst"), gap.alias("gap_us")).where(F.col("gap_us") <= seconds * 1_000_000)


def _t(spark, sf, name):
    return spark.read.parquet(f"{sf}/{name}.parquet")


def compare_rule_sets(a: DataFrame, b: DataFrame) -> DataFrame:
    """Full outer join of two results by rule: in which of them it is, and its rank in each."""
    left, right = a.select("rule", F.col("rank").alias("rank_a")), b.select("rule", F.col("rank").alias("rank_b"))
    where = F.when(F.col("rank_b").isNull(), "a").when(F.col("rank_a").isNull(), "b").otherwise("both")
    return left.join(right, "rule", "full_outer").withColumn("found", where)


def attach_with(edges: DataFrame, nodes: DataFrame, strategy: str) -> DataFrame:
    """Edges with the columns of their source; strategy is a join hint (broadcast, merge, shuffle_hash) or auto."""
    side = nodes.withColumnRenamed("node_id", "src")
    return edges.join(side if strategy == "auto" else side.hint(strategy), "src")


def sample_edges(edges: DataFrame, share: float, seed: int = 0) -> DataFrame:
    """A sample by hash of the edge: the same edges on every run and on any number of machines."""
    return edges.where(F.pmod(F.xxhash64("src", "dst", F.lit(seed)), F.lit(1_000_000)) < int(share * 1_000_000))


def distinct_counts(df: DataFrame, by: str, item: str) -> DataFrame:
    return df.groupBy(by).agg(F.count_distinct(item).alias("n"), F.approx_count_distinct(item, 0.02).alias("about"))


def _asof(spark, sf):
    orders = _t(spark, sf, "orders").select("o_orderkey", F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("ts"), "o_orderpriority", "o_totalprice")
    known = orders.where(F.col("o_orderpriority") == "1-URGENT").groupBy("k", "ts").agg(F.max("o_totalprice").alias("price"))
    return asof_attribute(orders.select("o_orderkey", "k", "ts"), known, "k", "ts", "price")


def _asof_earlier(spark, sf):
    orders = _t(spark, sf, "orders").select("o_orderkey", F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("ts"), "o_totalprice")
    known = orders.groupBy("k", "ts").agg(F.max("o_totalprice").alias("price"))
    return asof_attribute(orders.drop("o_totalprice"), known, "k", "ts", "price", strictly=True)


def _bands(spark, sf):
    cuts = spark.createDataFrame([(5, 15, "low"), (15, 35, "mid"), (35, 1_000_000, "high")], "lo long, hi long, label string")
    return band_join(_t(spark, sf, "part").select("p_size"), "p_size", cuts).groupBy("label").agg(F.count("*").alias("n"))


def _places(spark, sf):
    nation, region = _t(spark, sf, "nation"), _t(spark, sf, "region")
    places = nation.join(F.broadcast(region), nation.n_regionkey == region.r_regionkey)
    return _t(spark, sf, "customer").join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey"))


QUERIES = {
    "op_asof_attribute": (
        _asof,
        """
SELECT a.o_orderkey, a.o_custkey AS k, a.o_orderdate AS ts, b.price FROM orders a
ASOF LEFT JOIN (SELECT o_custkey AS k, o_orderdate AS ts, max(o_totalprice) AS price FROM orders WHERE o_orderpriority = '1-URGENT' GROUP BY ALL) b ON a.o_custkey = b.k AND a.o_orderdate >= b.ts""",
    ),
    "op_asof_earlier": (
        _asof_earlier,
        """
SELECT a.o_orderkey, a.o_custkey AS k, a.o_orderdate AS ts, b.price FROM orders a
ASOF LEFT JOIN (SELECT o_custkey AS k, o_orderdate AS ts, max(o_totalprice) AS price FROM orders GROUP BY ALL) b ON a.o_custkey = b.k AND a.o_orderdate > b.ts""",
    ),
    "op_range_band": (
        _bands,
        "SELECT CASE WHEN p_size < 5 THEN NULL WHEN p_size < 15 THEN 'low' WHEN p_size < 35 THEN 'mid' ELSE 'high' END AS label, count(*) "
        'AS n FROM part GROUP BY 1',
    ),
    "op_rollup_geo": (
        lambda spark, sf: rollup_counts(_places(spark, sf), "r_name", "n_name"),
        'SELECT r_name, n_name, count(*) AS n, CAST(GROUPING(r_name) * 2 + GROUPING(n_name) AS BIGINT) AS level FROM customer JOIN nation '
        'ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)',
    ),
    "op_cube_flags": (
        lambda spark, sf: cube_counts(_t(spark, sf, "lineitem"), "l_returnflag", "l_linestatus"),
        'SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(GROUPING(l_returnflag) * 2 + GROUPING(l_linestatus) AS BIGINT) AS level '
        'FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)',
    ),
    "op_ntile": (
        lambda spark, sf: bands_by_ntile(_t(spark, sf, "customer").select("c_custkey", "c_mktsegment", "c_acctbal"), "c_mktsegment", ["c_acctbal", "c_custkey"], 4).select("c_custkey", "tile"),
        'SELECT c_custkey, CAST(ntile(4) OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey) AS INT) AS tile FROM customer',
    ),
    "op_rangeframe": (
        lambda spark, sf: trailing_sum(_t(spark, sf, "events").select("event_id", "user_id", "ts", F.lit(1).cast("long").alias("one")), "user_id", "ts", "one", 86400).select("event_id", F.col("trailing").cast("long").alias("trailing")),
        'SELECT event_id, CAST(count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT '
        'ROW) AS BIGINT) AS trailing FROM events',
    ),
    "op_json_props": (
        lambda spark, sf: _t(spark, sf, "events").groupBy(json_field("props", "k", "int").alias("k")).agg(F.count("*").alias("n")),
        "SELECT CAST(json_extract_string(props, '$.k') AS INT) AS k, count(*) AS n FROM events GROUP BY 1",
    ),
    "op_setops": (
        lambda spark, sf: lost_rows(_t(spark, sf, "customer").select(F.col("c_nationkey").cast("int").alias("k")), _t(spark, sf, "supplier").select(F.col("s_nationkey").cast("int").alias("k"))),
        'SELECT CAST(c_nationkey AS INT) AS k FROM customer EXCEPT ALL SELECT CAST(s_nationkey AS INT) FROM supplier',
    ),
    "op_link_within": (
        lambda spark, sf: link_within(_t(spark, sf, "events"), "user_id", "ts", "event_id", 3 * 3600),
        'SELECT * FROM (SELECT event_id AS src, lead(event_id) OVER w AS dst, epoch_us(lead(ts) OVER w) - epoch_us(ts) AS gap_us FROM '
        'events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE gap_us <= 10800000000',
    ),
}
