"""Networks built from the given tables, each as a Spark plan over Parquet scans."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tierules.model import Network, NetworkSpec


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def balance_band(c: Column) -> Column:
    return F.greatest(F.lit(0), F.least(F.lit(4), F.floor((c + 1000) / 2200))).cast("int").cast("string")


def _places(spark, sf_dir) -> DataFrame:
    nation, region = _t(spark, sf_dir, "nation"), _t(spark, sf_dir, "region")
    return nation.join(F.broadcast(region), nation.n_regionkey == region.r_regionkey).select("n_nationkey", F.col("n_name").alias("NATION"), F.col("r_name").alias("REGION"))


def trade(spark: SparkSession, sf_dir: str) -> Network:
    """Customers and suppliers; one edge per line item. Suppliers have no SEGMENT."""
    places = F.broadcast(_places(spark, sf_dir))

    def placed(table: str, p: str, node_id: Column, segment: Column) -> DataFrame:
        side = _t(spark, sf_dir, table).join(places, F.col(f"{p}_nationkey") == F.col("n_nationkey"))
        return side.select(node_id.alias("node_id"), "REGION", "NATION", balance_band(F.col(f"{p}_acctbal")).alias("BALANCE"), segment.alias("SEGMENT"))

    customers = placed("customer", "c", F.col("c_custkey") * 2, F.col("c_mktsegment"))
    suppliers = placed("supplier", "s", F.col("s_suppkey") * 2 + 1, F.lit(None).cast("string"))
    items = _t(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", F.col("l_returnflag").alias("FLAG"), F.col("l_linestatus").alias("STATUS"))
    orders = _t(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", F.col("o_orderpriority").alias("PRIORITY"))
    edges = items.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select((F.col("o_custkey") * 2).alias("src"), (F.col("l_suppkey") * 2 + 1).alias("dst"), "FLAG", "STATUS", "PRIORITY")
    return Network(customers.unionByName(suppliers), edges, NetworkSpec(("REGION", "NATION", "BALANCE", "SEGMENT"), ("FLAG", "STATUS", "PRIORITY"), frozenset({"REGION", "NATION"})))


def follow(spark: SparkSession, sf_dir: str) -> Network:
    """Customers; each line item leads to the next customer who buys the same part."""
    places = F.broadcast(_places(spark, sf_dir))
    orders = _t(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")
    n = F.col("n_orders")
    activity = F.when(n.isNull(), "0").when(n <= 7, "1-7").when(n <= 9, "8-9").when(n <= 11, "10-11").otherwise("12+")
    counts = orders.groupBy("o_custkey", "o_orderpriority").agg(F.count("*").alias("n"))
    # most frequent priority, ties to the smallest text
    habits = counts.groupBy("o_custkey").agg(F.sum("n").alias("n_orders"), F.min(F.struct((-F.col("n")).alias("m"), F.col("o_orderpriority").alias("p")))["p"].alias("PREFPRIO"))
    nodes = (
        _t(spark, sf_dir, "customer")
        .join(places, F.col("c_nationkey") == F.col("n_nationkey"))
        .join(habits, F.col("c_custkey") == F.col("o_custkey"), "left")
        .select(F.col("c_custkey").alias("node_id"), "REGION", "NATION", F.col("c_mktsegment").alias("SEGMENT"), balance_band(F.col("c_acctbal")).alias("BALANCE"), activity.alias("ACTIVITY"), "PREFPRIO")
    )
    items = _t(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber", "l_shipdate", "l_quantity", "l_extendedprice", "l_returnflag")
    bought = items.join(orders.select("o_orderkey", "o_custkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))
    line = Window.partitionBy("l_partkey").orderBy("o_orderdate", "o_orderkey", "l_linenumber", "l_shipdate", "l_quantity", "l_extendedprice", "l_returnflag")
    edges = bought.select(F.col("o_custkey").alias("src"), F.lead("o_custkey").over(line).alias("dst"), F.col("l_returnflag").alias("FLAG")).where(F.col("dst").isNotNull() & (F.col("src") != F.col("dst")))
    return Network(nodes, edges, NetworkSpec(("NATION", "REGION", "SEGMENT", "BALANCE", "ACTIVITY", "PREFPRIO"), ("FLAG",), frozenset({"REGION", "NATION", "SEGMENT", "BALANCE"})))


def seeded(net: Network, attr: str, keep_mod: int = 3) -> Network:
    """The edges that join equal values of attr, and one in keep_mod of the others: homophily planted by a filter."""
    side = net.nodes.select("node_id", attr)
    edges = net.edges.join(side.withColumnsRenamed({"node_id": "src", attr: "_a"}), "src").join(side.withColumnsRenamed({"node_id": "dst", attr: "_b"}), "dst")
    kept = edges.where((F.col("_a") == F.col("_b")) | ((F.col("src") + F.col("dst")) % keep_mod == 0))
    return Network(net.nodes, kept.select("src", "dst", *net.spec.edge_attrs), net.spec)


def follow_seeded(spark: SparkSession, sf_dir: str) -> Network:
    return seeded(follow(spark, sf_dir), "SEGMENT")


def strength(f: Column) -> Column:
    return F.when(f >= 5, "often").when(f >= 2, "moderate").otherwise("occasional")


def copurchase(spark: SparkSession, sf_dir: str) -> Network:
    """Parts; an edge in both directions for each pair of parts that share orders. Orders hold few lines."""
    part = _t(spark, sf_dir, "part")
    size = F.floor((F.col("p_size") - 1) / 10).cast("int").cast("string")
    words = F.split("p_name", " ")
    nodes = part.select(F.col("p_partkey").alias("node_id"), F.col("p_type").alias("TYPE"), size.alias("SIZEBAND"), F.col("p_brand").alias("BRAND"), words[0].alias("NAMEWORD"))
    lines = _t(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    a, b = lines.select("l_orderkey", F.col("l_partkey").alias("src")), lines.select("l_orderkey", F.col("l_partkey").alias("dst"))
    shared = a.join(b, "l_orderkey").where(F.col("src") != F.col("dst")).groupBy("src", "dst").agg(F.count("*").alias("f"))
    return Network(nodes, shared.select("src", "dst", strength(F.col("f")).alias("STRENGTH")), NetworkSpec(("TYPE", "SIZEBAND", "BRAND", "NAMEWORD"), ("STRENGTH",), frozenset({"TYPE", "BRAND"})))


def bands(c: Column, cuts, labels=None) -> Column:
    """The band of c between ascending cuts, left ends included; labels default to 0, 1, ..."""
    labels = [str(i) for i in range(len(cuts) + 1)] if labels is None else labels
    out = F.when(c < F.lit(cuts[0]), F.lit(labels[0]))
    for cut, label in zip(cuts[1:], labels[1:]):
        out = out.when(c < F.lit(cut), F.lit(label))
    return F.when(c.isNotNull(), out.otherwise(F.lit(labels[-1])))


def session(spark: SparkSession, sf_dir: str) -> Network:
    """Events; each leads to the same user's next one."""
    events = _t(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")
    value, hour = bands(F.col("value"), [11.0, 26.0, 46.0, 80.0]), F.floor(F.hour("ts") / 6).cast("int").cast("string")
    nodes = events.select(F.col("event_id").alias("node_id"), F.col("event_type").alias("ETYPE"), value.alias("VALBAND"), hour.alias("HOUR"))
    line = Window.partitionBy("user_id").orderBy("ts", "event_id")
    gap = (F.unix_micros(F.lead("ts").over(line)) - F.unix_micros("ts")) / 3_600_000_000
    edges = events.select(F.col("event_id").alias("src"), F.lead("event_id").over(line).alias("dst"), bands(gap, [3, 8, 24]).alias("GAP")).where(F.col("dst").isNotNull())
    return Network(nodes, edges, NetworkSpec(("ETYPE", "VALBAND", "HOUR"), ("GAP",), frozenset({"ETYPE"})))


def reply(spark: SparkSession, sf_dir: str) -> Network:
    """Turns of conversations; each leads to the next turn."""
    turns = _t(spark, sf_dir, "conversations")
    node_id = F.col("conv_id") * 1000 + F.col("turn")
    nodes = turns.select(node_id.alias("node_id"), F.col("role").alias("ROLE"), bands(F.length("text"), [160, 300, 800]).alias("LENBAND"))
    line = Window.partitionBy("conv_id").orderBy("turn")
    edges = turns.select(node_id.alias("src"), F.lead(node_id).over(line).alias("dst"), F.when(F.col("turn") < 2, "early").otherwise("later").alias("TURNBAND")).where(F.col("dst").isNotNull())
    return Network(nodes, edges, NetworkSpec(("ROLE", "LENBAND"), ("TURNBAND",), frozenset({"LENBAND"})))


def plain_letters(text: Column) -> Column:
    """The letters a-z of the whole text, lower-cased; null where there is none."""
    letters = F.regexp_replace(F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), "[^a-z]", "")
    return F.when(letters != "", letters)


def neardup(spark: SparkSession, sf_dir: str) -> Network:
    """Documents whose whole texts have the same letters, each linked both ways with the first of its group; texts
    without letters have no link. QUALITY is null for unlabelled documents."""
    docs = _t(spark, sf_dir, "documents")
    labels = _t(spark, sf_dir, "labels").select(F.col("doc_id").alias("label_id"), F.col("quality").cast("string").alias("QUALITY"))
    nodes = docs.join(labels, F.col("doc_id") == F.col("label_id"), "left").select(F.col("doc_id").alias("node_id"), F.col("lang").alias("LANG"), F.col("source").alias("SOURCE"), "QUALITY")
    letters = plain_letters(F.col("text"))
    keyed = docs.select("doc_id", F.length("text").alias("size"), F.sha2(letters, 256).alias("letters")).where(F.col("letters").isNotNull())
    # one row a group; a hot group meets it in a join that Spark may split
    first = keyed.groupBy("letters").agg(F.min(F.struct("doc_id", "size")).alias("first"), F.count("*").alias("n")).where(F.col("n") > 1)
    star = keyed.join(first, "letters").where(F.col("doc_id") != F.col("first.doc_id"))
    links = star.select(F.col("first.doc_id").alias("src"), F.col("doc_id").alias("dst"), F.when(F.col("size") == F.col("first.size"), "same").otherwise("other").alias("SAMELEN"))
    return Network(nodes, mirror_undirected(links), NetworkSpec(("LANG", "SOURCE", "QUALITY"), ("SAMELEN",), frozenset({"LANG"})))


QUERY_BLOCK_BYTES = 32 << 20


def nearest(spark: SparkSession, sf_dir: str, k: int = 5, every: int = 100) -> Network:
    """Vectors; those whose id is divisible by `every` lead to their k nearest by cosine among all others.

    The query vectors go out in blocks of bounded size; each block is one scan of all vectors that keeps the k best of
    every Arrow batch, and a window picks the best of these. Ties go to the smaller id.
    """
    vectors = _t(spark, sf_dir, "embeddings").select("vec_id", F.col("label").cast("string").alias("LABEL"), F.col("embedding").cast("array<double>").alias("v"))
    norm = F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x))
    nodes = vectors.select(F.col("vec_id").alias("node_id"), "LABEL", bands(F.round(norm, 6), [0.5, 1.5, 5.0]).alias("NORMBAND"))
    asked = vectors.where(F.col("vec_id") % every == 0).select("vec_id", "v")
    sizes = asked.agg(F.sum(F.size("v") * 8).alias("bytes")).first()["bytes"] or 0
    blocks = max(1, -(-int(sizes) // QUERY_BLOCK_BYTES))
    found = None
    for b in range(blocks):
        rows = asked.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == b).collect()  # about QUERY_BLOCK_BYTES
        part = vectors.select("vec_id", "v").mapInPandas(_best_of_batch([r["vec_id"] for r in rows], [r["v"] for r in rows], k), "src long, dst long, sim double")
        found = part if found is None else found.unionByName(part)
    best = Window.partitionBy("src").orderBy(F.desc("sim"), "dst")
    ranked = found.withColumn("sim", F.round("sim", 9)).withColumn("at", F.row_number().over(best)).where(F.col("at") <= k)
    edges = ranked.select("src", "dst", bands(F.col("sim"), [0.3, 0.6, 0.9]).alias("SIMBAND"))
    return Network(nodes, edges, NetworkSpec(("LABEL", "NORMBAND"), ("SIMBAND",), frozenset({"LABEL"})))


def _best_of_batch(ids: list[int], queries: list[list[float]], k: int):
    import numpy as np
    import pandas as pd

    q = np.array(queries, np.float64).reshape(len(ids), -1)
    q = q / np.maximum(np.sqrt((q * q).sum(axis=1, keepdims=True)), 1e-300)

    def run(parts):
        for pdf in parts:
            if not len(pdf) or not len(ids):
                continue
            v = np.array(pdf["v"].tolist(), np.float64)
            sims = q @ (v / np.maximum(np.sqrt((v * v).sum(axis=1, keepdims=True)), 1e-300)).T
            at = pdf["vec_id"].to_numpy()
            sims[np.array(ids)[:, None] == at[None, :]] = -np.inf
            for i, row in enumerate(np.round(sims, 9)):
                order = np.lexsort((at, -row))[:k]
                order = order[np.isfinite(row[order])]
                yield pd.DataFrame({"src": ids[i], "dst": at[order], "sim": row[order]})

    return run


def mirror_undirected(edges: DataFrame) -> DataFrame:
    """Each link in both directions."""
    others = [c for c in edges.columns if c not in ("src", "dst")]
    return edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *others))


NETWORKS = {"trade": trade, "follow": follow, "follow_seeded": follow_seeded, "copurchase": copurchase, "session": session, "reply": reply, "neardup": neardup, "nearest": nearest}
