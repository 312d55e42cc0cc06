"""Two layouts of a network and what they cost: one wide table, or source side, edge list and target side."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tierules.model import Network


@dataclass(frozen=True)
class Split:
    source_side: DataFrame  # node_id, attributes, out_degree, start
    edge_list: DataFrame  # at, src, dst, attributes; a source's edges are start .. start + out_degree - 1
    target_side: DataFrame  # node_id, attributes


def wide(net: Network) -> DataFrame:
    """Each edge with the attributes of both ends: E x (2n + m) cells."""
    nodes = net.nodes.select("node_id", *net.spec.node_attrs)
    left = nodes.withColumnsRenamed({"node_id": "src", **{a: f"l_{a}" for a in net.spec.node_attrs}})
    right = nodes.withColumnsRenamed({"node_id": "dst", **{a: f"r_{a}" for a in net.spec.node_attrs}})
    edges = net.edges.select("src", "dst", *[F.col(a).alias(f"w_{a}") for a in net.spec.edge_attrs])
    return edges.join(left, "src").join(right, "dst").select(*[f"l_{a}" for a in net.spec.node_attrs], *[f"w_{a}" for a in net.spec.edge_attrs], *[f"r_{a}" for a in net.spec.node_attrs])


def with_degree(net: Network) -> DataFrame:
    out = net.edges.groupBy(F.col("src").alias("node_id")).agg(F.count("*").alias("out_degree"))
    into = net.edges.groupBy(F.col("dst").alias("node_id")).agg(F.count("*").alias("in_degree"))
    return net.nodes.join(out, "node_id", "left").join(into, "node_id", "left").na.fill(0, ["out_degree", "in_degree"])


def split(net: Network, blocks: int = 64) -> Split:
    """Sides hold only nodes with edges. Starts are prefix sums of degrees in order of node_id, in two steps: sums of
    `blocks` ranges of ids first, then inside a range, so no window spans the whole table."""
    attrs = net.spec.node_attrs
    degree = net.edges.groupBy(F.col("src").alias("node_id")).agg(F.count("*").alias("out_degree"))
    cuts = degree.agg(F.percentile_approx("node_id", [i / blocks for i in range(1, blocks)], 10000).alias("cuts")).first()["cuts"] or []
    block = F.lit(0)
    if cuts:
        block = F.size(F.filter(F.array(*[F.lit(c) for c in sorted(set(cuts))]), lambda c: c < F.col("node_id")))
    placed = degree.withColumn("block", block)
    sums = placed.groupBy("block").agg(F.sum("out_degree").alias("n"))
    before = sums.select("block", F.coalesce(F.sum("n").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    inside = Window.partitionBy("block").orderBy("node_id").rowsBetween(Window.unboundedPreceding, -1)
    starts = placed.join(F.broadcast(before), "block").withColumn("start", F.col("before") + F.coalesce(F.sum("out_degree").over(inside), F.lit(0))).select("node_id", "out_degree", "start")
    source_side = net.nodes.select("node_id", *attrs).join(starts, "node_id")
    order = Window.partitionBy("src").orderBy("dst", *net.spec.edge_attrs)
    edge_list = net.edges.select("src", "dst", *net.spec.edge_attrs).withColumn("nth", F.row_number().over(order) - 1).join(starts.select(F.col("node_id").alias("src"), "start"), "src").withColumn("at", F.col("start") + F.col("nth")).drop("nth", "start")
    target_side = net.nodes.select("node_id", *attrs).join(net.edges.select(F.col("dst").alias("node_id")).distinct(), "node_id", "left_semi")
    return Split(source_side, edge_list, target_side)


def cells(net: Network) -> DataFrame:
    """Cells of the wide layout and of the compact one (its bound over all nodes, and without isolated ones)."""
    n, m = len(net.spec.node_attrs), len(net.spec.edge_attrs)
    edges = net.edges.agg(F.count("*").alias("e"), F.count_distinct("src").alias("vs"), F.count_distinct("dst").alias("vt"))
    both = edges.join(net.nodes.agg(F.count("*").alias("v")))
    out = both.select((F.col("e") * (2 * n + m)).alias("wide"), (F.col("v") * (n + 2) + F.col("e") * (m + 1) + F.col("v") * n).alias("compact_bound"), (F.col("vs") * (n + 2) + F.col("e") * (m + 1) + F.col("vt") * n).alias("compact_actual"))
    return out.withColumn("ratio", F.try_divide("compact_actual", "wide"))


def edges_of(parts: Split, sources: DataFrame) -> DataFrame:
    """The edge list rows of some sources, by their offsets."""
    spans = parts.source_side.join(sources.select("node_id").distinct(), "node_id", "left_semi").where(F.col("out_degree") > 0)
    at = spans.select(F.explode(F.sequence(F.col("start"), F.col("start") + F.col("out_degree") - 1)).alias("at"))
    return parts.edge_list.join(at, "at", "left_semi")


def targets_of(parts: Split, sources: DataFrame) -> DataFrame:
    """(src, node_id, attributes): the target side's rows at the ends of some sources' edges."""
    ends = edges_of(parts, sources).select("src", F.col("dst").alias("node_id"))
    return ends.join(parts.target_side, "node_id")
