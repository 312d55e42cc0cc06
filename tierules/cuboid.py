"""The base cuboid: distinct (source profile, edge profile, target profile) with their number of edges.

All counting reads it instead of the edges. It has at most min(edges, product of the domains) rows, so it stops
growing while the network grows.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from tierules.encode import Encoding, Fields, domains, pack
from tierules.model import Network
from tierules.plans.store import materialize


@dataclass(frozen=True)
class Cuboid:
    """rows(lcode, wcode, rcode, lnn, wnn, rnn, mm, cnt): nn are the attributes not null, mm the homophily attributes
    that are equal on both ends."""

    rows: DataFrame
    codes: Encoding
    net: Network
    n_edges: int
    n_rows: int

    @property
    def spec(self):
        return self.net.spec


def attach_endpoints(net: Network, codes: Fields) -> DataFrame:
    """(lcode, rcode, edge attributes) of every edge; edges with an unknown end drop out.

    Spark broadcasts the node profiles where they are small and shuffles both sides by node where they are not.
    """
    profiles = pack(net.nodes, codes, "code").select("node_id", "code")
    edges = net.edges.select("src", "dst", *net.spec.edge_attrs)
    with_source = edges.join(profiles.select(F.col("node_id").alias("src"), F.col("code").alias("lcode")), "src")
    return with_source.join(profiles.select(F.col("node_id").alias("dst"), F.col("code").alias("rcode")), "dst").select("lcode", "rcode", *net.spec.edge_attrs)


def match_mask(codes: Encoding, homophily_mask: int, l: Column, r: Column) -> Column:
    out = F.lit(0)
    for i in range(len(codes.node.attrs)):
        if homophily_mask >> i & 1:
            bits = F.lit(codes.node.field_bits(i)).cast("long")
            out = out + F.when((l.bitwiseAND(bits) == r.bitwiseAND(bits)) & (l.bitwiseAND(bits) != 0), 1 << i).otherwise(0)
    return out.cast("int")


def base(net: Network) -> Cuboid:
    """One pass over the edges; domains of edge attributes come from the counted profiles."""
    node = Fields.of(net.spec.node_attrs, domains(net.nodes, net.spec.node_attrs))
    seen = Observation()
    counted = attach_endpoints(net, node).groupBy("lcode", "rcode", *net.spec.edge_attrs).agg(F.count("*").alias("cnt")).observe(seen, F.sum("cnt").alias("n"), F.count("*").alias("rows"))
    counted = materialize(counted, "profiles")
    codes = Encoding(node, Fields.of(net.spec.edge_attrs, domains(counted, net.spec.edge_attrs)))
    rows = pack(counted, codes.edge, "wcode").select(
        "lcode", "wcode", "rcode",
        codes.node.present(F.col("lcode")).alias("lnn"), codes.edge.present(F.col("wcode")).alias("wnn"), codes.node.present(F.col("rcode")).alias("rnn"),
        match_mask(codes, net.spec.homophily_mask, F.col("lcode"), F.col("rcode")).alias("mm"),
        "cnt",
    )
    return Cuboid(rows, codes, net, int(seen.get.get("n") or 0), int(seen.get.get("rows") or 0))


def partition_counts(df: DataFrame, attr: str) -> DataFrame:
    """Number of rows by value of one attribute."""
    return df.groupBy(F.col(attr).alias("value")).agg(F.count("*").alias("n"))
