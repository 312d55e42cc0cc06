"""Networks and rules in files and tables: Parquet, ORC, JSON and CSV, and bucketed tables for joins without a shuffle."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tierules.model import Network, NetworkSpec

OPTIONS = {"csv": {"header": "true", "nullValue": "\\N", "ignoreLeadingWhiteSpace": "false", "ignoreTrailingWhiteSpace": "false"}}


def write_network(net: Network, path: str, fmt: str = "parquet") -> None:
    """nodes and edges under path; attributes as they are."""
    for name, df in (("nodes", net.nodes.select("node_id", *net.spec.node_attrs)), ("edges", net.edges.select("src", "dst", *net.spec.edge_attrs))):
        df.write.format(fmt).options(**OPTIONS.get(fmt, {})).save(f"{path}/{name}")


def read_network(spark: SparkSession, path: str, spec: NetworkSpec, fmt: str = "parquet") -> Network:
    """A network written by write_network() or laid out like it; text formats get their schema from spec."""
    nodes = ", ".join(["node_id long", *[f"`{a}` string" for a in spec.node_attrs]])
    edges = ", ".join(["src long", "dst long", *[f"`{a}` string" for a in spec.edge_attrs]])

    def read(name: str, schema: str) -> DataFrame:
        reader = spark.read.format(fmt).options(**OPTIONS.get(fmt, {}))
        return (reader.schema(schema) if fmt in ("csv", "json") else reader).load(f"{path}/{name}")

    return Network(read("nodes", nodes), read("edges", edges), spec)


def save_bucketed(net: Network, name: str, buckets: int) -> Network:
    """The network as tables name_nodes (by node_id) and name_edges (by src): attaching sources needs no shuffle."""
    spark = net.nodes.sparkSession
    net.nodes.write.bucketBy(buckets, "node_id").sortBy("node_id").mode("overwrite").saveAsTable(f"{name}_nodes")
    net.edges.write.bucketBy(buckets, "src").sortBy("src").mode("overwrite").saveAsTable(f"{name}_edges")
    return Network(spark.table(f"{name}_nodes"), spark.table(f"{name}_edges"), net.spec)


def write_rules(rules: DataFrame, path: str, fmt: str = "json", partition_by: str | None = None) -> None:
    writer = rules.write.format(fmt).options(**OPTIONS.get(fmt, {}))
    (writer.partitionBy(partition_by) if partition_by else writer).save(path)
