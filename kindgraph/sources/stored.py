"""Graphs and their partitions as tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..graph import EDGES, NODES, Graph


def write(g: Graph, path: str, membership: DataFrame | None = None, mode: str = "errorifexists") -> None:
    """Nodes, edges and, if given, the partition as Parquet under path."""
    g.nodes.write.mode(mode).parquet(f"{path}/nodes")
    g.edges.write.mode(mode).parquet(f"{path}/edges")
    if membership is not None:
        membership.select("node_id", "coll").write.mode(mode).parquet(f"{path}/membership")


def bucketed(g: Graph, name: str, buckets: int, membership: DataFrame | None = None) -> None:
    """The same as tables name_nodes, name_edges, name_membership, bucketed by node and by edge source, so that lifting and masking join without a shuffle of the larger side."""
    g.nodes.write.bucketBy(buckets, "node_id").sortBy("node_id").saveAsTable(f"{name}_nodes")
    g.edges.write.bucketBy(buckets, "src").sortBy("src").saveAsTable(f"{name}_edges")
    if membership is not None:
        membership.select("node_id", "coll").write.bucketBy(buckets, "node_id").sortBy("node_id").saveAsTable(f"{name}_membership")


def read(spark: SparkSession, path: str, links: str = "scoped") -> Graph:
    return Graph(spark.read.schema(NODES).parquet(f"{path}/nodes"), spark.read.schema(EDGES).parquet(f"{path}/edges"), links)


def read_membership(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("node_id string, coll string").parquet(f"{path}/membership")
