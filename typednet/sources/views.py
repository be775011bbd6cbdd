"""SQL surface: networks and matches as temporary views."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..network import TypedNetwork


def register_network(net: TypedNetwork, prefix: str = "tn_") -> None:
    """tn_<relation>(src, dst), tn_edges, tn_vertices, tn_schema."""
    spark = next(iter(net.relations.values())).sparkSession
    for n in net.relations:
        net.edges(n).createOrReplaceTempView(f"{prefix}{n}")
    net.edges_long().createOrReplaceTempView(f"{prefix}edges")
    net.vertices_long().createOrReplaceTempView(f"{prefix}vertices")
    net.schema.to_df(spark).createOrReplaceTempView(f"{prefix}schema")


def register_matches(name: str, matches: DataFrame, prefix: str = "tn_") -> None:
    matches.createOrReplaceTempView(f"{prefix}matches_{name}")
