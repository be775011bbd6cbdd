"""Counts beyond 64 bits: given whole, and as bigint wherever they fit."""

import os
from decimal import Decimal

from typednet import queries, workload
from typednet.pattern import chain
from typednet.sources.catalog import NETWORKS, schema_of


def test_chains_of_more_matches_than_a_bigint_holds(spark, tiny, tmp_path, monkeypatch):
    """100 parts by 100 suppliers, to and fro: 100 ** 10 matches of 9 edges; it was an overflow error."""
    for f in os.listdir(tiny):
        if f != "lineitem.parquet":
            os.symlink(f"{tiny}/{f}", tmp_path / f)
    spark.range(10_000).selectExpr("id as l_orderkey", "id % 100 as l_partkey", "cast(id / 100 as bigint) as l_suppkey").write.parquet(f"{tmp_path}/lineitem.parquet")
    monkeypatch.setattr(workload, "chain_of", lambda k: chain(schema_of(NETWORKS["retail"]), (["part", "supplier"] * 5)[: k + 1], ["part_supp"] * k))
    got = queries.QUERIES["chain_length_counts"](spark, str(tmp_path))
    assert {tuple(r) for r in got.collect()} == {(k, Decimal(100 ** (k + 1))) for k in range(2, 10)}


def test_chains_that_fit_are_bigint(spark, tiny):
    assert queries.QUERIES["chain_length_counts"](spark, tiny).dtypes == [("edges", "bigint"), ("n_matches", "bigint")]
