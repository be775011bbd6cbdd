"""Counts by parts that meet, against the enumerated matches, and queries in their counted forms against SQL."""

import pytest
from pyspark.sql import functions as F

from typednet import queries, workload
from typednet.methods.search import run
from typednet.network import expand
from typednet.operators.meet import meet_counts, parts_at, twin_counts
from typednet.sources import catalog

from .conftest import same_rows


def net_of(spark, tiny, name):
    return expand(catalog.load(spark, tiny, workload.PATTERNS[name][0], workload.relations_of(name)), workload.pattern(name))


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize(("name", "middle", "keep"), [("brand_square", ["supplier_1", "brand_1"], ["supplier_1"]), ("twin_triangle", ["part_1", "supplier_1"], []), ("twin_triangle", ["part_1", "supplier_1"], ["part_1", "order_2"])])
def test_meet_counts_equal_enumerated_ones(spark, tiny, name, middle, keep):
    rn = net_of(spark, tiny, name)
    found = run(rn, "joined")
    want = found.groupBy(*keep).agg(F.count("*").alias("n")) if keep else found.agg(F.count("*").alias("n"))
    assert rows(meet_counts(rn, middle, keep, "edge_guard").select(*keep, "n")) == rows(want.select(*keep, "n"))
    assert len(parts_at(rn.pattern, middle)) == 2


@pytest.mark.parametrize("method", ("ordered", "kernel_shell", "star_guard"))
def test_twin_counts_equal_enumerated_ones(spark, tiny, method):
    rn = net_of(spark, tiny, "coupled")
    want = run(rn, "joined", workload.ORDERS["coupled"]).groupBy("customer_1", "customer_2").count()
    assert rows(twin_counts(rn, ["part_1", "supplier_1"], ("customer_1", "customer_2"), method)) == rows(want)


def test_users_of_one_day_are_not_paired(spark, tmp_path):
    """20,000 users share all days and types: 400M pairs, or 4 rows of counts."""
    spark.range(80_000).select((F.col("id") % 20_000).alias("user_id"), F.concat(F.lit("e"), (F.col("id") / 20_000).cast("int") % 2).alias("event_type"), F.timestamp_seconds((F.col("id") / 40_000).cast("int") * 86_400).alias("ts")).write.parquet(f"{tmp_path}/events.parquet")
    got = queries.QUERIES["count_user_square"](spark, str(tmp_path))
    assert {r["n"] for r in got.collect()} == {80_000}
    assert 80_000 <= max(_rows_of_operators(got)) <= 400_000


def _rows_of_operators(df):
    """numOutputRows of all operators of a plan that ran."""
    plan = df._jdf.queryExecution().executedPlan()
    plan = plan.finalPhysicalPlan() if "AdaptiveSparkPlan" in plan.getClass().getName() else plan
    todo, out = [plan], [0]
    while todo:
        p = todo.pop()
        if p.getClass().getName().endswith("QueryStageExec"):
            todo.append(p.plan())
        kids = p.children()
        todo += [kids.apply(i) for i in range(kids.size())]
        m = p.metrics().get("numOutputRows")
        if m.isDefined():
            out.append(m.get().value())
    return out


@pytest.mark.parametrize("name", ("doc_square_rows", "sweep_density", "pool_retail", "schema_activity", "similarity_toy"))
def test_counted_forms_against_sql(spark, tiny, duck, name):
    same_rows(queries.QUERIES[name](spark, tiny), duck, queries.SQL[name])


@pytest.mark.parametrize("name", ("pool_retail", "schema_activity", "similarity_toy"))
def test_tables_are_read(spark, tiny, name):
    assert "parquet" in queries.QUERIES[name](spark, tiny)._jdf.queryExecution().executedPlan().toString().lower()
