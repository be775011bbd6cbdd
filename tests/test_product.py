"""Products of counts in blocks, against plain sums and SQL."""

import random
from collections import defaultdict

import pytest
from pyspark.sql import functions as F

from typednet import queries
from typednet.operators import product
from typednet.operators.relational import top_partners
from typednet.similarity import with_score

from .conftest import same_rows


def counts_of(spark, seed=5):
    rnd = random.Random(seed)
    counts = {(rnd.randrange(80) * 1000 if rnd.random() < 0.8 else rnd.randrange(5), rnd.randrange(30)): rnd.randrange(1, 4) for _ in range(900)}
    return counts, spark.createDataFrame([(x, m, n) for (x, m), n in counts.items()], "x long, m long, n long")


@pytest.mark.parametrize("most", (8, 1 << 20))
def test_product_equals_plain_sums(spark, monkeypatch, most):
    monkeypatch.setattr(product, "MEET_ROWS", most)
    monkeypatch.setattr(product, "BLOCK_COUNTS", 100)
    counts, df = counts_of(spark)
    want, at = defaultdict(int), defaultdict(list)
    for (x, m), n in counts.items():
        at[m].append((x, n))
    for group in at.values():
        for x, a in group:
            for y, b in group:
                want[(x, y)] += a * b
    got = [tuple(r) for r in product.self_product(df, df.select("x")).collect()]
    assert sorted(got) == sorted((x, y, want[(x, x)], n, want[(y, y)]) for (x, y), n in want.items())
    # the best of each x, ties and rounding as over all pairs
    score = lambda p: top_partners(with_score(p).withColumn("score", F.round("score", 6)), 3).select("x", "y", "rank", "score")
    few = product.self_product(df, df.select("x"), top=3)
    assert sorted(map(tuple, score(few).collect())) == sorted(map(tuple, score(product.self_product(df, df.select("x"))).collect()))
    assert few.count() < len(got) / 3


@pytest.mark.parametrize("name", ("similarity_topic", "similarity_venue_top"))
def test_similarities_against_sql_without_a_shuffle_of_pairs(spark, tiny, duck, name):
    df = queries.QUERIES[name](spark, tiny)
    same_rows(df, duck, queries.SQL[name])
    assert "SortMergeJoin" not in df._jdf.queryExecution().executedPlan().toString()
