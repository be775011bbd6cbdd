"""Work that was too large at once: now in runs, or in arrays of numbers."""

import random
from types import SimpleNamespace

import numpy as np

from typednet.functions import udf
from typednet.kernels import local
from typednet.plans import order


def test_whole_numbers_are_peeled_as_strings_are(spark, monkeypatch):
    rnd = random.Random(3)
    rows = {(rnd.randrange(60), rnd.randrange(20) if rnd.random() < 0.7 else rnd.randrange(200)) for _ in range(500)}
    ab = spark.createDataFrame(sorted(rows), "a long, b long")
    bc = spark.createDataFrame(sorted({(b, b % 7) for _, b in rows}), "b long, c long")
    rn = SimpleNamespace(lists={("a", "b"): ab, ("b", "c"): bc})
    got = sorted(map(tuple, order.core_order(rn, small=0).collect()))
    text = SimpleNamespace(lists={p: df.select(*(x.cast("string") for x in map(df.__getitem__, df.columns))) for p, df in rn.lists.items()})
    assert got == sorted(map(tuple, order.core_order(text).collect())) and len(got) > 100


def test_table_function_searches_in_runs(monkeypatch):
    most, real = [], local.search_csr

    def spy(g, method, steps, starts):
        got = real(g, method, steps, starts)
        most.append(len(got[steps[0]]))
        return got

    monkeypatch.setattr(local, "search_csr", spy)
    f = udf.SchemaMatches()
    for rel, n in (("c", 3000), ("s", 300)):
        for i in range(n):
            f.eval("c[c_1,n_1]; s[s_1,n_1]", {"relation": rel, "a": str(i), "b": "7"})
    found = {(m["c_1"], m["s_1"]) for (m,) in f.terminate()}
    assert len(found) == 900_000 and sum(most) == 900_000 and max(most) <= udf.RUN_ROWS
