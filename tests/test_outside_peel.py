"""Peels of networks whose edges do not fit one task's memory: they lie in files, and nothing of the result changes."""

import random
from types import SimpleNamespace

import numpy as np
import pytest

from typednet.plans import order


def network(spark, shift=0, seed=3):
    rnd = random.Random(seed)
    ab = {(rnd.randrange(90) - shift, rnd.randrange(20) if rnd.random() < 0.7 else 10 ** rnd.randrange(18)) for _ in range(900)}
    bc = {(b, b % 7) for _, b in ab}
    return SimpleNamespace(lists={("a", "b"): spark.createDataFrame(sorted(ab), "a long, b long").repartition(3), ("b", "c"): spark.createDataFrame(sorted(bc), "b long, c int")})


def rows(df):
    return sorted(map(tuple, df.select("role", "vid", "core", "rank").collect()))


@pytest.mark.parametrize("shift", (0, 45))
def test_a_network_of_many_edges_is_not_peeled_by_rounds(spark, monkeypatch, shift):
    """One beyond SMALL_WHOLE was: one job after another over all edges."""
    rn = network(spark, shift)
    want = rows(order.core_order(rn, vertices=0))
    monkeypatch.setattr(order, "SMALL_WHOLE", 1)
    monkeypatch.setattr(order, "CHUNK_EDGES", 50)
    monkeypatch.setattr(order, "PACK_EDGES", 64)
    calls = []
    monkeypatch.setattr(order, "edges_of", lambda rn, real=order.edges_of: calls.append(1) or real(rn))
    assert rows(order.core_order(rn)) == want and len(want) > 100 and len({r[2] for r in want}) > 3
    rounds = []
    monkeypatch.setattr(order, "_peel_packed", lambda *_: rounds.append(1))
    order.core_order(rn)
    assert rounds == [1]


def test_empty_lists_have_no_vertices(spark):
    rn = SimpleNamespace(lists={("a", "b"): spark.createDataFrame([], "a long, b long")})
    assert order.core_order(rn).count() == 0


def test_numbers_in_the_order_of_their_texts():
    rnd = random.Random(1)
    ids = np.unique(np.array([rnd.choice((1, -1)) * rnd.randrange(10 ** rnd.randrange(1, 19)) for _ in range(3000)] + [0, 1, 10, 100, -1, -10, 2**63 - 1, -(2**63)], np.int64))
    assert ids[order.text_order(ids)].astype(str).tolist() == sorted(ids.astype(str).tolist())


def test_lists_in_chunks_give_the_same_peel(monkeypatch):
    rng = np.random.default_rng(2)
    u, v = rng.integers(0, 300, 4000), rng.integers(300, 700, 4000)
    key = np.unique(u * 1000 + v)
    u, v = key // 1000, key % 1000
    n = 700
    want = order.peel(n, u, v)
    monkeypatch.setattr(order, "CHUNK_EDGES", 7)
    got = order.peel(n, u, v)
    assert all((x == y).all() for x, y in zip(got, want, strict=True)) and want[0].max() > 5
