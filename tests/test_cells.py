"""Searches in cells: edges are packed and pass in slices, with the rows of the level-wise searches."""

import pyarrow as pa
import pytest

from typednet import workload
from typednet.kernels import local
from typednet.methods.search import run
from typednet.network import expand
from typednet.operators.prune import _counts
from typednet.sources import catalog


def net_of(spark, tiny, name, distinct=True):
    return expand(catalog.load(spark, tiny, workload.PATTERNS[name][0], workload.relations_of(name), distinct), workload.pattern(name))


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize(("name", "method"), [("triangle", "edge_guard"), ("diamond", "ordered"), ("chain5", "ordered"), ("shared_part", "degeneracy")])
def test_cells_with_many_slices_give_all_rows_once(spark, tiny, name, method):
    found = local.grid_search(net_of(spark, tiny, name, distinct=False), method, workload.ORDERS.get(name), held=1000, slice_edges=200)
    assert rows(found.select(*workload.pattern(name).roles)) == rows(run(net_of(spark, tiny, name), "joined"))


def test_no_cell_holds_more_than_it_may():
    size, roles = {("o", "p"): 36_000_000, ("p", "s"): 36_000_000, ("o", "s"): 36_000_000}, ["o", "p", "s"]
    p = local.shares(size, roles, "o", 6)
    assert p["o"] == 1 and size[("p", "s")] / (p["p"] * p["s"]) <= local.HELD_EDGES
    assert sum(n * (p[next(r for r in roles if r not in pair)]) for pair, n in size.items()) < 400_000_000


def test_an_edge_takes_few_bytes(spark):
    """Edges went to their cells as two strings each."""
    n, held = 200_000, []
    ids, far = pa.array(range(n)), pa.array([i * 7919 % 60_000 for i in range(n)])
    pack = local._packer(0, ("o", "s"), {"o": 1, "s": 1}, "o", 1)
    for batch in pack([pa.RecordBatch.from_arrays([ids, far, ids, far], names=list("abcd"))]):
        held += batch.column(3).to_pylist()
    assert sum(map(len, held)) < 4 * n
    a, b = local._unpack(held)
    assert sorted(zip(a.tolist(), b.tolist(), strict=True)) == sorted(zip(ids.to_pylist(), far.to_pylist(), strict=True))


@pytest.mark.parametrize("method", ("failset", "leapfrog", "edge_guard", "degeneracy"))
def test_networks_above_the_limit_are_searched_in_cells(spark, tiny, method):
    rn = net_of(spark, tiny, "local_supply")
    order = workload.ORDERS["local_supply"]
    assert rows(local.local_search(rn, method, order, max_edges=100).select(*rn.pattern.roles)) == rows(run(rn, "joined", order))


def test_lists_are_cut_before_many_cells_would_share_them(spark, tiny):
    """All edges of the first role went to every cell of the two roles that a large list off it joins."""
    rn, roles = net_of(spark, tiny, "diamond", distinct=False), workload.pattern("diamond").roles
    size = _counts(rn)
    full = local._copied(size, local.shares(size, list(roles), "order_1", 4, 1000))
    cut, small = local._reduced(rn, size, "order_1", 4, 1000, 200)
    assert full > 2 * sum(size.values()) > 3 * local._copied(small, local.shares(small, list(roles), "order_1", 4, 1000))
    found = [dict(zip(roles, r, strict=True)) for r in rows(run(net_of(spark, tiny, "diamond"), "joined").select(*roles))]
    for a, b in rn.lists:
        left = set(rows(cut.lists[(a, b)]))
        assert {(m[a], m[b]) for m in found} <= left <= set(rows(rn.lists[(a, b)]))
    assert rows(local.grid_search(rn, "ordered", workload.ORDERS["diamond"], held=1000).select(*roles)) == sorted(tuple(m.values()) for m in found)


def test_without_a_cycle_left_nothing_is_cut(spark, tiny):
    rn = net_of(spark, tiny, "triangle", distinct=False)
    size = _counts(rn)
    assert local._reduced(rn, size, "order_1", 4, 1000, 200) == (rn, size)
