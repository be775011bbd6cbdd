"""Leapfrog in cells: prefixes leap together."""

import numpy as np
import pytest

from typednet import workload
from typednet.kernels import local
from typednet.network import expand
from typednet.plans import order as plans
from typednet.sources import catalog


def net_of(spark, tiny, name):
    return expand(catalog.load(spark, tiny, workload.PATTERNS[name][0], workload.relations_of(name)), workload.pattern(name))


def table(found, order):
    return sorted(zip(*(found[r].tolist() for r in order), strict=True))


@pytest.mark.parametrize("name", ["local_supply", "diamond"])
def test_all_prefixes_leap_at_once(spark, tiny, monkeypatch, name):
    """Each start vertex was searched by itself, one Python step for each leap."""
    g = local.to_csr(net_of(spark, tiny, name))
    order = plans.connected_order(workload.pattern(name), workload.ORDERS.get(name))
    starts = np.arange(len(g.ids[order[0]]))
    calls, seek = [], np.searchsorted
    monkeypatch.setattr(local.np, "searchsorted", lambda *a, **k: calls.append(1) or seek(*a, **k))
    found = local.search_csr(g, "leapfrog", order, starts)
    assert len(calls) < len(starts) / 4
    assert table(found, order) == table(local.depth_first(g, order, starts, False, True)[0], order)
    monkeypatch.setattr(local, "LEAP_EDGES", 50)
    assert table(local.search_csr(g, "leapfrog", order, starts), order) == table(found, order)
    assert not len(local.search_csr(g, "leapfrog", order, starts[:0])[order[-1]])
