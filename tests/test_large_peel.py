"""Large networks: no copy of the network is kept per round of a peel."""

import pytest

from typednet import workload
from typednet.methods import search
from typednet.network import expand
from typednet.plans import order as plans
from typednet.sources import catalog


def net_of(spark, tiny, name):
    return expand(catalog.load(spark, tiny, workload.PATTERNS[name][0], workload.relations_of(name)), workload.pattern(name))


@pytest.mark.parametrize("adaptive", [True, False])
def test_a_network_too_large_for_one_peel_is_peeled_in_cells(spark, tiny, monkeypatch, adaptive):
    """It was peeled by rounds over DataFrames, each of which kept a copy of all edges that were left."""
    rn = net_of(spark, tiny, "local_supply")
    want = sorted(map(tuple, search.run(rn, "joined").collect()))
    monkeypatch.setattr(plans, "SMALL_WHOLE", 100)
    monkeypatch.setattr(search, "core_order", lambda *_: pytest.fail("rounds over DataFrames"))
    assert sorted(map(tuple, search.run(rn, "degeneracy", adaptive=adaptive).collect())) == want
