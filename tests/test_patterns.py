import pytest

from typednet import workload
from typednet.operators.bags import edge_bags, feasible_bag_sets, is_feasible, star_bags
from typednet.pattern import RolePattern, SchemaPattern, parse_pattern
from typednet.plans.lp import covering
from typednet.plans.order import connected_order, has_levels, peel
from typednet.sources.catalog import NETWORKS, schema_of

SCHEMA = schema_of(NETWORKS["retail"]).with_reverses()


def test_reverses_are_logical_and_complete():
    names = {r.name for r in SCHEMA.relations}
    assert {"order_part", "order_part~"} <= names
    assert SCHEMA.relation("order_part~").src == "part"


def test_unfolding_gives_two_nations():
    p = workload.pattern("unfolded_geo")
    assert [r for r in p.roles if r.startswith("nation")] == ["nation_1", "nation_2"]
    assert p.metrics()["diameter"] == 3


def test_adjacency_by_type_and_by_end_agree():
    a = SchemaPattern(("order_customer", "order_part"), ((0, 1, "order"),)).validate(SCHEMA).to_roles(SCHEMA)
    b = parse_pattern("order_customer[o,c]; order_part[o,p]", SCHEMA).validate(SCHEMA).to_roles(SCHEMA)
    assert a == b


def test_sharing_a_type_is_not_adjacency():
    with pytest.raises(ValueError, match="connected"):
        SchemaPattern(("order_customer", "order_part"), ()).validate(SCHEMA)


def test_bad_patterns_are_rejected():
    with pytest.raises(KeyError):
        SchemaPattern(("nothing",), ()).validate(SCHEMA)
    with pytest.raises(ValueError, match="share"):
        SchemaPattern(("order_customer", "order_part"), ((0, 1, "nation"),)).validate(SCHEMA)
    with pytest.raises(ValueError, match="often"):
        parse_pattern("order_part[o,p]; order_part[o,q]; order_part[o2,p]", SCHEMA).validate(SCHEMA)


def test_orders():
    p = workload.pattern("diamond")
    for rule in ("given", "max_bound_neighbours", "bfs_level", "greedy_size"):
        o = connected_order(p, rule=rule)
        assert all(set(p.neighbours(r)) & set(o[:i]) for i, r in enumerate(o) if i)
    with pytest.raises(ValueError):
        connected_order(p, ["part_1", "nation_1", "order_1", "supplier_1", "customer_1"])
    assert has_levels(workload.pattern("unfolded_geo")) and not has_levels(workload.pattern("triangle"))


def test_bags():
    p = workload.pattern("diamond")
    assert is_feasible(p, star_bags(p)) and is_feasible(p, edge_bags(p))
    assert not is_feasible(p, [("order_1", "part_1")])
    assert all(is_feasible(p, b) for b in feasible_bag_sets(p, 3, 2))


def test_covering_program():
    # a triangle is covered by half of each edge
    sol = covering([1, 1, 1], [[1, 0, 1], [1, 1, 0], [0, 1, 1]])
    assert abs(sol.value - 1.5) < 1e-9 and all(abs(x - 0.5) < 1e-9 for x in sol.x)
    assert covering([0, 1], [[1, 1]]).value == 0


def test_more_items_never_raise_the_optimum():
    import numpy as np

    rng = np.random.default_rng(3)
    for _ in range(30):
        a = np.vstack([np.eye(4), rng.integers(0, 2, (6, 4))]).T
        c = rng.uniform(0, 5, 10)
        assert covering(c, a).value <= covering(c[:6], a[:, :6]).value + 1e-9


def test_peeling_orders():
    import numpy as np

    rng = np.random.default_rng(5)
    for _ in range(20):
        n = 30
        e = np.unique(rng.integers(0, n, (80, 2)), axis=0)
        e = np.unique(np.sort(e[e[:, 0] != e[:, 1]], axis=1), axis=0)
        core, rank = peel(n, e[:, 0], e[:, 1])
        forward = np.bincount(np.where(rank[e[:, 0]] < rank[e[:, 1]], e[:, 0], e[:, 1]), minlength=n)
        assert sorted(rank) == list(range(n)) and (forward <= core.max()).all()


def test_generated_pools():
    pool = workload.random_patterns(SCHEMA, 10, 5, 7)
    assert len(pool) == 10 and all(p.connected() and len(p.roles) == 5 for p in pool)
    assert workload.random_patterns(SCHEMA, 10, 5, 7) == pool
    assert sum(map(len, workload.group_by(pool, "diameter").values())) == 10


def test_extended_patterns_repeat_relations():
    p = RolePattern.from_edges([("order_part", "order_1", "part_1"), ("order_part", "order_2", "part_1"), ("order_part", "order_3", "part_1")])
    assert len(p.roles) == 4 and p.acyclic()
