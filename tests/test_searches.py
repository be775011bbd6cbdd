import pytest

from typednet import measure, queries, workload
from typednet.kernels.local import depth_first, frontier_search, to_csr
from typednet.methods.search import brute, role_network, run, search
from typednet.network import expand
from typednet.operators.prune import preprune, violators
from typednet.operators.stars import initial_candidates, minimal_network
from typednet.plans import bounds as B
from typednet.similarity import toy_patterns
from typednet.sources import catalog

from .conftest import same_rows

ROLES = ("triangle", "local_supply", "diamond")


def small(spark, tiny, name="local_supply"):
    return expand(catalog.load(spark, tiny, "retail", workload.relations_of(name)), workload.pattern(name))


@pytest.mark.parametrize("name", ["star_guard_triangle", "degeneracy_local_supply", "edge_guard_diamond", "bag_guard_diamond", "kernel_shell_diamond", "leapfrog_triangle", "spectral_local_supply", "failset_local_supply", "star_guard_joint_unfolded_geo", "grid_ordered_diamond", "local_degeneracy_local_supply", "layered_unfolded_geo", "chain_chain5", "half_product_shared_part", "preprune_local_supply", "violators_local_supply", "partials_ordered_diamond", "partials_edge_guard_diamond", "partials_edge_guard_local_supply", "pruned_star_guard_diamond", "guards_off_diamond", "sweep_size", "pool_matches", "chain_length_counts", "chain_length_searches", "clique4_suppliers", "count_factored_order_star", "count_factored_coupled", "ops_except_patterns", "edge_sizes_coupled", "count_chain7", "star_counts_diamond", "similarity_toy", "hetesim_customer_brand", "ops_asof_event_order", "ops_rollup_geo", "ops_session_events", "udtf_same_nation", "delta_triangle", "verify_local_supply"])
def test_against_sql(spark, tiny, duck, name):
    same_rows(queries.QUERIES[name](spark, tiny), duck, queries.SQL[name])


def test_methods_agree_with_brute_force_on_the_toy(spark):
    net = catalog.toy(spark)
    for p, _, _ in toy_patterns().values():
        rn = expand(net, p)
        want = sorted(tuple(r[x] for x in p.roles) for r in brute(rn))
        for method in ("ordered", "edge_guard", "star_guard", "bag_guard", "degeneracy", "leapfrog", "kernel_shell", "flat_join", "failset", "spectral"):
            assert sorted(map(tuple, run(rn, method).collect())) == want, method
        for method in ("ordered", "edge_guard", "star_joint", "degeneracy"):
            assert sorted(map(tuple, run(rn, method, executor="local").collect())) == want, method


def test_partials_shrink_with_stronger_guards(spark, tiny):
    import numpy as np

    rn = small(spark, tiny, "diamond")
    g = to_csr(rn)
    order = ["order_1", "part_1", "customer_1", "supplier_1", "nation_1"]
    counts = {}
    for m in ("ordered", "edge_guard", "star_joint"):
        counts[m] = np.zeros(5, np.int64)
        frontier_search(g, order, np.arange(len(g.ids["order_1"])), m, counts[m])
    assert (counts["star_joint"] <= counts["edge_guard"]).all() and (counts["edge_guard"] <= counts["ordered"]).all()
    assert len({c[-1] for c in counts.values()}) == 1


def test_failsets_skip_and_lose_nothing(spark, tiny):
    import numpy as np

    g = to_csr(small(spark, tiny))
    order = ["supplier_1", "order_1", "nation_1", "customer_1"]
    starts = np.arange(len(g.ids["supplier_1"]))
    with_, skips = depth_first(g, order, starts, True, False)
    without, none = depth_first(g, order, starts, False, False)
    key = lambda t: sorted(zip(*(t[r].tolist() for r in order), strict=True))
    assert key(with_) == key(without) and none == 0
    # a triangle a-c-d that never closes, and a leaf b: the search must leave a's other leaves alone
    from typednet.kernels.local import Csr
    from typednet.pattern import RolePattern

    p = RolePattern.from_edges([("ab", "a_1", "b_1"), ("ac", "a_1", "c_1"), ("cd", "c_1", "d_1"), ("ad", "a_1", "d_1")])
    col = lambda *rows: tuple(np.array(x) for x in zip(*rows, strict=True))
    toy = Csr.build(p, {("a_1", "b_1"): col(*((1, i) for i in range(10)), (2, 3)), ("a_1", "c_1"): col((1, 1), (1, 2), (2, 3)), ("c_1", "d_1"): col((1, 5), (2, 5), (3, 6)), ("a_1", "d_1"): col((1, 6), (2, 6), (1, 7), (2, 5))})
    order = ["a_1", "b_1", "c_1", "d_1"]
    got = [depth_first(toy, order, np.arange(len(toy.ids["a_1"])), f, False) for f in (True, False)]
    assert got[0][1] >= 9 and {r: x.tolist() for r, x in got[0][0].items()} == {r: x.tolist() for r, x in got[1][0].items()} and len(got[0][0]["a_1"]) == 1


def test_pruning_is_a_fixpoint_and_keeps_matches(spark, tiny):
    name = "local_supply"
    rn = expand(catalog.load(spark, tiny, "retail_slice", workload.relations_of(name)), workload.pattern(name))
    less, report = preprune(rn)
    assert violators(less).count() == 0 and report.rounds >= 2
    assert {r: less.vertices(r).count() for r in less.pattern.roles} == {"order_1": 58, "customer_1": 38, "supplier_1": 10, "nation_1": 10}
    assert sorted(map(tuple, run(rn, "ordered").collect())) == sorted(map(tuple, run(less, "ordered").collect()))


@pytest.mark.parametrize("name", ROLES)
def test_bounds_hold(spark, tiny, name):
    rn = small(spark, tiny, name)
    n = run(rn, "flat_join").count()
    edge, star, joint = B.edge_bound(rn), B.star_bound(rn), B.joint_bound(rn)
    assert n <= joint.value * (1 + 1e-9) and joint.log10 <= min(edge.log10, star.log10) + 1e-9
    milp, every = B.star_program(rn, "milp"), B.star_program(rn, "enumerate")
    assert abs(milp.log10 - star.log10) < 1e-9 and abs(every.log10 - star.log10) < 1e-9 and len(milp.centres) == len(every.centres)


def test_inequality_of_one_step(spark, tiny):
    left, right = B.finner_gap(small(spark, tiny, "triangle"), "order_1", {"part_1": 0.5, "supplier_1": 0.5})
    assert left <= right * (1 + 1e-9)


def test_clique_counts_are_factorials_of_cliques(spark, tiny):
    net = catalog.load(spark, tiny, "retail", {"order_supp"})
    cn, p = catalog.clique_network(catalog.shared_order_suppliers(net, 24), 3)
    assert run(expand(cn, p), "edge_guard").count() == 720


def test_forms_and_limits(spark, tiny):
    net = catalog.load(spark, tiny, "retail", workload.relations_of("local_supply"))
    p = workload.pattern("local_supply")
    n = search(net, p, method="ordered", prune=False, emit="count").first()[0]
    assert n == 194 and search(net, p, method="ordered", prune=False, limit=5).count() == 5
    assert search(net, p, method="ordered", prune=False, emit="exists").first()[0] is True
    assert search(net, p, method="ordered", prune=False, emit="long").count() == 4 * n
    assert search(net, p, method="edge_guard", prune=False, counters=True).count() == 4


def test_empty_relation_gives_no_match_and_bound_zero(spark, tiny):
    net = catalog.load(spark, tiny, "retail", workload.relations_of("triangle")).where("order", "vid < 0")
    rn = expand(net, workload.pattern("triangle"))
    assert run(rn, "star_guard").count() == 0 and B.edge_bound(rn).value == 0.0


def test_star_lists_hold_complete_stars_only(spark, tiny):
    p = workload.pattern("triangle")
    net = catalog.load(spark, tiny, "retail", workload.relations_of("triangle"))
    some = {r: net.relations[r].where("src % 3 <> 0 or dst % 2 = 0") for r in list(net.relations)[:1]}
    rn = expand(type(net)(net.schema, net.relations | some), p)
    lists = {pair: {tuple(r) for r in df.collect()} for pair, df in rn.lists.items()}
    full = {c: set.intersection(*({e[pair.index(c)] for e in edges} for pair, edges in lists.items() if c in pair)) for c in p.roles}
    assert any(e[i] not in full[c] for pair, edges in lists.items() for i, c in enumerate(pair) for e in edges)  # something to cut
    for centres in (set(p.roles), set(p.roles[:1])):
        cut = minimal_network(rn, centres)
        for pair, edges in lists.items():
            want = {e for e in edges if all(e[i] in full[c] for i, c in enumerate(pair) if c in centres)}
            rows = [tuple(r) for r in cut.lists[pair].collect()]
            assert len(rows) == len(want) and set(rows) == want
    first = p.roles[0]
    near = [{e[pair.index(first)] for e in edges if e[1 - pair.index(first)] in full[pair[1 - pair.index(first)]]} for pair, edges in lists.items() if first in pair]
    assert {r[0] for r in initial_candidates(rn, first, set(p.roles)).collect()} == set.intersection(full[first], *near)


def test_hub_blocks_cover_the_lists(spark, tiny):
    rn = small(spark, tiny)
    blocks = rn.adjacency_blocks("nation_1", "customer_1", 4)
    assert blocks.selectExpr("max(size(nbrs))").first()[0] <= 4
    assert blocks.selectExpr("sum(size(nbrs))").first()[0] == rn.between("customer_1", "nation_1").count()


def test_core_order_is_the_same_for_small_and_large_networks(spark):
    import random
    from types import SimpleNamespace

    from typednet.plans.order import core_order

    rnd = random.Random(5)
    clique = [(f"v{i}", f"v{j}") for i in range(8) for j in range(8)]  # core 8
    loose = [(f"u{i}", f"v{rnd.randrange(6)}") for i in range(12) for _ in range(3)]
    tail = [("t1", "t2"), ("t3", "t2"), ("alone", "end")]
    ab = spark.createDataFrame(sorted({*clique, *loose, *tail}), "a string, b string")
    rn = SimpleNamespace(lists={("a", "b"): ab})
    rows = [sorted(map(tuple, core_order(rn, small=k).select("role", "vid", "core", "rank").collect())) for k in (10**6, 0)]
    assert rows[0] == rows[1] and {r[2] for r in rows[0]} >= {1, 3, 8}
    empty = SimpleNamespace(lists={("a", "b"): ab.limit(0)})
    assert core_order(empty, small=-1).count() == 0


@pytest.mark.parametrize("name", ("diamond", "unfolded_geo"))
def test_joint_reduction_against_the_plain_rule(spark, tiny, name):
    """Vectorised candidates against sets, prefix by prefix."""
    import numpy as np

    from typednet.kernels.local import joint_reduce

    g = to_csr(small(spark, tiny, name))
    p, order = g.pattern, workload.ORDERS[name]
    found = frontier_search(g, order, np.arange(min(60, len(g.ids[order[0]]))), "joined")
    rng = np.random.default_rng(1)
    for depth in (1, 2, 3):
        some = {r: rng.integers(0, len(g.ids[r]), 80) for r in order[:depth]} if not len(found[order[0]]) else {r: found[r][:80] for r in order[:depth]}
        kept = joint_reduce(g, {r: x.copy() for r, x in some.items()})
        want = []
        nbr = lambda a, b, v: set((g.lists[(a, b)][1][g.lists[(a, b)][0][v] : g.lists[(a, b)][0][v + 1]] & 0xFFFFFFFF).tolist())
        for i in range(len(some[order[0]])):
            cand = {r: {int(some[r][i])} if r in some else set(range(len(g.ids[r]))) for r in p.roles}
            before = None
            while before != cand:
                before = {r: set(c) for r, c in cand.items()}
                for a in p.roles:
                    for b in p.neighbours(a):
                        if a not in some:
                            cand[a] = {v for v in cand[a] if nbr(a, b, v) & cand[b]}
            if all(cand.values()):
                want.append(tuple(int(some[r][i]) for r in some))
        assert list(zip(*(kept[r].tolist() for r in some), strict=True)) == want


def test_timed_runs_give_matches_wall_and_cpu_seconds(spark, tiny):
    rn = measure.cached(role_network(catalog.load(spark, tiny), workload.pattern("triangle")))
    want = run(rn, "flat_join").count()
    for method in ("edge_guard", "flat_join"):
        got = measure.timed(rn, method, repeats=2)
        assert (got["status"], got["runs"], got["matches"]) == ("ok", 2, want)
        assert got["min_s"] <= got["mean_s"] <= got["max_s"] and got["mean_cpu_s"] > 0
