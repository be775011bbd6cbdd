"""The searches and baselines: all give one row of role bindings per match, and the same rows.

executor="levelwise" runs DataFrame steps; executor="local" broadcasts a size-checked role network and
runs an array kernel over partitions of start vertices; executor="grid" deals edges to the cells of a
hypercube and runs the kernel in each.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..network import RoleNetwork, TypedNetwork, checkpointed, expand
from ..operators.extend import ArraySearch, join_step, list_lengths
from ..operators.prune import _counts, preprune
from ..pattern import RolePattern, SchemaPattern
from ..plans.order import connected_order, core_order, has_levels, one_task_edges

METHODS = ("ordered", "joined", "degeneracy", "edge_guard", "bag_guard", "star_guard", "leapfrog", "spectral", "kernel_shell", "failset", "chain", "layered", "flat_join")


def role_network(net: TypedNetwork, pattern: SchemaPattern | RolePattern, prune: bool = False, max_rounds: int | None = None) -> RoleNetwork:
    roles = pattern.validate(net.schema).to_roles(net.schema) if isinstance(pattern, SchemaPattern) else pattern
    if not roles.connected():
        raise ValueError("the pattern is not connected")
    rn = expand(net, roles)
    return preprune(rn, max_rounds)[0] if prune else rn


def joined(rn: RoleNetwork, order: list[str], levels: list | None = None) -> DataFrame:
    """Fixed role order without candidate sets: each new binding is joined to all its bound neighbours."""
    df, bound = None, []
    for role in order:
        df = join_step(df, rn, bound, role)
        bound.append(role)
        if levels is not None:
            levels.append(df.select(*bound))
    return df


def ordered(rn: RoleNetwork, order: list[str], levels: list | None = None) -> DataFrame:
    """Fixed role order with candidate sets: a binding is entered, cuts the sets of later roles, and is left at once if one runs empty.

    Level by level this keeps the prefixes that edge_guard keeps; edge_guard tests candidates before they
    are entered, so the two differ in the prefixes they enter, which is what `levels` gets.
    """
    search = ArraySearch(rn, guards=True)
    for role in order:
        search.bind(role)
        if levels is not None:
            levels.append(search.entered.select(*search.bound))
    return search.prefixes()


def edge_guard(rn: RoleNetwork, order: list[str], guards: bool = True, levels: list | None = None, cap: int | None = None) -> DataFrame:
    """Like ordered, and a candidate must keep a common neighbour in every role still to come."""
    search = ArraySearch(rn, guards, lengths=list_lengths(rn) if cap else None, cap=cap or 0)
    for role in order:
        search.bind(role)
        if levels is not None:
            levels.append(search.prefixes())
    return search.prefixes()


def star_guard(rn: RoleNetwork, order: list[str], cover: str = "all", levels: list | None = None) -> DataFrame:
    """Stars of the chosen centres, never materialised: arrays of surviving centres are carried."""
    from ..plans.bounds import star_program
    from ..operators.stars import complete_centres, minimal_network

    centres = set(rn.pattern.roles) if cover == "all" else star_program(rn, method=cover).centres
    keep = complete_centres(rn, centres)
    search = ArraySearch(minimal_network(rn, centres, keep), guards=True, carried=centres, first=keep.get(order[0]))
    for role in order:
        search.bind(role)
        if levels is not None:
            levels.append(search.prefixes())
    return search.prefixes()


def bag_guard(rn: RoleNetwork, order: list[str], bags: list[tuple[str, ...]] | None = None, levels: list | None = None) -> DataFrame:
    """Materialised bags; a candidate must lie in an instance of every bag that holds its role."""
    from ..operators.bags import bag_instances, check_bags, edge_bags

    bags = [tuple(b) for b in bags or edge_bags(rn.pattern)]  # wide bags can be huge tables: they are asked for by name
    check_bags(rn.pattern, bags)
    held = {b: bag_instances(rn, b) for b in bags}
    df, bound = None, []
    for role in order:
        mine = sorted((b for b in bags if role in b), key=lambda b: -len(set(b) & set(bound)))
        for b in mine:
            known = [r for r in bound if r in b]
            proj = held[b].select(*known, role).distinct()
            if df is None:
                df = proj
            elif role not in df.columns:
                df = df.join(proj, known)
            else:
                df = df.join(proj, [*known, role], "left_semi")
        bound.append(role)
        if levels is not None:
            levels.append(df.select(*bound))
    return df.select(*bound)


def degeneracy(rn: RoleNetwork, adaptive: bool = True) -> DataFrame:
    """A match belongs to its vertex of least rank: one plan per anchor role, all other ranks higher.

    A network too large for one task's peel is searched in cells, each slice's network peeled and ranked by itself.
    """
    size = _counts(rn)
    if sum(size.values()) > one_task_edges(rn):
        from ..kernels.local import grid_search

        return grid_search(rn, "degeneracy", size=size)
    ranks = core_order(rn)
    parts = []
    ranks = checkpointed(ranks.select("role", "vid", "rank"))
    vids = {r: ranks.where(F.col("role") == r).select(F.col("vid"), F.col("rank").alias(f"k_{r}")) for r in rn.pattern.roles}
    top = {r["role"]: r["m"] for r in ranks.groupBy("role").agg(F.max("rank").alias("m")).collect()}  # one row per role
    if len(top) < len(rn.pattern.roles):
        return joined(rn, connected_order(rn.pattern)).limit(0)
    last = min(top.values())  # an anchor above some role's last vertex has no match
    ranked = {}
    for (a, b), df in rn.lists.items():
        with_a = df.join(vids[a], df[a].cast("string") == vids[a]["vid"]).drop("vid")
        ranked[(a, b)] = checkpointed(with_a.join(vids[b], df[b].cast("string") == vids[b]["vid"]).drop("vid"))
    counts = None
    for anchor in rn.pattern.roles:
        between = lambda x, y: ranked[(x, y)] if (x, y) in ranked else ranked[(y, x)]
        order = connected_order(rn.pattern, rule="given")
        order = _from_anchor(rn.pattern, anchor)
        if adaptive:
            if counts is None:
                counts = {r: n for r, n in ((r["role"], r["count"]) for r in ranks.groupBy("role").count().collect())}
            order = _from_anchor(rn.pattern, anchor, counts)
        df, bound = None, []
        for role in order:
            near = [r for r in rn.pattern.neighbours(role) if r in bound]
            if df is None:
                other = rn.pattern.neighbours(role)[0]
                df = between(role, other).select(role, F.col(f"k_{role}").alias("__start")).where(F.col("__start") <= last).distinct()
            else:
                for i, x in enumerate(near):
                    step = between(x, role).select(x, role, f"k_{role}") if not i else between(x, role).select(x, role)
                    df = df.join(step, [x] if not i else [x, role])
                    if not i:
                        df = df.where(F.col(f"k_{role}") > F.col("__start")).drop(f"k_{role}")
            bound.append(role)
        parts.append(df.select(*rn.pattern.roles))
    return reduce(DataFrame.union, parts)


def _from_anchor(pattern: RolePattern, anchor: str, size: dict[str, int] | None = None) -> list[str]:
    out = [anchor]
    while len(out) < len(pattern.roles):
        near = [r for r in pattern.roles if r not in out and set(pattern.neighbours(r)) & set(out)]
        out.append(min(near, key=lambda r: ((size or {}).get(r, 0), pattern.roles.index(r))))
    return out


def leapfrog(rn: RoleNetwork, order: list[str]) -> DataFrame:
    """Join of sorted lists without an index: lists are sorted along the order when the query runs."""
    df, bound = None, []
    for role in order:
        near = [r for r in rn.pattern.neighbours(role) if r in bound]
        if df is None:
            df = rn.vertices(role)
        else:
            lists = []
            for x in near:
                df = df.join(rn.adjacency(x, role, f"l_{x}"), x)
                lists.append(f"l_{x}")
            common = reduce(F.array_intersect, lists[1:], F.col(lists[0]))
            df = df.withColumn(role, F.explode(common)).drop(*lists)
        bound.append(role)
    return df


def kernel_shell(rn: RoleNetwork) -> DataFrame:
    """Match a smallest connected vertex cover first, then attach each remaining role to it."""
    kernel = rn.pattern.connected_vertex_cover()
    order = _from_anchor(rn.pattern.sub(kernel), kernel[0]) if len(kernel) > 1 else kernel
    df = joined(RoleNetwork(rn.pattern.sub(kernel), {p: d for p, d in rn.lists.items() if set(p) <= set(kernel)}), order) if len(kernel) > 1 else rn.vertices(kernel[0])
    for shell in (r for r in rn.pattern.roles if r not in kernel):
        df = join_step(df, rn, df.columns, shell)
    return df


def layered(rn: RoleNetwork) -> DataFrame:
    """Levels of the pattern from its first role, one after another; needs a pattern made of levels."""
    if not has_levels(rn.pattern):
        raise ValueError("the pattern has edges inside a level")
    return joined(rn, connected_order(rn.pattern, rule="bfs_level"))


def chain_search(rn: RoleNetwork) -> DataFrame:
    """Follow a chain edge by edge, without pruning or guards."""
    ends = [r for r in rn.pattern.roles if len(rn.pattern.neighbours(r)) == 1]
    if len(ends) != 2 or not rn.pattern.acyclic() or any(len(rn.pattern.neighbours(r)) > 2 for r in rn.pattern.roles):
        raise ValueError("not a chain")
    dist = rn.pattern.distances(ends[0])
    order = sorted(rn.pattern.roles, key=dist.get)
    df = rn.between(order[0], order[1])
    for a, b in zip(order[1:], order[2:], strict=False):
        df = df.join(rn.between(a, b), a)
    return df


def half_counts(rn: RoleNetwork, x: str, middle: str) -> DataFrame:
    """(x, m, n): path counts of the half of a symmetric chain between x and the middle."""
    dist = rn.pattern.distances(middle)
    side, here = [middle], middle
    while here != x:
        here = next(r for r in rn.pattern.neighbours(here) if dist[r] == dist[here] + 1 and _towards(rn.pattern, r, x, here))
        side.append(here)
    df = rn.between(side[-1], side[-2])
    for a, b in zip(side[-2::-1], side[-3::-1], strict=False):
        df = df.groupBy(x, a).agg(F.sum("__n").alias("__n")) if "__n" in df.columns else df.groupBy(x, a).agg(F.count("*").alias("__n"))
        df = df.join(rn.between(a, b), a).select(x, b, "__n")
    half = df.groupBy(x, middle).agg(F.sum("__n").alias("n") if "__n" in df.columns else F.count("*").alias("n"))
    return half.select(F.col(x).alias("x"), F.col(middle).alias("m"), "n").where("x is not null and m is not null")


def half_pairs(rn: RoleNetwork, ends: tuple[str, str], middle: str, top: int = 0) -> DataFrame:
    """Symmetric chains: path counts of one half, multiplied with themselves at the middle.

    Returns (x, y, n_xx, n_xy, n_yy): matches between the two end vertices, and of each with itself; with `top`,
    only pairs that can be among the best of their x. Ends and middle need whole numbers.
    """
    from ..operators.product import self_product

    x = ends[0]
    return self_product(half_counts(rn, x, middle), rn.between(x, rn.pattern.neighbours(x)[0]).select(x), top)


def half_product(rn: RoleNetwork, ends: tuple[str, str], middle: str) -> DataFrame:
    """(x, y, n): matches between the two end vertices of a symmetric chain."""
    half = half_counts(rn, ends[0], middle)
    if all(t in ("bigint", "int") for c, t in half.dtypes):
        return half_pairs(rn, ends, middle).select("x", "y", F.col("n_xy").alias("n"))
    left, right = half.select("x", "m", F.col("n").alias("n1")), half.select(F.col("x").alias("y"), "m", F.col("n").alias("n2"))
    return left.join(right, "m").groupBy("x", "y").agg(F.sum(F.col("n1") * F.col("n2")).alias("n"))


def _towards(pattern: RolePattern, role: str, goal: str, came: str) -> bool:
    seen, todo = {came}, [role]
    while todo:
        r = todo.pop()
        if r == goal:
            return True
        if r not in seen:
            seen.add(r)
            todo += [x for x in pattern.neighbours(r) if x not in seen]
    return False


def flat_join(rn: RoleNetwork) -> DataFrame:
    """One SQL join of all lists, planned by the optimizer alone."""
    import uuid

    names, sql, seen = [], "", {}
    for i, ((a, b), df) in enumerate(rn.lists.items()):
        view = f"flat_{uuid.uuid4().hex}"
        df.createOrReplaceTempView(view)
        names.append(view)
        on = [f"{seen[r]}.{r} = t{i}.{r}" for r in (a, b) if r in seen]
        sql += f" {'join' if i else 'from'} {view} t{i}" + (f" on {' and '.join(on)}" if i and on else "")
        for r in (a, b):
            seen.setdefault(r, f"t{i}")
    return rn.spark.sql("select " + ", ".join(f"{t}.{r} as {r}" for r, t in seen.items()) + sql)


def brute(rn: RoleNetwork) -> list[dict]:
    """All combinations of vertices, checked afterwards: for toy networks on the driver."""
    from itertools import product

    sets = {r: sorted(x[0] for x in rn.vertices(r).collect()) for r in rn.pattern.roles}
    lists = {p: {tuple(x) for x in df.collect()} for p, df in rn.lists.items()}
    out = []
    for combo in product(*sets.values()):
        row = dict(zip(sets, combo, strict=True))
        if all((row[a], row[b]) in lists[(a, b)] for a, b in lists):
            out.append(row)
    return out


def run(rn: RoleNetwork, method: str, order: list[str] | None = None, levels: list | None = None, executor: str = "levelwise", **options) -> DataFrame:
    """One row per match, columns in the pattern's order of roles."""
    roles = rn.pattern.roles
    if executor in ("local", "grid"):
        from ..kernels.local import grid_search, local_search

        return (local_search if executor == "local" else grid_search)(rn, method, order, **options).select(*roles)
    steps = connected_order(rn.pattern, order, options.pop("rule", "given"), options.pop("sizes", None))
    if method == "ordered":
        out = ordered(rn, steps, levels)
    elif method == "joined":
        out = joined(rn, steps, levels)
    elif method == "edge_guard":
        out = edge_guard(rn, steps, levels=levels, **options)
    elif method == "star_guard":
        out = star_guard(rn, steps, levels=levels, **options)
    elif method == "bag_guard":
        out = bag_guard(rn, steps, levels=levels, **options)
    elif method == "degeneracy":
        out = degeneracy(rn, **options)
    elif method == "leapfrog":
        out = leapfrog(rn, steps)
    elif method == "kernel_shell":
        out = kernel_shell(rn)
    elif method == "layered":
        out = layered(rn)
    elif method == "chain":
        out = chain_search(rn)
    elif method == "flat_join":
        out = flat_join(rn)
    elif method == "spectral":
        from ..baselines.spectral import spectral_filter

        out = joined(spectral_filter(rn, **options), steps, levels)
    elif method == "failset":
        from ..kernels.local import local_search

        out = local_search(rn, "failset", order, **options)
    else:
        raise ValueError(f"unknown method {method}")
    return out.select(*roles)


def search(net: TypedNetwork, pattern: SchemaPattern | RolePattern, *, method: str = "star_guard", order: list[str] | None = None, executor: str = "levelwise", prune: bool = True, emit: str = "rows", counters: bool = False, limit: int | None = None, injective: str = "none", **options) -> DataFrame:
    """Find the matches of a pattern; see `emit` in typednet.operators.emit for the forms of the answer."""
    from ..operators.emit import counter_table, emit_as, injective_rows

    rn = role_network(net, pattern, prune)
    if counters:
        if executor != "levelwise":
            raise ValueError("counters are kept level by level")
        levels: list[DataFrame] = []
        run(rn, method, order, levels, executor, **options)
        return counter_table(method, levels)
    out = run(rn, method, order, None, executor, **options)
    if injective == "per_type":
        out = injective_rows(out, rn.pattern)
    if limit is not None:
        out = out.limit(limit)
    return emit_as(out, rn.pattern, emit)
