"""Role patterns as plain SQL over the given tables: joins of the relations' defining queries."""

from __future__ import annotations

from .pattern import RolePattern


def match_sql(pattern: RolePattern, relations: dict[str, str], select: str | None = None, where: str = "") -> str:
    """All matches, one column per role; `select` replaces the select list."""
    seen: dict[str, str] = {}
    with_, body = [], ""
    for name in dict.fromkeys(e.relation for e in pattern.edges):
        with_.append(f"rel_{name} as ({relations[name]})")
    for i, e in enumerate(pattern.edges):
        on = []
        for col, r in (("src", e.a), ("dst", e.b)):
            if r in seen:
                on.append(f"{seen[r]} = t{i}.{col}")
            else:
                seen[r] = f"t{i}.{col}"
        body += f" {'join' if i else 'from'} rel_{e.relation} t{i}" + (f" on {' and '.join(on)}" if i else "")
    cols = ", ".join(f"{seen[r]} as {r}" for r in pattern.roles)
    inner = f"select {cols}{body}"
    return f"with {', '.join(with_)}, matches as ({inner}) select {select or ', '.join(pattern.roles)} from matches {where}"


def spark_sql(pattern: RolePattern, prefix: str = "tn_") -> str:
    """The same joins over views tn_<relation>(src, dst)."""
    return match_sql(pattern, {e.relation: f"select src, dst from {prefix}{e.relation}" for e in pattern.edges})


def acyclic_count_sql(pattern: RolePattern, relations: dict[str, str]) -> str:
    """Number of matches of an acyclic pattern by sums passed from the leaves to the first role."""
    root = pattern.roles[0]
    dist = pattern.distances(root)
    ctes = [f"rel_{n} as materialized ({relations[n]})" for n in dict.fromkeys(e.relation for e in pattern.edges)]
    for role in sorted(pattern.roles, key=lambda r: -dist[r]):
        kids = [k for k in pattern.neighbours(role) if dist[k] > dist[role]]
        parts = []
        for k in kids:
            e = next(x for x in pattern.edges if {x.a, x.b} == {role, k})
            here, far = ("src", "dst") if e.a == role else ("dst", "src")
            below = any(dist[x] > dist[k] for x in pattern.neighbours(k))
            parts.append(f"(select r.{here} as v, sum({'w.w' if below else '1'}) as w from rel_{e.relation} r" + (f" join w_{k} w on w.v = r.{far}" if below else "") + f" group by r.{here})")
        if parts:
            body = " join ".join(f"{x} t{i}" + (f" on t0.v = t{i}.v" if i else "") for i, x in enumerate(parts))
            ctes.append(f"w_{role} as (select t0.v, {' * '.join(f't{i}.w' for i in range(len(parts)))} as w from {body})")
    return f"with {', '.join(ctes)} select cast(coalesce(sum(w), 0) as bigint) as n_matches from w_{root}"


def prefix_sql(pattern: RolePattern, relations: dict[str, str], order: list[str], depth: int, entered: bool) -> str:
    """Number of prefixes of `depth` roles that a fixed-order search keeps, or enters.

    Kept: edges among the bound roles hold, every vertex has a neighbour in each neighbouring role, and every
    unbound role has a common neighbour of its bound neighbours. Entered: one more role bound to a kept prefix.
    """
    end = lambda e, r: "src" if e.a == r else "dst"
    ctes = [f"rel_{n} as materialized ({relations[n]})" for n in dict.fromkeys(e.relation for e in pattern.edges)]
    for r in order:
        ctes.append(f"v_{r} as materialized (" + " intersect ".join(f"select {end(e, r)} as v from rel_{e.relation}" for e in pattern.edges if r in (e.a, e.b)) + ")")
    body, seen = f"from v_{order[0]} {order[0]}", [order[0]]
    for r in order[1:depth]:
        on = [e for e in pattern.edges if r in (e.a, e.b) and ({e.a, e.b} - {r}) & set(seen)]
        for i, e in enumerate(on):
            o = e.b if e.a == r else e.a
            body += f" join rel_{e.relation} e_{r}_{i} on e_{r}_{i}.{end(e, o)} = {o}.v" + (f" and e_{r}_{i}.{end(e, r)} = e_{r}_0.{end(on[0], r)}" if i else "")
        seen.append(r)
        if not (entered and len(seen) == depth):
            body += f" join v_{r} {r} on {r}.v = e_{r}_0.{end(on[0], r)}"
    bound, tests = seen[: depth - 1] if entered else seen, []
    for s in pattern.roles:
        near = [e for e in pattern.edges if s in (e.a, e.b) and ({e.a, e.b} - {s}) & set(bound)]
        if s not in bound and len(near) > 1:
            inner = " join ".join(f"rel_{e.relation} g{i}" + (f" on g{i}.{end(e, s)} = g0.{end(near[0], s)}" if i else "") for i, e in enumerate(near))
            others = [(e, e.b if e.a == s else e.a) for e in near]
            tests.append("exists (select 1 from " + inner + " where " + " and ".join(f"g{i}.{end(e, o)} = {o}.v" for i, (e, o) in enumerate(others)) + ")")
    return f"with {', '.join(ctes)} select count(*) as n {body}" + (f" where {' and '.join(tests)}" if tests else "")
