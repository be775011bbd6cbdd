"""Array kernels: a role network as compressed adjacency in numpy, searched over runs of start vertices.

The network is broadcast only if its edges stay below MAX_EDGES; beyond, the local executor deals it to
cells as the grid executor does. Every prefix of a run is a row of an integer table; a step expands rows by the shortest
adjacency list and closes the others by binary search.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..network import RoleNetwork, checkpointed
from ..pattern import RolePattern
from ..plans.order import connected_order, peel

MAX_EDGES = 20_000_000
RUN = 4096  # start vertices of one run
RUN_DEGREE = 1 << 17  # edges at the start vertices of one run in a cell, unless one vertex has more
LEAP_EDGES = 1 << 18  # edges at the prefixes that leap together, unless one prefix has more
JOINT_ROWS = 4096  # prefixes whose candidates are reduced together
HELD_EDGES = 1 << 21  # edges of a cell that stay while its slices pass
SLICE_EDGES = 1 << 19  # edges of one slice
PACK_EDGES = 1 << 18  # edges that a task packs together
MAX_COPIES = 2  # edges sent to cells for each edge, from which the lists of the first role are reduced beforehand


def ragged(starts, counts):
    ends = np.cumsum(counts)
    total = int(ends[-1]) if len(ends) else 0
    return np.arange(total) + np.repeat(starts - (ends - counts), counts)


def _place(ids: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where each x stands in the sorted ids, and whether it is there."""
    if not len(ids):
        return np.zeros(len(x), np.int64), np.zeros(len(x), bool)
    at = np.searchsorted(ids, x).astype(np.int32)
    np.minimum(at, len(ids) - 1, out=at)
    return at, ids[at] == x


@dataclass
class Csr:
    """Adjacency between roles; vertices of a role are numbered by their sorted ids."""

    pattern: RolePattern
    ids: dict[str, np.ndarray]
    lists: dict[tuple[str, str], tuple[np.ndarray, np.ndarray]]

    @classmethod
    def build(cls, pattern: RolePattern, pairs: dict[tuple[str, str], tuple[np.ndarray, np.ndarray]], base: Csr | None = None) -> Csr:
        """Arrays of these lists; those of `base` are taken over, with its numbers of vertices."""
        ids = dict(base.ids) if base else {}
        for r in pattern.roles:
            sets = [np.unique(x[p.index(r)]) for p, x in pairs.items() if r in p and r not in ids]
            for i, x in enumerate(sets):
                ids[r] = np.intersect1d(ids[r], x, assume_unique=True) if i else x
        lists = dict(base.lists) if base else {}
        for (a, b), (x, y) in pairs.items():
            u, keep = _place(ids[a], x)
            v, in_b = _place(ids[b], y)
            keep &= in_b
            u, v = u[keep], v[keep]
            for p, q, s, t in ((a, b, u, v), (b, a, v, u)):
                key = s.astype(np.int64)
                key <<= 32
                key |= t
                key.sort()
                key = key[np.diff(key, prepend=-1) != 0]
                lists[(p, q)] = (np.searchsorted(key, np.arange(len(ids[p]) + 1) << 32), key)
        return cls(pattern, ids, lists)

    def degree(self, a, b, rows):
        at, _ = self.lists[(a, b)]
        return at[rows + 1] - at[rows]

    def expand(self, a, b, rows):
        """(index of row, neighbour) of all neighbours."""
        at, key = self.lists[(a, b)]
        n = at[rows + 1] - at[rows]
        return np.repeat(np.arange(len(rows)), n), key[ragged(at[rows], n)] & 0xFFFFFFFF

    def joined(self, a, b, x, y):
        _, key = self.lists[(a, b)]
        if not len(key):
            return np.zeros(len(x), bool)
        want = x.astype(np.int64) << 32 | y
        i = np.minimum(np.searchsorted(key, want), len(key) - 1)
        return key[i] == want


def common_exists(g: Csr, s: str, near: list[str], bound: dict[str, np.ndarray], alive: np.ndarray | None = None) -> np.ndarray:
    """For each row: is there a vertex of s adjacent to the bindings of all `near` roles?"""
    n = len(next(iter(bound.values())))
    first, *rest = sorted(near, key=lambda r: g.degree(r, s, bound[r]).sum() if n else 0)
    ok = np.zeros(n, bool)
    for lo in range(0, n, 1 << 16):
        rows = slice(lo, lo + (1 << 16))
        row, v = g.expand(first, s, bound[first][rows])
        keep = np.ones(len(row), bool) if alive is None else alive[v]
        for r in rest:
            keep[keep] = g.joined(r, s, bound[r][rows][row[keep]], v[keep])
        ok[lo + row[keep]] = True
    return ok


def frontier_search(g: Csr, order: list[str], starts: np.ndarray, method: str, counters: np.ndarray | None = None, rank: dict[str, np.ndarray] | None = None) -> dict[str, np.ndarray]:
    """All matches whose first role binds one of `starts`, a table of vertex numbers."""
    p = g.pattern
    bound = {order[0]: starts}
    if counters is not None:
        counters[0] += len(starts)
    for depth, role in enumerate(order[1:], 1):
        near = [r for r in p.neighbours(role) if r in bound]
        lead, *rest = sorted(near, key=lambda r: g.degree(r, role, bound[r]).sum())
        row, v = g.expand(lead, role, bound[lead])
        keep = np.ones(len(row), bool)
        if rank is not None:
            keep &= rank[role][v] > rank[order[0]][bound[order[0]][row]]
        for r in rest:
            keep[keep] = g.joined(r, role, bound[r][row[keep]], v[keep])
        bound = {r: x[row[keep]] for r, x in bound.items()} | {role: v[keep]}
        if counters is not None and method == "ordered":
            counters[depth] += len(bound[role])  # entered, and left again below if a later role has no candidate
        if method != "joined":
            for s in p.neighbours(role):
                others = [r for r in p.neighbours(s) if r in bound]
                if s not in bound and len(others) > 1:
                    ok = common_exists(g, s, others, bound)
                    bound = {r: x[ok] for r, x in bound.items()}
        if method in ("star_guard", "star_joint"):
            bound = joint_reduce(g, bound)
        if counters is not None and method != "ordered":
            counters[depth] += len(bound[role])
        if not len(bound[role]):
            return {r: np.zeros(0, np.int64) for r in order}
    return bound


def joint_reduce(g: Csr, bound: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    """Drop prefixes whose unbound roles have no arc-consistent candidates: deletions travel between stars."""
    if len(bound) + 2 > len(g.pattern.roles):
        return bound
    n = len(next(iter(bound.values())))
    ok = [_consistent(g, {r: x[lo : lo + JOINT_ROWS] for r, x in bound.items()}) for lo in range(0, n, JOINT_ROWS)]
    keep = np.concatenate(ok) if ok else np.zeros(0, bool)
    return {r: x[keep] for r, x in bound.items()}


def _consistent(g: Csr, bound: dict[str, np.ndarray]) -> np.ndarray:
    """Which prefixes keep candidates. Candidates of a role are sorted keys (prefix, vertex) of all prefixes at once."""
    p, low = g.pattern, 0xFFFFFFFF
    n = len(next(iter(bound.values())))
    free = [r for r in p.roles if r not in bound]
    alive, cand = np.ones(n, bool), {}
    for s in free:
        near = [r for r in p.neighbours(s) if r in bound]
        if near:
            row, v = g.expand(near[0], s, bound[near[0]])
            keep = np.ones(len(row), bool)
            for r in near[1:]:
                keep[keep] = g.joined(r, s, bound[r][row[keep]], v[keep])
            cand[s] = row[keep] << 32 | v[keep]
    changed = True
    while changed:
        changed = False
        for s in free:
            for t in p.neighbours(s):
                if t not in cand:
                    continue
                row, v = g.expand(t, s, cand[t] & low)
                reach = np.unique((cand[t] >> 32)[row] << 32 | v)
                new = np.intersect1d(cand[s], reach, assume_unique=True) if s in cand else reach
                if s not in cand or len(new) < len(cand[s]):
                    cand[s], changed = new, True
        for s, keys in cand.items():
            alive &= np.bincount(keys >> 32, minlength=n) > 0
        for s, keys in cand.items():
            kept = keys[alive[keys >> 32]]
            changed |= len(kept) < len(keys)
            cand[s] = kept
    return alive


def gallop(lists: list[np.ndarray]) -> np.ndarray:
    """Intersection of sorted lists by iterators that leap over each other."""
    at, out = [0] * len(lists), []
    if any(not len(x) for x in lists):
        return np.zeros(0, np.int64)
    goal, agree, k = lists[0][0], 0, 0
    while True:
        x = lists[k]
        at[k] += int(np.searchsorted(x[at[k] :], goal))
        if at[k] >= len(x):
            return np.array(out, np.int64)
        if x[at[k]] == goal:
            agree += 1
            if agree == len(lists):
                out.append(goal)
                at[k] += 1
                if at[k] >= len(x):
                    return np.array(out, np.int64)
                goal, agree = x[at[k]], 1
        else:
            goal, agree = x[at[k]], 1
        k = (k + 1) % len(lists)


def depth_first(g: Csr, order: list[str], starts: np.ndarray, failsets: bool, leap: bool) -> tuple[dict[str, np.ndarray], int]:
    """Backtracking over one start vertex at a time.

    failsets: a role that runs dry names its bound neighbours as culprits; siblings of a role that is no
    culprit are skipped. leap: candidates by leapfrogging sorted lists. Returns matches and skips.
    """
    p, k = g.pattern, len(order)
    near = [[r for r in p.neighbours(order[d]) if r in order[:d]] for d in range(k)]
    out: list[tuple[int, ...]] = []
    skips = 0
    row: dict[str, int] = {}

    def candidates(d):
        lists = []
        for r in near[d]:
            at, key = g.lists[(r, order[d])]
            lists.append(key[at[row[r]] : at[row[r] + 1]] & 0xFFFFFFFF)
        if leap:
            return gallop(lists)
        c, *rest = sorted(lists, key=len)
        for x in rest:
            c = c[_place(x, c)[1]]
        return c

    def go(d) -> frozenset | None:
        """None if a match was found below, else the roles to blame."""
        nonlocal skips
        if d == k:
            out.append(tuple(row[r] for r in order))
            return None
        cand = candidates(d).tolist()
        if not cand:
            return frozenset(near[d])
        blame, found = set(near[d]), False
        for j, v in enumerate(cand):
            row[order[d]] = v
            got = go(d + 1)
            if got is None:
                found = True
            elif failsets and order[d] not in got:
                skips += len(cand) - j - 1
                if found:
                    return None
                return got
            else:
                blame |= got - {order[d]}
        return None if found else frozenset(blame)

    for v in starts.tolist():
        row[order[0]] = v
        go(1)
    table = np.array(out, np.int64).reshape(-1, k)
    return {r: table[:, i] for i, r in enumerate(order)}, skips


def leap_common(g: Csr, s: str, near: list[str], bound: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """(index of row, vertex of s adjacent to the bindings of all `near` roles): the iterators of all rows leap at once.

    In each step every row seeks its goal in one of its lists; what it lands on is its goal in the next one.
    """
    if len(near) == 1:
        return g.expand(near[0], s, bound[near[0]])
    row = np.arange(len(bound[near[0]]))
    goal, agree = np.zeros(len(row), np.int64), np.zeros(len(row), np.int64)
    found, k = [], 0
    while len(row):
        at, key = g.lists[(near[k], s)]
        x = bound[near[k]][row].astype(np.int64)
        pos = np.searchsorted(key, x << 32 | goal)
        live = pos < at[x + 1]
        row, goal, agree, pos = row[live], goal[live], agree[live], pos[live]
        v = key[pos] & 0xFFFFFFFF
        agree = np.where(v == goal, agree + 1, 1)
        hit = agree == len(near)
        found.append((row[hit], v[hit]))
        goal, agree = v + hit, np.where(hit, 0, agree)
        k = (k + 1) % len(near)
    return tuple(np.concatenate(x) for x in zip(*found, strict=True)) if found else (row, goal)


def leap_search(g: Csr, order: list[str], starts: np.ndarray) -> dict[str, np.ndarray]:
    """Leapfrog join, depth first over groups of prefixes with about LEAP_EDGES edges each."""
    p, out = g.pattern, []

    def go(depth, bound):
        if depth == len(order):
            out.append(bound)
            return
        role = order[depth]
        near = sorted((r for r in p.neighbours(role) if r in bound), key=lambda r: g.degree(r, role, bound[r]).sum())
        part = np.cumsum(g.degree(near[0], role, bound[near[0]])) // LEAP_EDGES
        cuts = np.concatenate([[0], np.flatnonzero(part[1:] != part[:-1]) + 1, [len(part)]]).tolist()
        for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
            some = {r: x[lo:hi] for r, x in bound.items()}
            row, v = leap_common(g, role, near, some)
            if len(v):
                go(depth + 1, {r: x[row] for r, x in some.items()} | {role: v})

    go(1, {order[0]: starts})
    return {r: np.concatenate([x[r] for x in out]) if out else np.zeros(0, np.int64) for r in order}


def search_csr(g: Csr, method: str, order: list[str], starts: np.ndarray) -> dict[str, np.ndarray]:
    if method == "leapfrog":
        return leap_search(g, order, starts)
    if method == "failset":
        return depth_first(g, order, starts, True, False)[0]
    return frontier_search(g, order, starts, method)


def degeneracy_csr(g: Csr):
    """Vertex ranks by role, from peeling the whole role network."""
    base, n = {}, 0
    for r in g.pattern.roles:
        base[r] = n
        n += len(g.ids[r])
    u, v = [], []
    for a, b in g.pattern.pairs():
        key = g.lists[(a, b)][1]
        u.append(base[a] + (key >> 32))
        v.append(base[b] + (key & 0xFFFFFFFF))
    core, rank = peel(n, np.concatenate(u), np.concatenate(v))
    return {r: rank[base[r] : base[r] + len(g.ids[r])] for r in g.pattern.roles}, core


def to_csr(rn: RoleNetwork, max_edges: int = MAX_EDGES, size: dict | None = None) -> Csr:
    """Role network to arrays on the driver, for a broadcast whose size is checked before anything is read."""
    from ..operators.prune import _counts

    if sum((size or _counts(rn)).values()) > max_edges:
        raise ValueError("the role network is too large for the local executor: use levelwise or grid")
    pairs = {}
    for (a, b), df in rn.lists.items():
        t = df.select(a, b).toArrow()
        pairs[(a, b)] = tuple(np.asarray(t.column(i).to_pylist(), dtype=None) if t.column(i).type == "string" else t.column(i).to_numpy() for i in (0, 1))
    return Csr.build(rn.pattern, pairs)


def _schema(rn: RoleNetwork) -> tuple[str, list[str]]:
    types = {r: t for df in rn.lists.values() for r, t in df.dtypes}
    return ", ".join(f"`{r}` {types[r]}" for r in rn.pattern.roles), list(rn.pattern.roles)


def local_search(rn: RoleNetwork, method: str, order: list[str] | None = None, max_edges: int = MAX_EDGES) -> DataFrame:
    from ..operators.prune import _counts

    size = _counts(rn)
    if sum(size.values()) > max_edges:  # no task holds the whole network: each holds a cell, slice by slice
        return grid_search(rn, method, order, size=size)
    g = to_csr(rn, max_edges, size)
    spark = rn.spark
    steps = connected_order(rn.pattern, order)
    told = spark.sparkContext.broadcast(g)
    schema, roles = _schema(rn)
    anchors = list(rn.pattern.roles) if method == "degeneracy" else [steps[0]]
    rank = spark.sparkContext.broadcast(degeneracy_csr(g)[0]) if method == "degeneracy" else None
    plans = {a: _order_from(rn.pattern, a) for a in anchors} if method == "degeneracy" else {steps[0]: steps}
    runs = [(i, lo) for i, a in enumerate(anchors) for lo in range(0, len(g.ids[a]), RUN)]
    work = spark.createDataFrame(runs or [(0, 0)], "anchor int, lo long").repartition(max(1, min(len(runs), 4 * spark.sparkContext.defaultParallelism)))

    def run(frames):
        net = told.value
        for f in frames:
            for i, lo in zip(f["anchor"], f["lo"], strict=True):
                a = anchors[i]
                starts = np.arange(lo, min(lo + RUN, len(net.ids[a])))
                got = frontier_search(net, plans[a], starts, "joined", rank=rank.value) if rank is not None else search_csr(net, method, plans[a], starts)
                yield pd.DataFrame({r: net.ids[r][got[r]] for r in roles})

    return work.mapInPandas(run, schema)


def _order_from(pattern: RolePattern, anchor: str) -> list[str]:
    out = [anchor]
    while len(out) < len(pattern.roles):
        out.append(next(r for r in pattern.roles if r not in out and set(pattern.neighbours(r)) & set(out)))
    return out


def shares(size: dict[tuple[str, str], int], roles: list[str], first: str, cells: int, held: int = HELD_EDGES) -> dict[str, int]:
    """Hypercube shares per role, so that a cell keeps at most `held` edges that do not touch `first` and there are `cells` cells.

    The lists of `first` pass a cell in slices, so only the others ask for room. Every share copies the lists without
    its role: each step takes the one with the least copies for what it does.
    """
    p = {r: 1 for r in roles}
    copies = lambda q: sum(n * int(np.prod([q[r] for r in roles if r not in pair])) for pair, n in size.items())
    kept = lambda q: sum(n / (q[a] * q[b]) for (a, b), n in size.items() if first not in (a, b))
    more = lambda rs: [p | {r: p[r] + 1} for r in rs]
    while kept(p) > held:
        p = min(more([r for r in roles if r != first]), key=lambda q: kept(q) * copies(q))
    while int(np.prod(list(p.values()))) < cells:
        p = min(more(roles), key=copies)
    return p


def _narrow(x: np.ndarray) -> np.ndarray:
    for t in (np.uint8, np.uint16, np.uint32):
        if not len(x) or (x.min() >= 0 and x.max() <= np.iinfo(t).max):
            return x.astype(t)
    return x


def _pack(a: np.ndarray, b: np.ndarray) -> bytes:
    """Edges as compressed bytes: whole numbers by steps of the sorted first end, in as few bytes as they need."""
    whole = lambda x: x.dtype.kind == "i"
    cols = [pa.array(_narrow(np.diff(a, prepend=0))) if whole(a) else pa.array(a, pa.string()), pa.array(_narrow(b)) if whole(b) else pa.array(b, pa.string())]
    batch, sink = pa.RecordBatch.from_arrays(cols, names=["a", "b"]), pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, batch.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
        out.write_batch(batch)
    return sink.getvalue().to_pybytes()


def _unpack(bodies: list) -> tuple[np.ndarray, np.ndarray]:
    got = [pa.ipc.open_stream(x).read_next_batch() for x in bodies]
    whole = lambda c: pa.types.is_integer(c.type)
    a = [_narrow(np.cumsum(t.column(0).to_numpy(), dtype=np.int64)) if whole(t.column(0)) else np.array(t.column(0).to_pylist(), str) for t in got]
    b = [t.column(1).to_numpy() if whole(t.column(1)) else np.array(t.column(1).to_pylist(), str) for t in got]
    return np.concatenate(a), np.concatenate(b)


def _runs(g: Csr, role: str):
    """Stretches of a role's vertices with about RUN_DEGREE edges each."""
    n = len(g.ids[role])
    if not n:
        return []
    degree = sum(np.diff(g.lists[(role, x)][0]) for x in g.pattern.neighbours(role))
    part = np.cumsum(degree) // RUN_DEGREE
    cuts = np.concatenate([[0], np.flatnonzero(part[1:] != part[:-1]) + 1, [n]]).tolist()
    return [np.arange(lo, hi) for lo, hi in zip(cuts[:-1], cuts[1:], strict=True)]


def _packer(number: int, pair: tuple[str, str], p: dict[str, int], first: str, slices: int):
    """For mapInArrow over (end, end, hash, hash): rows (cell, slice, list, edges); slice -1 stays in its cell."""
    stride, n = {}, 1
    for r in p:
        stride[r], n = n, n * p[r]
    spread = np.zeros(1, np.int64)
    for r in p:
        if r not in pair:
            spread = (spread[:, None] + np.arange(p[r]) * stride[r]).ravel()

    def flush(held):
        t = pa.Table.from_batches(held)
        ends = [t.column(c) for c in (0, 1)]
        a, b = (x.to_numpy() if pa.types.is_integer(x.type) else np.array(x.to_pylist(), object) for x in ends)
        h = {r: t.column(2 + i).to_numpy().view(np.uint64) for i, r in enumerate(pair)}
        cell = sum((h[r] % np.uint64(p[r])).astype(np.int64) * stride[r] for r in pair)
        at = ((h[first] // np.uint64(p[first])) % np.uint64(slices)).astype(np.int64) if first in pair else np.full(len(a), -1)
        group = cell * (slices + 1) + at + 1
        order = np.lexsort((a, group)) if a.dtype.kind == "i" else np.argsort(group, kind="stable")
        a, b, cell, at, group = a[order], b[order], cell[order], at[order], group[order]
        cuts = np.concatenate([[0], np.flatnonzero(group[1:] != group[:-1]) + 1, [len(a)]]).tolist()
        for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
            body, k = _pack(a[lo:hi], b[lo:hi]), len(spread)
            yield pa.RecordBatch.from_arrays([pa.array(cell[lo] + spread), pa.array(np.full(k, at[lo])), pa.array(np.full(k, number, np.int32)), pa.array([body] * k, pa.binary())], names=["cell", "slice", "list", "edges"])

    def work(batches):
        held, n = [], 0
        for batch in batches:
            held.append(batch)
            n += batch.num_rows
            if n >= PACK_EDGES:
                yield from flush(held)
                held, n = [], 0
        if n:
            yield from flush(held)

    return work


def _copied(size: dict[tuple[str, str], int], p: dict[str, int]) -> int:
    """Edges that all cells get together."""
    return sum(n * int(np.prod([p[r] for r in p if r not in pair])) for pair, n in size.items())


def _relaxed(pattern: RolePattern, size: dict[tuple[str, str], int], first: str, held: int) -> RolePattern | None:
    """The pattern without the largest lists off the first role, so that the others fit a cell; none if what is left has no cycle."""
    off = sorted((pair for pair in size if first not in pair), key=size.get)
    left = [pair for pair, total in zip(off, np.cumsum([size[x] for x in off]).tolist(), strict=True) if total <= held]
    edges = tuple(e for e in pattern.edges if first in (e.a, e.b) or any({e.a, e.b} == set(pair) for pair in left))
    roles = {r for e in edges for r in (e.a, e.b)}
    less = RolePattern(edges, tuple(r for r in pattern.roles if r in roles))
    return less if len(edges) < len(pattern.edges) and first in roles and less.connected() and not less.acyclic() else None


def _core_order(pattern: RolePattern, order: list[str]) -> list[str]:
    """The first role and all that are on its cycles or on ways to them, each after a neighbour; other roles hang on them."""
    core = pattern
    while hanging := [r for r in core.roles if r != order[0] and len(core.neighbours(r)) == 1]:
        core = core.sub(set(core.roles) - set(hanging))
    out = order[:1]
    while len(out) < len(core.roles):
        out.append(next(r for r in order if r in core.roles and r not in out and set(core.neighbours(r)) & set(out)))
    return out


def _reduced(rn: RoleNetwork, size: dict[tuple[str, str], int], first: str, cells: int, held: int, slice_edges: int) -> tuple[RoleNetwork, dict[tuple[str, str], int]]:
    """The lists of the first role cut to edges in matches of a part of the pattern, and their sizes.

    Lists that many cells would share cost copies of all others. The part leaves them out, so it is searched
    without copies; a match of the pattern is one of the part, so no edge of a match is lost. Roles that
    hang on the part's cycles are not bound: of them, all edges of the first role's vertices in matches stay.
    """
    less = _relaxed(rn.pattern, size, first, held)
    if less is None:
        return rn, size
    touching = [pair for pair in rn.lists if first in pair]
    part = RoleNetwork(less, {pair: df for pair, df in rn.lists.items() if set(pair) <= set(less.roles) and any(set(pair) == {e.a, e.b} for e in less.edges)})
    if any(t not in ("bigint", "int") for df in part.lists.values() for _, t in df.dtypes):
        return rn, size
    edges = checkpointed(grid_search(part, "ordered", _order_from(less, first), cells, {pair: size[pair] for pair in part.lists}, held, slice_edges, project=touching))
    found = {r["list"]: r["count"] for r in edges.groupBy("list").count().collect()}
    cut = {}
    for i, pair in enumerate(touching):
        types = dict(rn.lists[pair].dtypes)
        cut[pair] = edges.where(F.col("list") == i).select(*(F.col(c).cast(types[r]).alias(r) for c, r in zip("ab", pair, strict=True)))
    return rn.replace_lists(rn.lists | cut), size | {pair: found.get(i, 0) for i, pair in enumerate(touching)}


def _edges_in(g: Csr, got: dict[str, np.ndarray], x: str, y: str) -> tuple[np.ndarray, np.ndarray]:
    """Edges between two roles in these matches; if they do not bind one of the roles, all edges of the other one's vertices."""
    if x in got and y in got:
        return got[x], got[y]
    here, there = (x, y) if x in got else (y, x)
    rows = np.unique(got[here])
    at, v = g.expand(here, there, rows)
    return (rows[at], v) if here == x else (v, rows[at])


def grid_search(rn: RoleNetwork, method: str = "ordered", order: list[str] | None = None, cells: int | None = None, size: dict | None = None, held: int = HELD_EDGES, slice_edges: int = SLICE_EDGES, project: list[tuple[str, str]] | None = None) -> DataFrame:
    """One shuffle: each edge goes to the cells that agree with its two hashed ends; each cell runs the kernel.

    A cell keeps the edges that do not touch the first role and takes the others slice by slice: a slice has all
    edges of its vertices of the first role, so matches lie in one slice of one cell. `degeneracy` peels and ranks
    the network of a slice. Repeated edges are found in the cells: lists need not be distinct. If the cells would
    get more than MAX_COPIES edges for each, the lists of the first role are reduced by a search of a part of the pattern first.

    project: give (list, a, b), the edges of these lists that are in matches, instead of the matches.
    """
    from ..operators.prune import _counts

    spark, pattern = rn.spark, rn.pattern
    steps, roles, pairs = connected_order(pattern, order), list(pattern.roles), list(rn.lists)
    first, size = steps[0], size or _counts(rn)
    cells = cells or spark.sparkContext.defaultParallelism
    p = shares(size, roles, first, cells, held)
    if project is None and _copied(size, p) > MAX_COPIES * sum(size.values()):
        rn, size = _reduced(rn, size, first, cells, held, slice_edges)
        p = shares(size, roles, first, cells, held)
    passing = sum(n * int(np.prod([p[r] for r in roles if r not in pair])) for pair, n in size.items() if first in pair) / int(np.prod(list(p.values())))
    slices = int(passing // slice_edges) + 1
    schema, _ = _schema(rn)
    whole = {r: all(t in ("bigint", "int") for df in rn.lists.values() for c, t in df.dtypes if c == r) for r in roles}
    kinds = {r: "long" if whole[r] else "string" for r in roles}
    parts = None
    for i, (a, b) in enumerate(pairs):
        ends = rn.lists[(a, b)].select(F.col(a).cast(kinds[a]).alias("a"), F.col(b).cast(kinds[b]).alias("b")).where("a is not null and b is not null")
        rows = ends.select("a", "b", F.xxhash64("a").alias("ha"), F.xxhash64("b").alias("hb")).mapInArrow(_packer(i, (a, b), p, first, slices), "cell long, slice long, list int, edges binary")
        parts = rows if parts is None else parts.union(rows)
    bound = _core_order(pattern, steps) if project is not None else steps
    staying = {i for i, pair in enumerate(pairs) if first not in pair}
    types = {r: t for df in rn.lists.values() for r, t in df.dtypes}
    arrow = {"bigint": pa.int64(), "int": pa.int32()}

    def searched(base, chunks):
        if len(chunks) + len(staying) < len(pairs):
            return
        g = Csr.build(pattern, {pairs[i]: _unpack(x) for i, x in chunks.items()}, base)
        rank = degeneracy_csr(g)[0] if method == "degeneracy" else None
        for anchor in roles if rank is not None else [first]:
            for starts in _runs(g, anchor):
                got = frontier_search(g, bound, starts, method) if project is not None else frontier_search(g, _order_from(pattern, anchor), starts, "joined", rank=rank) if rank is not None else search_csr(g, method, steps, starts)
                if not len(got[anchor]):
                    continue
                if project is not None:
                    for i, (x, y) in enumerate(project):
                        u, v = _edges_in(g, got, x, y)
                        key = np.unique(u.astype(np.int64) << 32 | v)
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(key), i, np.int32)), pa.array(g.ids[x][key >> 32].astype(np.int64)), pa.array(g.ids[y][key & 0xFFFFFFFF].astype(np.int64))], names=["list", "a", "b"])
                else:
                    yield pa.RecordBatch.from_arrays([pa.array(g.ids[r][got[r]].tolist() if not whole[r] else g.ids[r][got[r]]).cast(arrow.get(types[r], pa.string())) for r in roles], names=roles)

    def run(batches):
        cell, at, base, kept, chunks = None, None, None, {}, {}
        for batch in batches:
            bodies = batch.column(3)
            for row, (c, s, i) in enumerate(zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True)):
                if (c, s) != (cell, at):
                    if chunks:
                        yield from searched(base, chunks)
                    chunks = {}
                    if c != cell:
                        cell, base, kept = c, None, {}
                    elif kept and len(kept) == len(staying):
                        base, kept = Csr.build(pattern, {pairs[k]: _unpack(x) for k, x in kept.items()}), {}
                    at = s
                if s < 0:
                    kept.setdefault(i, []).append(bodies[row].as_buffer())
                elif base is not None or not staying:
                    chunks.setdefault(i, []).append(bodies[row].as_buffer())
        if chunks:
            yield from searched(base, chunks)

    return parts.repartition("cell").sortWithinPartitions("cell", "slice", "list").mapInArrow(run, "list int, a long, b long" if project is not None else schema)
