"""Role orders, and the degeneracy order of a role network."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..network import RoleNetwork, checkpointed
from ..pattern import RolePattern

SMALL_EDGES = 2_000_000  # up to so many edges one executor task peels exactly
SMALL_WHOLE = 16_000_000  # the same where all ids are whole numbers: about 80 bytes an edge in place of several hundred
ONE_TASK_VERTICES = 24_000_000  # up to so many vertices with whole numbers one task peels with its edges in files: about 50 bytes a vertex
PACK_EDGES = 1 << 16  # edges that a task packs together
CHUNK_EDGES = 1 << 20  # edges taken into memory at once


def connected_order(pattern: RolePattern, order: list[str] | None = None, rule: str = "given", sizes: dict[str, int] | None = None) -> list[str]:
    """A role order in which every role but the first touches an earlier one.

    rule: "given" (order of first appearance, made connected), "greedy_size" (fewest vertices first; needs
    sizes), "max_bound_neighbours", "bfs_level".
    """
    if order is not None:
        if sorted(order) != sorted(pattern.roles):
            raise ValueError("the order must name every role once")
        for i, r in enumerate(order[1:], 1):
            if not set(pattern.neighbours(r)) & set(order[:i]):
                raise ValueError(f"{r} touches no earlier role")
        return list(order)
    if rule == "bfs_level":
        dist = pattern.distances(pattern.roles[0])
        return sorted(pattern.roles, key=lambda r: (dist[r], pattern.roles.index(r)))
    weight = (lambda r: (sizes or {}).get(r, 0)) if rule == "greedy_size" else pattern.roles.index
    out = [min(pattern.roles, key=weight)]
    while len(out) < len(pattern.roles):
        near = [r for r in pattern.roles if r not in out and set(pattern.neighbours(r)) & set(out)]
        if rule == "max_bound_neighbours":
            out.append(max(near, key=lambda r: (len(set(pattern.neighbours(r)) & set(out)), -pattern.roles.index(r))))
        else:
            out.append(min(near, key=weight))
    return out


def has_levels(pattern: RolePattern) -> bool:
    """True if every edge joins neighbouring levels seen from the first role."""
    dist = pattern.distances(pattern.roles[0])
    return all(abs(dist[a] - dist[b]) == 1 for a, b in pattern.pairs())


def edges_of(rn: RoleNetwork) -> DataFrame:
    """(ra, a, rb, b) with ids as strings: the role network as one graph."""
    from functools import reduce

    return reduce(DataFrame.union, [df.select(F.lit(x).alias("ra"), F.col(x).cast("string").alias("a"), F.lit(y).alias("rb"), F.col(y).cast("string").alias("b")) for (x, y), df in rn.lists.items()])


def peel(n: int, u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Core numbers and ranks of a graph by peeling all vertices of least degree together, round by round.

    Vertices removed in one round are ranked by number; every vertex then has at most its core number
    of higher-ranked neighbours.
    """
    small = np.int32 if n < 1 << 31 else np.int64
    src, dst = np.concatenate([u, v]).astype(small), np.concatenate([v, u]).astype(small)
    dst = dst[np.argsort(src, kind="stable")]
    core, rank = _peel_lists(np.concatenate([[0], np.cumsum(np.bincount(src, minlength=n))]), dst)
    return core.astype(np.int64), rank.astype(np.int64)


def _peel_lists(at: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The same for adjacency lists; `dst` may be a file, each vertex's list is read once."""
    n = len(at) - 1
    small = np.int32 if n < 1 << 31 else np.int64
    degree = np.subtract(at[1:], at[:-1], dtype=small, casting="unsafe")
    alive = np.ones(n, bool)
    core, rank, done, level = np.zeros(n, small), np.zeros(n, small), 0, 0
    low = np.flatnonzero(degree <= level)
    while done < n:
        if not len(low):
            level = int(degree[alive].min())
            low = np.flatnonzero(alive & (degree <= level))
        core[low] = level
        rank[low] = done + np.arange(len(low))
        done += len(low)
        alive[low] = False
        fell, ends = [], np.cumsum(degree_of := at[low + 1] - at[low])
        lo = 0
        while lo < len(low):  # as many lists as make a chunk, one at least
            hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + CHUNK_EDGES, side="right")))
            count = degree_of[lo:hi]
            touched = dst[np.arange(int(count.sum())) + np.repeat(at[low[lo:hi]] - (np.cumsum(count) - count), count)]
            if len(touched) > n // 8:
                less = np.bincount(touched, minlength=n)
                near = np.flatnonzero(less)
                degree[near] -= less[near].astype(small)
            else:
                near, less = np.unique(touched, return_counts=True)
                degree[near] -= less.astype(small)
            fell.append(near[alive[near] & (degree[near] <= level)])
            lo = hi
        low = np.unique(np.concatenate(fell)) if len(fell) > 1 else fell[0]
    return core, rank


def text_order(ids: np.ndarray) -> np.ndarray:
    """The places that sort ascending whole numbers as texts, without making the texts."""
    zero = int(np.searchsorted(ids, 0))
    out = []
    for at, size in ((np.arange(zero)[::-1], -ids[:zero][::-1].view(np.uint64)), (np.arange(zero, len(ids)), ids[zero:].view(np.uint64))):
        key, lo = np.empty(len(size), np.uint64), 0
        for d in range(1, 20):  # numbers of one length are sorted already; shorter ones come first where keys are equal
            hi = len(size) if d == 19 else int(np.searchsorted(size, np.uint64(10**d)))
            np.multiply(size[lo:hi], np.uint64(10 ** (19 - d)), out=key[lo:hi])
            lo = hi
        out.append(at[np.argsort(key, kind="stable")])
    return np.concatenate(out)


def _release() -> None:
    """Give a worker's free memory back to the system: it lives on beside the next task."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except AttributeError:  # another C library than glibc
        pass


def _pack_edges(number: int):
    """Pairs of whole numbers as rows of arrays, by the first number."""

    def pack(batches):
        held, n = [], 0
        for t in batches:
            held.append([t.column(i).to_numpy(zero_copy_only=False) for i in (0, 1)])
            n += t.num_rows
            if n >= PACK_EDGES:
                yield row(held)
                held, n = [], 0
        if n:
            yield row(held)
        held = None
        _release()

    def row(held):
        a, b = (np.concatenate([x[i] for x in held]) for i in (0, 1))
        by = np.argsort(a)
        out = {"i": pa.array([number], pa.int8()), "n": pa.array([len(a)])}
        for c, x in (("a", a[by]), ("b", b[by])):
            least, most = int(x.min()), int(x.max())
            short = most - least < 1 << 32
            body = (x - least).astype(np.uint32) if short else x
            out |= {f"{c}_least": pa.array([least]), f"{c}_most": pa.array([most]), c: pa.array([body.tobytes()], pa.binary()), f"{c}_short": pa.array([short])}
        return pa.record_batch(out)

    return pack


def _packed(rn: RoleNetwork) -> list[DataFrame]:
    """The lists with whole numbers as packed rows, each read once and kept; shuffle files go list by list."""
    kind = "i byte, n long, " + ", ".join(f"{c}_least long, {c}_most long, {c} binary, {c}_short boolean" for c in "ab")
    out = []
    for i, ((x, y), df) in enumerate(rn.lists.items()):
        rows = df.select(F.col(x).cast("long").alias("a"), F.col(y).cast("long").alias("b")).where("a is not null and b is not null")
        out.append(checkpointed(rows.mapInArrow(_pack_edges(i), kind)))
        del rows
        spark = df.sparkSession
        spark.sparkContext._jvm.System.gc()
        tasks = spark.sparkContext.defaultParallelism  # the executors' heaps have grown: what is free goes back before Python's next arrays
        spark.range(0, tasks, 1, tasks).select(F.expr("java_method('java.lang.System', 'gc')").alias("done")).collect()
    return out


def _peel_packed(pairs: list[tuple[str, str]], packed: list[DataFrame]) -> DataFrame:
    """core_order of packed lists in one task: vertices in memory, edges in files of its own."""
    from functools import reduce

    roles = sorted({r for p in pairs for r in p})

    def lists_of(batches):
        for t in batches:
            less = t.select([c for c in t.schema.names if c not in "ab"]).to_pylist()
            for k, row in enumerate(less):
                yield row["i"], *(np.frombuffer(t.column(c)[k].as_buffer(), np.uint32 if row[f"{c}_short"] else np.int64).astype(np.int64) + (row[f"{c}_least"] if row[f"{c}_short"] else 0) for c in "ab")

    def joined(parts):
        return [np.unique(np.concatenate(parts))] if parts else []

    def peeled(batches):
        import tempfile

        with tempfile.TemporaryFile() as raw, tempfile.TemporaryFile() as own, tempfile.TemporaryFile() as far:
            seen, spans = {r: [] for r in roles}, []
            for i, a, b in lists_of(batches):
                raw.write(a.tobytes() + b.tobytes())
                spans.append((i, len(a)))
                for r, x in zip(pairs[i], (a[np.diff(a, prepend=a[0] - 1) != 0], np.unique(b)), strict=True):
                    seen[r].append(x)
                    if sum(map(len, seen[r][1:])) > max(CHUNK_EDGES, len(seen[r][0])):
                        seen[r] = joined(seen[r])
            if not spans:
                return
            raw.flush()
            ids, code, n = {}, {}, 0
            for r in roles:  # a role's vertices in the order of their names as text
                ids[r] = joined(seen.pop(r))[0]
                code[r] = np.empty(len(ids[r]), np.int32)  # ONE_TASK_VERTICES is far below 2 ** 31
                code[r][text_order(ids[r])] = n + np.arange(len(ids[r]), dtype=np.int32)
                n += len(ids[r])
            degree, at = np.zeros(n, np.int32), 0
            edges = np.memmap(raw, np.int64, "r")
            for i, m in spans:
                for r, x in zip(pairs[i], (edges[at : at + m], edges[at + m : at + 2 * m]), strict=True):
                    u = code[r][np.searchsorted(ids[r], x)]
                    own.write(u.tobytes())
                    near, times = np.unique(u, return_counts=True)
                    degree[near] += times.astype(np.int32)
                at += 2 * m
            del edges
            raw.truncate(0)
            own.flush()
            ends = np.zeros(n + 1, np.int64)
            np.cumsum(degree, out=ends[1:])
            del degree
            far.truncate(int(ends[-1]) * 4)
            codes, dst, fill, place = np.memmap(own, np.int32, "r"), np.memmap(far, np.int32, "r+"), ends[:-1], 0
            for _, m in spans:
                u, v = np.array(codes[place : place + m]), np.array(codes[place + m : place + 2 * m])
                place += 2 * m
                for s, t in ((u, v), (v, u)):
                    by = np.argsort(s, kind="stable")
                    s = s[by]
                    first = np.flatnonzero(np.diff(s, prepend=-1))
                    times = np.diff(first, append=m)
                    dst[np.arange(m) + np.repeat(fill[s[first]] - first, times)] = t[by]
                    fill[s[first]] += times
            del codes, fill
            own.truncate(0)
            ends[1:] = ends[:-1]  # filled, a list's begin has become its end
            ends[0] = 0
            core, rank = _peel_lists(ends, dst)
            for r in roles:
                for lo in range(0, len(ids[r]), CHUNK_EDGES // 16):
                    some = ids[r][lo : lo + CHUNK_EDGES // 16]
                    c = code[r][lo : lo + CHUNK_EDGES // 16]
                    yield pa.record_batch({"role": pa.array([r]).take(pa.array(np.zeros(len(some), np.int32))), "vid": pa.array(some).cast(pa.string()), "core": pa.array(core[c].astype(np.int64)), "rank": pa.array(rank[c].astype(np.int64))})

    return reduce(DataFrame.union, packed).coalesce(1).mapInArrow(peeled, "role string, vid string, core long, rank long")


def one_task_edges(rn: RoleNetwork) -> int:
    """Most edges of such a network that one task peels."""
    return SMALL_WHOLE if all(t in ("bigint", "int") for df in rn.lists.values() for _, t in df.dtypes) else SMALL_EDGES


def core_order(rn: RoleNetwork, small: int = SMALL_EDGES, vertices: int = ONE_TASK_VERTICES) -> DataFrame:
    """(role, vid, core, rank): a degeneracy order, vid as string.

    Networks of whole numbers are peeled in one executor task, with edges in files, up to so many vertices; so are
    small ones of other ids. Larger ones are peeled by DataFrame rounds with the same rule: the threshold rises to the
    least live degree when nothing qualifies, and the vertices of a round are ranked by role and vid. All give the same rows.
    """
    edges = edges_of(rn)
    if vertices and all(t in ("bigint", "int") for df in rn.lists.values() for _, t in df.dtypes):
        packed, most = _packed(rn), {}
        for pair, df in zip(rn.lists, packed, strict=True):
            got = df.agg(F.sum("n").alias("n"), *(f(f"{c}_{k}").alias(f"{c}_{k}") for c in "ab" for k, f in (("least", F.min), ("most", F.max)))).first()
            for r, c in zip(pair, "ab", strict=True):
                least, last, n = most.get(r, (0, -1, 0))
                if got["n"]:
                    most[r] = (min(least, got[f"{c}_least"]), max(last, got[f"{c}_most"]), n + got["n"]) if n else (got[f"{c}_least"], got[f"{c}_most"], got["n"])
        if sum(min(last - least + 1, n) for least, last, n in most.values()) <= vertices:
            return _peel_packed(list(rn.lists), packed)
    n_edges = edges.count()
    if n_edges <= small:

        def one(t: pa.Table) -> pa.Table:
            left, right = (np.array([f"{r}\x00{x}" for r, x in zip(t.column(p).to_pylist(), t.column(q).to_pylist(), strict=True)], object) for p, q in (("ra", "a"), ("rb", "b")))
            keys, code = np.unique(np.concatenate([left, right]).astype(str), return_inverse=True)
            core, rank = peel(len(keys), code[: len(left)], code[len(left) :])
            role, vid = zip(*(k.split("\x00") for k in keys), strict=True) if len(keys) else ((), ())
            return pa.table({"role": pa.array(role, pa.string()), "vid": pa.array(vid, pa.string()), "core": pa.array(core), "rank": pa.array(rank)})

        return edges.withColumn("one", F.lit(1)).groupBy("one").applyInArrow(one, "role string, vid string, core long, rank long")
    live = checkpointed(edges)
    ends_of = lambda df: df.select(F.col("ra").alias("role"), F.col("a").alias("vid")).union(df.select("rb", "b"))
    out, alone, level, done, rounds = None, None, 0, 0, 0
    while True:
        ends = ends_of(live)
        degree = checkpointed(ends.groupBy("role", "vid").agg(F.count("*").alias("d")))
        low = degree.where(F.col("d") <= level).select("role", "vid")
        # the places of a round: ids of a global sort, then offsets by sorted partition
        placed = checkpointed((low if alone is None else low.union(alone)).orderBy("role", "vid").withColumn("at", F.monotonically_increasing_id()))
        counts = sorted(placed.groupBy(F.shiftright("at", 33).alias("part")).count().collect())
        if not counts:
            least = degree.agg(F.min("d")).first()[0]
            if least is None:
                return out if out is not None else placed.select("role", "vid", F.lit(0).cast("long").alias("core"), F.col("at").alias("rank"))
            level = least
            continue
        starts = []
        for part, n in counts:
            starts.append((part, done))
            done += n
        begin = edges.sparkSession.createDataFrame(starts, "part long, begin long")
        step = placed.join(F.broadcast(begin), F.shiftright("at", 33) == F.col("part")).select("role", "vid", F.lit(level).cast("long").alias("core"), (F.col("begin") + F.col("at").bitwiseAND(F.lit((1 << 33) - 1))).alias("rank"))
        rounds += 1
        out = step if out is None else out.union(step)
        if rounds % 16 == 0:  # keeps the plan short
            out = checkpointed(out)
        gone_a, gone_b = low.select(F.col("role").alias("ra"), F.col("vid").alias("a")), low.select(F.col("role").alias("rb"), F.col("vid").alias("b"))
        live = checkpointed(live.join(gone_a, ["ra", "a"], "left_anti").join(gone_b, ["rb", "b"], "left_anti").select("ra", "a", "rb", "b"))
        # vertices whose last edges went with others have no edges left to be seen by: they fall in the next round
        alone = checkpointed(degree.where(F.col("d") > level).select("role", "vid").join(ends_of(live).distinct(), ["role", "vid"], "left_anti"))
