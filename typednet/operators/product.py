"""Products of counts with themselves at a middle role, without a shuffle of pairs.

Counts (x, m, n) are packed by stretches of x. A task keeps the counts of a block of x and takes all others
stretch by stretch: all counts of an x, and of a y, are in one place, so a pair is complete where it is made.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..kernels.local import _narrow, ragged
from ..network import checkpointed

STRETCHES = 256
BLOCK_COUNTS = 1 << 22  # counts of a block
MEET_ROWS = 1 << 20  # meetings of counts that are summed together, unless one y has more
PACK_COUNTS = 1 << 18
PAIR = ["x", "y", "n_xx", "n_xy", "n_yy"]


def _pack(x, m, n) -> bytes:
    batch = pa.RecordBatch.from_arrays([pa.array(_narrow(c)) for c in (np.diff(x, prepend=0), m, n)], names=["x", "m", "n"])
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, batch.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
        out.write_batch(batch)
    return sink.getvalue().to_pybytes()


def _unpack(bodies):
    got = [pa.ipc.open_stream(b).read_next_batch() for b in bodies]
    x = np.concatenate([np.cumsum(t.column(0).to_numpy(), dtype=np.int64) for t in got])
    return x, *(np.concatenate([t.column(i).to_numpy() for t in got]) for i in (1, 2))


def _packed(counts: DataFrame, cuts: np.ndarray) -> DataFrame:
    """(stretch, size, counts): a task's counts by stretches of x."""

    def flush(held):
        x, m, n = (pa.Table.from_batches(held).column(i).to_numpy() for i in range(3))
        order = np.lexsort((m, x))
        x, m, n = x[order], m[order], n[order]
        at = np.searchsorted(np.searchsorted(cuts, x, side="right"), np.arange(len(cuts) + 2)).tolist()
        rows = [(s, hi - lo, _pack(x[lo:hi], m[lo:hi], n[lo:hi])) for s, (lo, hi) in enumerate(zip(at[:-1], at[1:], strict=True)) if lo < hi]
        return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.int64(), pa.int64(), pa.binary()))], names=["stretch", "size", "counts"])

    def work(batches):
        held, size = [], 0
        for b in batches:
            held.append(b)
            size += b.num_rows
            if size >= PACK_COUNTS:
                yield flush(held)
                held, size = [], 0
        if size:
            yield flush(held)

    return counts.mapInArrow(work, "stretch long, size long, counts binary")


def _meet(kept, others):
    """Arrays (place of x among kept ids, place of y, n_xy) of all pairs with a meeting, a bounded number at a time."""
    (kx, km, kn), (y, m, n) = kept, others
    lo, hi = np.searchsorted(km, m, side="left"), np.searchsorted(km, m, side="right")
    count = hi - lo
    ends = np.flatnonzero(np.diff(y, append=-1) != 0) + 1  # counts are sorted by y
    total = np.concatenate([[0], np.cumsum(count)])[ends]
    part = total // MEET_ROWS
    cuts = np.concatenate([[0], ends[:-1][part[1:] != part[:-1]], ends[-1:]]).tolist()
    for a, b in zip(cuts[:-1], cuts[1:], strict=True):
        at = ragged(lo[a:b], count[a:b])
        if not len(at):
            continue
        x, row = kx[at], np.repeat(np.arange(a, b), count[a:b])
        weight = kn[at].astype(np.int64) * n[row]
        first, least = int(y[a]), int(x.min())
        wide = int(x.max()) - least + 1
        key = (y[row].astype(np.int64) - first) * wide + (x - least)
        cells = (int(y[b - 1]) - first + 1) * wide
        if cells <= 8 * len(key) and int(weight.max()) < (1 << 52) // len(key):
            dense = np.bincount(key, weights=weight, minlength=cells)
            key = np.flatnonzero(dense)
            summed = dense[key].astype(np.int64)
        else:
            order = np.argsort(key)
            key = key[order]
            start = np.flatnonzero(np.diff(key, prepend=-1) != 0)
            summed, key = np.add.reduceat(weight[order], start), key[start]
        yield key % wide + least, key // wide + first, summed


def _best(table, k: int):
    """Rows that may be among an x's k best: fewer than k rows surely stand before them, by score rounded to six places, then y."""
    x, y, score = table[0], table[1], table[5]
    order = np.lexsort((y, -score, x))
    x, score = x[order], score[order]
    new = np.diff(x, prepend=-1) != 0
    run = new | (np.diff(score, prepend=-1.0) != 0)
    place = np.arange(len(x))
    order = order[place - np.maximum.accumulate(np.where(run, place, 0)) < k]
    x, score = table[0][order], table[5][order]
    start = np.flatnonzero(np.diff(x, prepend=-1) != 0)
    size = np.diff(np.append(start, len(x)))
    bar = np.where(size >= k, score[np.minimum(start + k - 1, len(x) - 1)], -1.0)
    order = order[score >= np.repeat(bar, size) - 2e-6]
    return [c[order] for c in table], x[start], bar


def self_product(counts: DataFrame, spread: DataFrame, top: int = 0) -> DataFrame:
    """(x, y, n_xx, n_xy, n_yy) from counts (x, m, n) of whole numbers, each (x, m) once; n_xy sums n * n over common m.

    spread: a column that is distributed about as x is, for even stretches. top: only pairs of different vertices
    that can be among the `top` best of their x by 2 n_xy / (n_xx + n_yy), rounded to six places, ties by y.
    """
    spark = counts.sparkSession
    found = spread.agg(F.percentile_approx(spread.columns[0], [i / STRETCHES for i in range(1, STRETCHES)], F.lit(2000))).first()[0]
    cuts = np.unique(np.array(found or [], np.int64))
    packed = checkpointed(_packed(counts.select("x", "m", F.col("n").cast("long")), cuts))
    spark.sparkContext._jvm.System.gc()  # shuffle files of the counts go only when their plan is collected
    sizes = {r["stretch"]: r["n"] for r in packed.groupBy("stretch").agg(F.sum("size").alias("n")).collect()}
    total = sum(sizes.values())
    room = max(1, min(BLOCK_COUNTS, total // spark.sparkContext.defaultParallelism + 1))
    block_of, seen = {}, 0
    for s in sorted(sizes):
        block_of[s] = seen // room
        seen += sizes[s]
    blocks = sorted(set(block_of.values()))
    told = spark.createDataFrame([(s, b) for s, b in block_of.items()] or [(-1, -1)], "stretch long, own long")
    own = packed.join(F.broadcast(told), "stretch").select(F.col("own").alias("block"), F.lit(-1).cast("long").alias("stretch"), "counts")
    rows = own.union(packed.select(F.explode(F.array(*[F.lit(b).cast("long") for b in blocks or [0]])).alias("block"), "stretch", "counts"))

    def coded(bodies):
        v, m, n = _unpack(bodies)
        ids, code = np.unique(v, return_inverse=True)
        return ids, code.astype(np.int32), m, n, _squares(code, n, len(ids))

    def _squares(code, n, size):
        order = np.argsort(code, kind="stable")
        start = np.searchsorted(code[order], np.arange(size))
        return np.add.reduceat(n.astype(np.int64)[order] ** 2, start)

    def batch(cols):
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols[:5]], names=PAIR)

    def run(batches):
        block = at = held = best = None
        bodies = []

        def close():
            """Rows of the stretch that ended."""
            nonlocal held, best
            if at == -1:
                ids, code, m, n, square = coded(bodies)
                order = np.argsort(m, kind="stable")
                held = ids, (code[order], m[order], n[order]), square, np.full(len(ids), -1.0)
                return
            xs, kept, n_xx, bar = held
            ys, code, m, n, n_yy = coded(bodies)
            order = np.argsort(code, kind="stable")
            fresh = []
            for x, y, n_xy in _meet(kept, (code[order], m[order], n[order])):
                if not top:
                    yield batch((xs[x], ys[y], n_xx[x], n_xy, n_yy[y]))
                    continue
                score = 2.0 * n_xy / (n_xx[x] + n_yy[y])
                ok = (score >= bar[x] - 2e-6) & (xs[x] != ys[y])
                x, y, n_xy, score = x[ok], y[ok], n_xy[ok], score[ok]
                fresh.append((x, ys[y], n_xx[x], n_xy, n_yy[y], score))
                if sum(len(f[0]) for f in fresh) > 1 << 20:
                    best = keep(best, fresh, bar)
                    fresh = []
            if fresh:
                best = keep(best, fresh, bar)

        def keep(best, fresh, bar):
            table, at_x, now = _best([np.concatenate(c) for c in zip(*([best] if best is not None else []), *fresh, strict=True)], top)
            bar[at_x] = np.maximum(bar[at_x], now)
            return table

        def leave():
            if best is not None and len(best[0]):
                yield batch((held[0][best[0]], *best[1:5]))

        for b in batches:
            raw = b.column(2)
            for row, (k, s) in enumerate(zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)):
                if (k, s) != (block, at):
                    if bodies:
                        yield from close()
                    bodies = []
                    if k != block:
                        yield from leave()
                        best = None
                    block, at = k, s
                bodies.append(raw[row].as_buffer())
        if bodies:
            yield from close()
        yield from leave()

    return rows.repartition("block").sortWithinPartitions("block", "stretch").mapInArrow(run, ", ".join(f"{c} long" for c in PAIR))
