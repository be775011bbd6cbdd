"""N-gram Jaccard self-join by signature trees, without losing a link, and the groups it makes.

Texts are sets of k-word shingles (64-bit hashes). Two texts link when the shared part of their union
reaches num/den. Steps, each exact or only a matter of speed:

1. Texts with equal sets are one class from here on (its smallest id stands for it).
2. Count filter. In the order of shingle hashes, A may lack at most alpha(|A|) of its shingles in a
   partner, so the first alpha + kappa shingles of two linked texts share at least kappa. A task
   sends each distinct prefix shingle of its block once, with one set digest; a shingle that two
   digests have is shared; texts with fewer shared prefix shingles than kappa have no partner.
   A hot shingle costs one entry per block.
3. Survivors are ordered rarest shingle first; the first alpha + 1 shingles (beyond the kappa slack)
   of linked texts share one: these are the buckets.
4. Leaders. Every survivor is compared with one leader of its buckets; verified links make
   components. Rounds go on, with other leaders, while buckets are large and a round finds links.
5. Signature trees. In buckets that still hold several components, texts become leaves of a tree
   whose nodes hold OR-combined shingle bitmaps, size ranges and component ranges. A dual traversal
   drops node pairs whose largest possible overlap is too small or that lie in one component; what
   is left is verified on whole sets. Components are then final.

Broadcasts: a bitmap of survivors' ids of at most 32 MB that only saves work.

Defined results: a null text is empty; texts without words link with nothing; a null id gets a null
component; rows that repeat an id are one vertex; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SPACE_SPLIT, U64, by_batches, by_group, discard, hash_words, lower_ascii, materialise, mix64, shingle_hashes, table, text_chunks

KAPPA_PCT = 15
SHARD_POSTINGS = 1 << 21
BLOCK_POSTINGS = 1 << 19
TREE_ROWS = 1 << 14  # most texts of one side of a tree: larger buckets are dealt to pairs of parts
BITMAP_BITS = 1024
FANOUT = 8
LEADER_ROUNDS = 6
MAX_ID_BITS = 1 << 28
SET_KEY = ["id", "n", "d1"]  # one set of one id: texts that share an id have sets of their own


class Rule:
    """num/den similarity, with the integer bounds that follow from it."""

    def __init__(self, num: int, den: int):
        self.num, self.den = num, den

    def alpha(self, n):
        return ((self.den - self.num) * n) // self.den

    def least_partner(self, n):
        return -((-self.num * n) // self.den)

    def least_overlap(self, sizes):
        """Shingles that two linked texts share at least, by the sum of their sizes."""
        return -((-self.num * sizes) // (self.num + self.den))

    def kappa(self, n):
        return np.maximum(1, -((-KAPPA_PCT * n) // 100))

    def prefix(self, n):
        return np.minimum(n, self.alpha(n) + self.kappa(n))

    def links(self, inter: int, union: int) -> bool:
        return self.den * inter >= self.num * union and union > 0


def _sets(data, offsets, k: int):
    """Per row: the sorted distinct shingle hashes."""
    words, at = hash_words(lower_ascii(data), offsets, SPACE_SPLIT)
    h, at = shingle_hashes(words, at, k)
    return [np.unique(h[a:b]) for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]


def _digest(s: np.ndarray) -> tuple[int, int]:
    if not len(s):
        return 0, 0
    return int(mix64(s).sum(dtype=np.uint64).view(np.int64)), int(mix64(s ^ U64(0x5851F42D4C957F2D)).sum(dtype=np.uint64).view(np.int64))


def _stretch(shards: int) -> tuple[np.ndarray, np.uint64]:
    """First hash of each shard, and how many low bits of a place in a shard are left out so that 40 stay."""
    start = np.array([-((-s << 32) // shards) << 32 for s in range(shards)], np.uint64)
    longest = max(b - a for a, b in zip(start.tolist(), [*start.tolist()[1:], 1 << 64], strict=True))
    return start, U64(max(0, (longest - 1).bit_length() - 40))


def _pack_places(place: np.ndarray) -> bytes:
    """Ascending numbers of 40 bits: how many have each top byte, then four bytes each."""
    return np.bincount((place >> U64(32)).astype(np.int64), minlength=256).astype(np.uint32).tobytes() + place.astype(np.uint32).tobytes()


def _unpack_places(raw) -> np.ndarray:
    top = np.repeat(np.arange(256, dtype=np.uint64), np.frombuffer(raw, np.uint32, 256))
    return top << U64(32) | np.frombuffer(raw, np.uint32, offset=1024)


BLOCK_SCHEMA = "block long, shard int, tokens binary, digest binary, mixed binary, run binary, owner binary, docs binary"


def _index_blocks(docs: DataFrame, k: int, rule: Rule, shards: int) -> DataFrame:
    """Prefix shingles by (block, shard), and one row per block (shard -1) with its texts."""

    def work(batches):
        from pyspark import TaskContext

        number = TaskContext.get().partitionId() << 24
        begin, low = _stretch(shards)
        parts, meta, held = [], [], 0

        def pack(number):
            info = np.concatenate(meta)
            # scrambled once more: prefixes hold small hashes only, shards must not
            tok = mix64(np.concatenate(parts)) if parts else np.zeros(0, np.uint64)
            # the top bits of a hash give its shard: shards are stretches of the sorted shingles
            home = ((tok >> U64(32)) * U64(shards) >> U64(32)).astype(np.uint32)
            # 40 bits of the place there: shingles that fall together only count as shared more often
            tok = (tok - begin[home]) >> low
            doc = np.repeat(np.arange(len(parts), dtype=np.int32), [len(p) for p in parts])
            narrow = np.uint16 if len(parts) < 65536 else np.uint32
            parts.clear()
            order = np.lexsort((tok, home))
            tok, doc, home = tok[order], doc[order], home[order]
            del order
            cols = [[] for _ in range(8)]

            def row(*xs):
                for c, x in zip(cols, xs, strict=True):
                    c.append(x)

            row(number, -1, b"", b"", b"", b"", b"", info.tobytes())
            if len(tok):
                start = np.flatnonzero(np.concatenate([[True], (tok[1:] != tok[:-1]) | (home[1:] != home[:-1])]))
                dig = info[doc, 2] >> 16  # 48 bits, as _six and _unsix carry them
                lo, hi = np.minimum.reduceat(dig, start), np.maximum.reduceat(dig, start)
                run = np.diff(np.append(start, len(tok)))
                cut = np.searchsorted(home[start], np.arange(shards + 1))
                ends = np.append(start, len(tok))
                for s in range(shards):
                    a, b = cut[s], cut[s + 1]
                    if a < b:
                        row(number, s, _pack_places(tok[start[a:b]]), _six(lo[a:b] << 16), np.packbits(lo[a:b] != hi[a:b]).tobytes(), run[a:b].astype(narrow).tobytes(), doc[ends[a] : ends[b]].astype(narrow).tobytes(), b"")
            kinds = [pa.int64(), pa.int32()] + [pa.binary()] * 6
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=[x.split()[0] for x in BLOCK_SCHEMA.split(", ")])

        for b in batches:
            for first, data, offsets in text_chunks(b.column(1)):
                sets = _sets(data, offsets, k)
                size = np.array([len(s) for s in sets], np.int64)
                digests = np.array([_digest(s) for s in sets], np.int64).reshape(-1, 2)
                meta.append(np.column_stack([b.column(0).slice(first, len(sets)).to_numpy(), size, digests]))
                parts += [s[:n].copy() for s, n in zip(sets, rule.prefix(size).tolist(), strict=True)]
                held += int(rule.prefix(size).sum()) + 8 * len(sets)
                if held >= BLOCK_POSTINGS:
                    yield pack(number)
                    parts, meta, held, number = [], [], 0, number + 1
        if meta:
            yield pack(number)

    return docs.mapInArrow(by_batches(work), BLOCK_SCHEMA)


def _shared_flags(tbl: pa.Table) -> pa.Table:
    """For each (block, shard) row: a bit per distinct shingle, is it in two different sets?"""
    get = lambda c, r, t: np.frombuffer(tbl.column(c)[r].as_buffer(), t)
    toks = [_unpack_places(tbl.column("tokens")[r].as_buffer()) for r in range(tbl.num_rows)]
    size = [len(t) for t in toks]
    tok = np.concatenate(toks)
    dig = np.concatenate([_unsix(tbl.column("digest")[r].as_buffer()) for r in range(tbl.num_rows)])
    mixed = np.concatenate([np.unpackbits(get("mixed", r, np.uint8), count=n).astype(bool) for r, n in enumerate(size)])
    order = np.argsort(tok)
    s = tok[order]
    start = np.flatnonzero(np.concatenate([[True], s[1:] != s[:-1]]))
    d = dig[order]
    shared = (np.minimum.reduceat(d, start) != np.maximum.reduceat(d, start)) | np.logical_or.reduceat(mixed[order], start)
    flag = np.empty(len(tok), bool)
    flag[order] = np.repeat(shared, np.diff(np.append(start, len(s))))
    at = np.concatenate([[0], np.cumsum(size)])
    bits = [np.packbits(flag[a:b]).tobytes() for a, b in zip(at[:-1], at[1:], strict=True)]
    return pa.table([tbl.column("block"), tbl.column("shard"), pa.array(bits, pa.binary())], names=["block", "shard", "flags"])


def _count_shared(tbl: pa.Table) -> pa.Table:
    """Texts of one block with the number of their prefix shingles that other sets have too."""
    docs = next(np.frombuffer(x.as_buffer(), np.int64) for x, s in zip(tbl.column("docs"), tbl.column("shard").to_pylist(), strict=True) if s == -1).reshape(-1, 4)
    count = np.zeros(len(docs), np.int64)
    narrow = np.uint16 if len(docs) < 65536 else np.uint32
    bits = {}
    for r, s in enumerate(tbl.column("shard").to_pylist()):
        if tbl.column("flags")[r].is_valid:
            bits[s] = np.frombuffer(tbl.column("flags")[r].as_buffer(), np.uint8)
    for r, s in enumerate(tbl.column("shard").to_pylist()):
        if s >= 0 and not tbl.column("flags")[r].is_valid:
            run = np.frombuffer(tbl.column("run")[r].as_buffer(), narrow)
            owner = np.frombuffer(tbl.column("owner")[r].as_buffer(), narrow)
            flag = np.unpackbits(bits[s], count=len(run)).astype(bool)
            count += np.bincount(owner[np.repeat(flag, run)], minlength=len(docs))
    return pa.table({"doc_id": docs[:, 0], "n": docs[:, 1], "d1": docs[:, 2], "d2": docs[:, 3], "shared": count})


def _six(s: np.ndarray) -> bytes:
    return np.ascontiguousarray(np.ascontiguousarray(s).view(np.uint8).reshape(-1, 8)[:, 2:]).tobytes()


def _unsix(raw) -> np.ndarray:
    wide = np.zeros((len(raw) // 6, 8), np.uint8)
    wide[:, 2:] = np.frombuffer(raw, np.uint8).reshape(-1, 6)
    return wide.view(np.uint64).ravel()


def _bitmap(s: np.ndarray) -> bytes:
    bits = np.zeros(BITMAP_BITS, np.uint8)
    bits[(mix64(s) % U64(BITMAP_BITS)).astype(np.int64)] = 1
    return np.packbits(bits).tobytes()


def _survivor_sets(docs: DataFrame, survivors: DataFrame, k: int, rule: Rule) -> DataFrame:
    """Sets of the survivors: id, n, d1 (digest), set (48 bits of each shingle), prefix, bitmap; one row however often a text stands under its id."""
    many = survivors.count()
    bits = 1 << 20
    while bits < 32 * many and bits < MAX_ID_BITS:
        bits <<= 1
    slot = F.pmod(F.xxhash64("doc_id"), F.lit(bits))
    rows = survivors.select(slot.alias("s")).groupBy(F.expr("bitmap_bucket_number(s)").alias("b")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(s))").alias("m"))
    # at most bits/32768 + 1 rows of 4 KB: 32 MB whatever the input
    marks = np.zeros((bits // 32768 + 2, 4096), np.uint8)
    for r in rows.toLocalIterator():
        marks[r["b"]] = np.frombuffer(bytes(r["m"]), np.uint8)
    told = docs.sparkSession.sparkContext.broadcast(marks)

    def work(batches):
        for b in batches:
            # bucket numbers begin at 1, positions run within a bucket
            s = b.column(2).to_numpy()
            at = s - 1
            bucket, pos = np.where(s > 0, at // 32768 + 1, 0), np.where(s > 0, at % 32768, 0)
            hit = (told.value[bucket, pos >> 3] >> (pos & 7).astype(np.uint8)) & 1
            b = b.filter(pa.array(hit.astype(bool)))
            for first, data, offsets in text_chunks(b.column(1)):
                sets = _sets(data, offsets, k)
                yield pa.RecordBatch.from_arrays([
                    b.column(0).slice(first, len(sets)), pa.array([len(x) for x in sets], pa.int64()),
                    pa.array([_digest(x)[0] for x in sets], pa.int64()),
                    pa.array([_six(x) for x in sets], pa.binary()),
                    pa.array([x[: int(rule.prefix(len(x)))].view(np.int64) for x in sets], pa.list_(pa.int64())),
                    pa.array([_bitmap(x) for x in sets], pa.binary()),
                ], names=["id", "n", "d1", "set", "prefix", "bitmap"])

    made = docs.select("doc_id", "text", slot.alias("slot")).mapInArrow(by_batches(work), "id long, n long, d1 long, set binary, prefix array<long>, bitmap binary")
    # repeated rows would repeat their prefix shingles and push others out of the prefix
    return made.dropDuplicates(SET_KEY).join(survivors.select(F.col("doc_id").alias("id"), "n", "d1", "shared").dropDuplicates(SET_KEY), SET_KEY)


def _verify(pairs: DataFrame, sets: DataFrame, rule: Rule) -> DataFrame:
    """Pairs (a, b) of ids whose whole sets link."""
    both = pairs.join(sets.select(F.col("id").alias("a"), F.col("set").alias("sa")), "a").join(sets.select(F.col("id").alias("b"), F.col("set").alias("sb")), "b")

    def work(batches):
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                sa, sb = _unsix(x.as_buffer()), _unsix(y.as_buffer())
                inter = len(np.intersect1d(sa, sb, assume_unique=True))
                keep.append(rule.links(inter, len(sa) + len(sb) - inter))
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return both.select("a", "b", "sa", "sb").mapInArrow(by_batches(work), "a long, b long")


def components(links: DataFrame) -> DataFrame:
    """(id, comp): the smallest id reachable from each id that has a link.

    Each round every vertex takes the least label among its own and its neighbours', and then that
    label's own label, so that long chains shrink by doubling.
    """
    spark = links.sparkSession
    both = materialise(links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct(), "links")
    labels = made = materialise(both.groupBy(F.col("a").alias("id")).agg(F.least(F.min("b"), F.first("a")).alias("comp")), "labels")
    while True:
        near = both.join(labels.select(F.col("id").alias("b"), "comp"), "b").groupBy("a").agg(F.min("comp").alias("m"))
        step = labels.join(near, labels["id"] == near["a"]).select("id", F.col("comp").alias("old"), F.least("comp", "m").alias("comp"))
        jump = labels.select(F.col("id").alias("comp"), F.col("comp").alias("over"))
        before, made = made, materialise(step.join(jump, "comp", "left").select("id", "old", F.least("comp", F.coalesce("over", "comp")).alias("comp")), "labels")
        labels = made.select("id", "comp")
        if not made.where("old <> comp").limit(1).count():
            discard(spark, both, before)
            labels.kept_at = made.kept_at
            return labels
        discard(spark, before)


class SignatureTree:
    """Leaves in the given order; every node combines FANOUT neighbours of the level below."""

    def __init__(self, bitmap: np.ndarray, n: np.ndarray, comp: np.ndarray):
        pop = np.bitwise_count(bitmap).sum(axis=1, dtype=np.int64)
        level = (bitmap, n, n, pop, comp, comp)
        self.levels = [level]
        while len(level[1]) > 1:
            at = np.arange(0, len(level[1]), FANOUT)
            level = tuple(f.reduceat(x, at, axis=0) for f, x in zip((np.bitwise_or, np.minimum, np.maximum, np.minimum, np.minimum, np.maximum), level, strict=True))
            self.levels.append(level)

    def pairs(self, rule: Rule) -> tuple[np.ndarray, np.ndarray]:
        """Leaf pairs (i < j) that neither sizes, components nor bitmaps rule out."""
        x = y = np.zeros(1, np.int64)
        for depth in range(len(self.levels) - 1, -1, -1):
            bm, small, large, pop, c_lo, c_hi = self.levels[depth]
            keep = []
            for lo in range(0, len(x), 1 << 15):
                a, b = x[lo : lo + (1 << 15)], y[lo : lo + (1 << 15)]
                common = np.bitwise_count(bm[a] & bm[b]).sum(axis=1, dtype=np.int64)
                # every bit of a text outside the other side's bits is a shingle that they do not share
                most = np.minimum(large[a] - np.maximum(pop[a] - common, 0), large[b] - np.maximum(pop[b] - common, 0))
                least = rule.least_overlap(small[a] + small[b])
                ok = (most >= least) & (large[a] >= rule.least_partner(small[b])) & (large[b] >= rule.least_partner(small[a]))
                ok &= ~((c_lo[a] == c_hi[a]) & (c_lo[b] == c_hi[b]) & (c_lo[a] == c_lo[b]))
                keep.append(ok)
            ok = np.concatenate(keep) if keep else np.zeros(0, bool)
            x, y = x[ok], y[ok]
            if not depth:
                apart = x < y
                return x[apart], y[apart]
            below = len(self.levels[depth - 1][1])
            kids = np.arange(FANOUT)
            cx = np.repeat(x[:, None] * FANOUT + kids, FANOUT, axis=1).ravel()
            cy = np.tile(y[:, None] * FANOUT + kids, (1, FANOUT)).ravel()
            ok = (cx < below) & (cy < below) & (cx <= cy)
            x, y = cx[ok], cy[ok]
        return x, y


def _tree_pairs(buckets: DataFrame, rule: Rule) -> DataFrame:
    """Candidate pairs of each bucket: rows (token, m, comp, id, n, bitmap), m the size of the bucket.

    A bucket of more than TREE_ROWS texts is dealt into parts by id, and every two parts meet in a cell of
    their own, so that no task holds more than two parts; inside a cell of two parts, pairs of one part
    are left to that part's own cell.
    """
    parts = F.ceil(F.col("m") / F.lit(TREE_ROWS)).cast("long")
    side = F.pmod(F.xxhash64("id"), F.col("parts"))
    cells = F.transform(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1), lambda j: F.least("side", j) * F.col("parts") + F.greatest("side", j))
    dealt = buckets.withColumn("parts", parts).withColumn("side", side).withColumn("cell", F.explode(cells))

    def flush(held):
        if sum(x.num_rows for x in held) < 2:
            return None
        t = pa.Table.from_batches(held).combine_chunks()
        comp, ids, n, side = (t.column(c).to_numpy() for c in ("comp", "id", "n", "side"))
        raw = t.column("bitmap").chunk(0)
        off = np.frombuffer(raw.buffers()[1], np.int32)[raw.offset : raw.offset + len(raw) + 1]
        bm = np.frombuffer(raw.buffers()[2], np.uint8)[off[0] : off[-1]].reshape(len(raw), -1).view(np.uint64)
        i, j = SignatureTree(bm, n, comp).pairs(rule)
        if side[0] != side[-1] or (side != side[0]).any():
            across = side[i] != side[j]
            i, j = i[across], j[across]
        return np.stack([np.minimum(ids[i], ids[j]), np.maximum(ids[i], ids[j])]) if len(i) else None

    def work(batches):
        held, key, out, size = [], None, [], 0
        for batch in batches:
            token, cell = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            cuts = np.concatenate([[0], np.flatnonzero((token[1:] != token[:-1]) | (cell[1:] != cell[:-1])) + 1, [len(token)]]).tolist()
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                if lo == hi:
                    continue
                if (token[lo], cell[lo]) != key:
                    if (found := flush(held)) is not None:
                        out.append(found)
                        size += found.shape[1]
                    held, key = [], (token[lo], cell[lo])
                held.append(batch.slice(lo, hi - lo))
                if size > 1 << 16:
                    yield both(out)
                    out, size = [], 0
        if (found := flush(held)) is not None:
            out.append(found)
        if out:
            yield both(out)

    def both(out):
        a, b = np.concatenate(out, axis=1)
        return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

    ready = dealt.repartition("token", "cell").sortWithinPartitions("token", "cell", "comp", "n").select("token", "cell", "comp", "id", "n", "side", "bitmap")
    return ready.mapInArrow(by_batches(work), "a long, b long").where("a <> b").distinct()


def jaccard_groups(docs: DataFrame, k: int = 5, num: int = 80, den: int = 100, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: doc_id, n_shingles, component_id."""
    rule = Rule(num, den)
    all_docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    docs = all_docs.where("doc_id is not null")
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    prefix_share = (den - num) / den + KAPPA_PCT / 100
    shards = max(1, int(size / 7 * prefix_share) // SHARD_POSTINGS + 1)

    spark = docs.sparkSession
    blocks = materialise(_index_blocks(docs, k, rule, shards), "jaccard-blocks")
    flags = blocks.where("shard >= 0").select("block", "shard", "tokens", "digest", "mixed").groupBy("shard").applyInArrow(by_group(_shared_flags), "block long, shard int, flags binary")
    none = F.lit(None).cast("binary")
    back = blocks.select("block", "shard", "run", "owner", "docs", none.alias("flags")).unionByName(flags.select("block", "shard", none.alias("run"), none.alias("owner"), none.alias("docs"), "flags"))
    counted = materialise(back.groupBy("block").applyInArrow(by_group(_count_shared), "doc_id long, n long, d1 long, d2 long, shared long"), "jaccard-texts")

    discard(spark, blocks)

    classes = counted.where("n > 0").groupBy("n", "d1", "d2").agg(F.min("doc_id").alias("doc_id"), F.max("shared").alias("shared"), F.count("*").alias("copies"))
    classes = materialise(classes, "jaccard-classes")
    kappa = lambda n: f"greatest(1, ceil({KAPPA_PCT} * ({n}) / 100.0))"
    least = f"((n * {num} + {den - 1}) div {den})"
    survivors = classes.where(F.col("shared") >= F.expr(kappa(least))).select("doc_id", "n", "d1", "shared")
    sets = materialise(_survivor_sets(docs, survivors, k, rule), "jaccard-sets")

    # rarest first among survivors, then the classical prefix plus what kappa may differ by
    post = sets.select(*SET_KEY, F.explode("prefix").alias("token"))
    # kept as a table: a join of two plain scans is one whose hot keys the optimizer can split
    df = materialise(post.groupBy("token").agg(F.count("*").alias("df")).where("df > 1"), "jaccard-df")
    ranked = post.join(df, "token", "left").groupBy(*SET_KEY).agg(F.sort_array(F.collect_list(F.struct("df", "token"))).alias("t"))
    lead = F.expr(f"cast((({den - num} * n) div {den}) + {kappa('n')} - {kappa(least)} + 1 as int)")
    buckets = ranked.select(*SET_KEY, F.explode(F.slice("t", F.lit(1), lead)).alias("x")).where("x.df > 1").select(*SET_KEY, F.col("x.token").alias("token"))
    buckets = materialise(buckets.join(sets.select(*SET_KEY, (F.col("shared") / F.size("prefix")).alias("share")), SET_KEY), "jaccard-buckets")
    discard(spark, df)

    links, comps, fruitful = None, None, True
    for number in range(LEADER_ROUNDS + 1):
        if comps is None:
            held = buckets.withColumn("comp", F.col("id"))
        else:
            held = buckets.join(comps, "id", "left").withColumn("comp", F.coalesce("comp", "id"))
        open_tokens = materialise(held.groupBy("token").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count("*").alias("m")).where("lo <> hi").select("token", "m"), "jaccard-tokens")
        held = materialise(held.join(open_tokens, "token"), "jaccard-open")
        rows, heavy = held.agg(F.count("*"), F.sum(F.when(F.col("m") > 64, F.col("m")))).first()
        if not rows:
            break
        top = None
        last = number == LEADER_ROUNDS or (number > 0 and not heavy) or not fruitful
        if last:
            bitmaps = sets.select(*SET_KEY, "bitmap")
            pairs = _tree_pairs(held.join(bitmaps, SET_KEY), rule)
        else:
            # the leader of a bucket: the text whose prefix is shared most, later by a seeded order
            rank = F.struct(F.col("share") if number == 0 else F.xxhash64("id", F.lit(number)), (-F.col("id")).alias("x"))
            top = materialise(held.groupBy("token").agg(F.max_by(F.struct("id", "n", "comp"), rank).alias("lead")), "jaccard-leaders")
            near = held.join(top, "token").where((F.col("comp") != F.col("lead.comp")) & (F.least("n", "lead.n") * den >= F.greatest("n", "lead.n") * num))
            votes = near.groupBy("id", F.col("lead.id").alias("leader")).agg(F.count("*").alias("c"))
            pairs = votes.groupBy("id").agg(F.max_by("leader", F.struct("c", -F.col("leader"))).alias("leader")).select(F.least("id", "leader").alias("a"), F.greatest("id", "leader").alias("b")).distinct()
        found = materialise(_verify(pairs, sets, rule), "jaccard-links")
        fruitful = found.count() * 20 >= held.select("id").distinct().count()
        links = found if links is None else links.union(found)
        old, comps = comps, components(links)
        discard(spark, open_tokens, held, top, old)
        if last:
            break
    discard(spark, sets, buckets)

    own = classes.where("copies > 1").select("n", "d1", "d2", F.col("doc_id").alias("rep"))
    out = counted.join(own, ["n", "d1", "d2"], "left").withColumn("rep", F.coalesce("rep", "doc_id"))
    if comps is not None:
        out = out.join(comps, out["rep"] == comps["id"], "left").withColumn("rep", F.coalesce("comp", "rep"))
    out = out.select("doc_id", F.col("n").alias("n_shingles"), F.col("rep").alias("component_id"))

    def sizes(batches):
        for b in batches:
            for _, data, offsets in text_chunks(b.column(1)):
                sets_ = _sets(data, offsets, k)
                yield pa.RecordBatch.from_arrays([pa.nulls(len(sets_), pa.int64()), pa.array([len(s) for s in sets_], pa.int64()), pa.nulls(len(sets_), pa.int64())], names=["doc_id", "n_shingles", "component_id"])

    return out.unionByName(all_docs.where("doc_id is null").mapInArrow(by_batches(sizes), "doc_id long, n_shingles long, component_id long"))


def query(spark, sf_dir: str) -> DataFrame:
    return jaccard_groups(table(spark, sf_dir, "documents"), k=3, num=90, den=100)
