"""N-gram language model in Elias-Fano tries, sharded by the predicted word.

The model merges the counts of all orders up to n (ORDER, 3 unless given). With h_k the k words before w,

    P(w | h) = (sum over k = 1 .. n-1 of A_k c(h_k, w) + MU P1(w)) / (sum over k of A_k c(h_k) + MU),
    A_k = DECAY^(n-1-k),    P1(w) = (c(w) + 0.1) / (N + 0.1 * (V + 1)),

so longer contexts weigh more where they were seen. The logarithm is split as in back-off files into a part
stored at the longest n-gram seen (or the word, for unseen ones) and a weight of the context, minus the
logarithm of the denominator. A context ends in a word of the text, and all its counts are those of
n-grams that the same word ends: a text's log probability is a sum of terms that each need the n-grams
of one last word alone.

First pass: word counts, summed map-side and then by word. Second pass: every task packs its tokens
(word, the words before it, document) by the word's shard; a shard builds its trie from the training
tokens, writes its levels to a memory-mapped file, and scores all tokens of the shard against it. The
number of shards follows the number of tokens. Words so frequent that they would fill a shard (at most
4 per shard, so their list is bounded by the number of shards) are split over shards by the previous
word, and every shard of theirs is told their total.

Trie of a shard, read backwards from the predicted word: level 1 has words, level k the words seen k - 1
before them. Words and contexts (63 bits of their hashes), the pointers from each level into the next, and
the children of each node (ranks of their words, relative to the parent) are all monotone and kept by
Elias-Fano; log probabilities and weights are quantised to 16 bits.

Defined results: a null text is empty and scores its end token; a row with a null id counts as
training and keeps the null id; repeated rows are texts of their own; an empty table gives no rows.
If no row is for training, every word is unknown. Texts may be of any length (a block of tokens holds at
least one); other columns are not read.
"""

from __future__ import annotations

import os
import tempfile
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SPACE_SPLIT, U64, by_batches, by_group, hash_words, lower_ascii, materialise, mix64, table, text_chunks

ADD = 0.1
ORDER = 3  # longest n-gram
DECAY = 0.01  # weight of a count against that of the next longer context
MU = 1.0  # weight of the word's own probability
END = U64(0x5D0E4D7A3C2B1A09)  # hash of the end token
START = U64(0x71C9F00DBAADBEEF)  # hash of the context before the first token
SHARD_TOKENS = 1 << 21
BLOCK_TOKENS = 1 << 20
HOT_PER_SHARD = 4


# ---- Elias-Fano -------------------------------------------------------------------------------


def pack_bits(values: np.ndarray, width: int) -> np.ndarray:
    """The low `width` bits of each value, one after the other; 9 spare bytes, as readers look ahead."""
    step = 1 << 16
    out = []
    for i in range(0, len(values) if width else 0, step):
        bits = np.unpackbits(values[i : i + step].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, count=width, bitorder="little")
        out.append(np.packbits(bits.ravel(), bitorder="little"))
    return np.concatenate([*out, np.zeros(9, np.uint8)])


def read_bits(packed: np.ndarray, width: int, i: np.ndarray) -> np.ndarray:
    """Values of pack_bits at the places i."""
    if not width:
        return np.zeros(len(i), np.int64)
    bit = i * width
    byte, shift = bit >> 3, (bit & 7).astype(np.uint64)
    word = np.zeros(len(i), np.uint64)
    for k in range(min(8, (width + 14) // 8)):
        word |= packed[byte + k].astype(np.uint64) << U64(8 * k)
    word >>= shift
    if width > 57:  # may reach into a ninth byte
        word |= np.where(shift > 0, packed[byte + 8].astype(np.uint64) << ((U64(64) - shift) & U64(63)), U64(0))
    return (word & U64((1 << width) - 1)).astype(np.int64)


class EliasFano:
    """Ascending integers below `universe`: low bits packed, high bits in unary."""

    def __init__(self, values: np.ndarray, universe: int):
        self.n = n = len(values)
        self.low_bits = low = self.width(n, universe)
        high = (values >> low).astype(np.int64)
        bits = np.zeros(n + (int(high[-1]) if n else 0) + 1, np.uint8)
        bits[high + np.arange(n)] = 1
        self.high = np.packbits(bits, bitorder="little")
        self.low = pack_bits(values, low)
        self._index()

    @staticmethod
    def width(n: int, universe: int) -> int:
        return max(0, int(np.floor(np.log2(max(universe, 1) / n)))) if n else 0

    @classmethod
    def mapped(cls, n: int, low_bits: int, high: np.ndarray, low: np.ndarray) -> EliasFano:
        self = cls.__new__(cls)
        self.n, self.low_bits, self.high, self.low = n, low_bits, high, low
        self._index()
        return self

    def _index(self) -> None:
        """Ones before each 64-bit word of the high bits: the samples for select."""
        pad = np.zeros(-(-len(self.high) // 8) * 8, np.uint8)
        pad[: len(self.high)] = self.high
        self.words = pad.view(np.uint64)
        ones = np.bitwise_count(self.words).astype(np.int64)
        self.ones_before = np.concatenate([[0], np.cumsum(ones)])
        self.zeros_before = np.arange(len(self.ones_before)) * 64 - self.ones_before

    def _select(self, rank: np.ndarray, before: np.ndarray, flip: bool) -> np.ndarray:
        """Positions of the one (or zero) bits of the given ranks."""
        w = np.searchsorted(before, rank, side="right") - 1
        left = rank - before[w]
        word = self.words[w] ^ (U64(0xFFFFFFFFFFFFFFFF) if flip else U64(0))
        at = w * 64
        for width in (32, 16, 8, 4, 2, 1):  # halve the word towards the bit of that rank
            mask = U64((1 << width) - 1)
            lower = np.bitwise_count(word & mask).astype(np.int64)
            right = left >= lower
            left = left - np.where(right, lower, 0)
            word = np.where(right, word >> U64(width), word & mask)
            at = at + np.where(right, width, 0)
        return at

    def lows(self, i: np.ndarray) -> np.ndarray:
        return read_bits(self.low, self.low_bits, i)

    def get(self, i: np.ndarray) -> np.ndarray:
        return (self._select(i, self.ones_before, False) - i) << self.low_bits | self.lows(i)

    def successor(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Index of the first value >= x and that value (index n and -1 if there is none)."""
        high, low = x >> self.low_bits, x & ((1 << self.low_bits) - 1)
        zeros = int(self.zeros_before[-1])

        def ones_until(h):
            """How many values have a high part below h: the ones before the zero that ends h - 1."""
            at = self._select(np.clip(h - 1, 0, max(zeros - 1, 0)), self.zeros_before, True) + 1 - h
            return np.where(h <= 0, 0, np.where(h > zeros, self.n, np.minimum(at, self.n)))

        # values of one high part differ in their low bits only: halve that run, reading low bits alone
        lo, last = ones_until(high), ones_until(high + 1)
        hi = last.copy()
        todo = np.flatnonzero(lo < hi)
        while len(todo):
            mid = (lo[todo] + hi[todo]) >> 1
            less = self.lows(mid) < low[todo]
            lo[todo] = np.where(less, mid + 1, lo[todo])
            hi[todo] = np.where(less, hi[todo], mid)
            todo = todo[lo[todo] < hi[todo]]
        value = np.full(len(x), -1, np.int64)
        inside = lo < last
        value[inside] = high[inside] << self.low_bits | self.lows(lo[inside])
        after = np.flatnonzero(~inside & (lo < self.n))
        value[after] = self.get(lo[after])
        return lo, value

    def all(self) -> np.ndarray:
        ones = np.flatnonzero(np.unpackbits(self.high, bitorder="little"))
        i = np.arange(self.n)
        return (ones - i) << self.low_bits | self.lows(i)

    def find(self, x: np.ndarray) -> np.ndarray:
        """Index of each value, -1 where it is missing."""
        if not self.n:
            return np.full(len(x), -1, np.int64)
        i, value = self.successor(x)
        return np.where(value == x, i, -1)


# ---- the trie of one shard --------------------------------------------------------------------


class Quantiser:
    """Log probabilities to 16 bits: even steps between the least and the greatest."""

    def __init__(self, values: np.ndarray):
        self.lo = float(values.min()) if len(values) else 0.0
        self.step = (float(values.max()) - self.lo) / 65535 if len(values) else 0.0

    def pack(self, values: np.ndarray) -> np.ndarray:
        return np.round((values - self.lo) / self.step).astype(np.uint16) if self.step else np.zeros(len(values), np.uint16)

    def unpack(self, codes: np.ndarray) -> np.ndarray:
        return self.lo + self.step * codes


def bits_for(n: int) -> int:
    """Bits that the numbers below n take."""
    return int(n - 1).bit_length()


def key63(hashes: np.ndarray) -> np.ndarray:
    """63 bits of hashes, in the same order, as Elias-Fano takes them."""
    return (hashes >> U64(1)).astype(np.int64)


def ascending_to_bytes(keys: np.ndarray) -> bytes:
    packed = EliasFano(keys, 1 << 63)
    return np.array([packed.n, len(packed.high)], np.int64).tobytes() + packed.high.tobytes() + packed.low.tobytes()


def ascending_from(data) -> np.ndarray:
    n, high = np.frombuffer(data, np.int64, 2).tolist()
    rest = np.frombuffer(data, np.uint8)[16:]
    return EliasFano.mapped(n, EliasFano.width(n, 1 << 63), rest[:high], rest[high:]).all()


def level_weights(order: int, decay: float) -> list[float]:
    """A_1 .. A_(n-1): what a count of an n-gram with so many words of context weighs."""
    return [decay ** (order - 1 - k) for k in range(1, order)]


class NgramTrie:
    """Words, and below each the words seen 1, 2, ... before it, with quantised log10 terms and weights."""

    def __init__(self, words, counts, contexts, levels, log_total: float, mu: float = MU, decay: float = DECAY, add: float = ADD):
        """words, contexts: sorted keys of key63; counts: of the words; levels: (parent, rank of the context word, count), sorted."""
        self.vocabulary, self.contexts = (EliasFano(keys, 1 << 63) for keys in (words, contexts))
        self.width = max(1, len(contexts))
        self.pointers, self.children = [], []
        scale = level_weights(len(levels) + 1, decay)
        above, below, n = mu * 10.0 ** (np.log10(counts + add) - log_total), mu + scale[0] * counts, len(words)
        terms, weights = [np.log10(above)], [-np.log10(below)]
        for k, (parent, rank, count) in enumerate(levels):
            self.pointers.append(EliasFano(np.searchsorted(parent, np.arange(n + 1)).astype(np.int64), len(parent) + 1))
            self.children.append(EliasFano(parent * self.width + rank, max(1, n * self.width)))
            above, n = above[parent] + scale[k] * count, len(parent)
            terms.append(np.log10(above))
            if k + 1 < len(levels):  # the longest n-grams are no context
                below = below[parent] + scale[k + 1] * count
                weights.append(-np.log10(below))
        self.quant = [Quantiser(x) for x in terms + weights]
        self.codes = [q.pack(x) for q, x in zip(self.quant, terms + weights, strict=True)]
        self.order = len(terms)

    def memory_map(self, folder: str) -> str:
        """Move the levels to a file and map them; returns its path (the caller removes it)."""
        packed = [self.vocabulary, self.contexts, *self.pointers, *self.children]
        fd, path = tempfile.mkstemp(suffix=".trie", dir=folder)
        at, places = 0, []
        with os.fdopen(fd, "wb") as f:
            for p in [x for e in packed for x in (e.high, e.low)] + self.codes:
                pad = -at % 8
                f.write(b"\0" * pad + np.ascontiguousarray(p).tobytes())
                places.append((at + pad, p.dtype, len(p)))
                at += pad + p.nbytes
        whole = np.memmap(path, np.uint8, "r")
        m = [np.frombuffer(whole, t, n, o) if n else np.zeros(0, t) for o, t, n in places]
        mapped = [EliasFano.mapped(e.n, e.low_bits, m[2 * i], m[2 * i + 1]) for i, e in enumerate(packed)]
        self.vocabulary, self.contexts = mapped[:2]
        self.pointers, self.children = mapped[2 : 1 + self.order], mapped[1 + self.order :]
        self.codes = m[2 * len(packed) :]
        return path

    def nodes(self, words: np.ndarray) -> np.ndarray:
        """Level-1 node of each word, -1 if unseen."""
        return self.vocabulary.find(words)

    def ranks(self, words: np.ndarray) -> np.ndarray:
        """Rank of each word among the contexts, -1 if it is none."""
        return self.contexts.find(words)

    def below(self, level: int, node: np.ndarray, rank: np.ndarray) -> np.ndarray:
        """The child at level + 1 of each node of a level (from 1) by the rank of its context word; -1 if none."""
        out = np.full(len(node), -1, np.int64)
        pointers, children = self.pointers[level - 1], self.children[level - 1]
        if not children.n:
            return out
        for lo in range(0, len(node), 1 << 15):  # runs that stay in the processor's cache
            part = slice(lo, lo + (1 << 15))
            at = np.flatnonzero((node[part] >= 0) & (rank[part] >= 0)) + lo
            parents, back = np.unique(node[at], return_inverse=True)
            begin, end = pointers.get(parents)[back], pointers.get(parents + 1)[back]
            # the successor, among the node's children, of the context word's rank
            x = node[at] * self.width + rank[at]
            i, value = children.successor(x)
            hit = (value == x) & (i >= begin) & (i < end)
            out[at[hit]] = i[hit]
        return out

    def term(self, level: int, node: np.ndarray) -> np.ndarray:
        """log10 of the numerator at the nodes of a level."""
        return self.quant[level - 1].unpack(self.codes[level - 1][node])

    def weight(self, level: int, node: np.ndarray) -> np.ndarray:
        """log10 of 1 / denominator of the context that the nodes of a level (below the order) stand for."""
        return self.quant[self.order + level - 1].unpack(self.codes[self.order + level - 1][node])


# ---- the distributed model --------------------------------------------------------------------


def held_out(doc_id: pa.Array, folds: int) -> np.ndarray:
    """crc32 of the id as text, modulo folds, is 0; a null id is not held out."""
    return np.fromiter((i is not None and zlib.crc32(str(i).encode()) % folds == 0 for i in doc_id.to_pylist()), bool, len(doc_id))


def _token_rows(data, offsets):
    """Words (the end token is one) and where each row's tokens begin."""
    words, at = hash_words(lower_ascii(data), offsets, SPACE_SPLIT)
    n = len(offsets) - 1
    row_at = at + np.arange(n + 1)
    w = np.full(len(words) + n, END, np.uint64)
    body = np.ones(len(w), bool)
    body[row_at[1:] - 1] = False
    w[body] = words
    return w, row_at


def word_counts(docs: DataFrame, folds: int) -> DataFrame:
    """Training counts of words: (w long, c long), w the hash's bits."""

    def count(batches):
        kept, held = [], 0

        def flush():
            h = np.concatenate([k[0] for k in kept])
            c = np.concatenate([k[1] for k in kept])
            w, back = np.unique(h, return_inverse=True)
            total = np.bincount(back, c, len(w)).astype(np.int64)
            return pa.RecordBatch.from_arrays([pa.array(w.view(np.int64)), pa.array(total)], names=["w", "c"])

        for b in batches:
            out = held_out(b.column(0), folds)
            for first, data, offsets in text_chunks(b.column(1)):
                w, at = _token_rows(data, offsets)
                train = np.repeat(~out[first : first + len(offsets) - 1], np.diff(at))
                kept.append(np.unique(w[train], return_counts=True))
                held += len(kept[-1][0])
                if held > 1_000_000:
                    yield flush()
                    kept, held = [], 0
        if kept:
            yield flush()

    return docs.mapInArrow(by_batches(count), "w long, c long").groupBy("w").agg(F.sum("c").alias("c"))


SCORE_SCHEMA = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def score_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", folds: int = 10, order: int = ORDER, mu: float = MU, decay: float = DECAY) -> DataFrame:
    """Scores of all texts by a model of the texts that are not held out."""
    if order < 2:
        raise ValueError("the order is 2 at least")
    spark = docs.sparkSession
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    counts = materialise(word_counts(docs, folds), "lm-words")
    n, v = counts.agg(F.sum("c"), F.count("*")).first()
    n, v = int(n or 0), int(v or 0)
    shards = max(1, -(-n // SHARD_TOKENS))
    limit = max(1, n // (shards * HOT_PER_SHARD))
    # fewer than HOT_PER_SHARD words per shard can be above the limit, whatever the input
    hot = sorted(((r["w"], r["c"]) for r in counts.where(F.col("c") > limit).toLocalIterator()), key=lambda x: np.uint64(x[0] & (2**64 - 1))) if shards > 1 else []
    hot_words = np.array([w for w, _ in hot], np.int64).view(np.uint64)
    hot_counts = np.array([c for _, c in hot], np.int64)
    log_total = float(np.log10(n + ADD * (v + 1)))
    told = spark.sparkContext.broadcast((hot_words, hot_counts))

    def shard_of(w, u):
        hw, hc = told.value
        s = w
        if len(hw):
            i = np.minimum(np.searchsorted(hw, w), len(hw) - 1)
            split = hw[i] == w
            s = np.where(split, mix64(w ^ mix64(u)), w)
        return (mix64(s) % U64(shards)).astype(np.int64)

    def blocks(batches):
        """Packed tokens by (block, shard); the first row of a block also carries its documents."""
        from pyspark import TaskContext

        number = TaskContext.get().partitionId() << 24
        parts, held, base = [], 0, 0

        def pack(number):
            w, doc, out, n_tokens = (np.concatenate([p[i] for p in parts]) for i in range(4))
            ids = pa.concat_arrays([p[4] for p in parts])
            # the words before each token, nearest first, as ranks among the block's words
            names, rank = np.unique(np.append(w, START), return_inverse=True)
            start = np.cumsum(n_tokens) - n_tokens
            before = np.empty((order - 1, len(w)), np.int32)
            for k in range(order - 1):
                before[k, 1:] = (before[k - 1] if k else rank[:-1])[:-1]
                before[k, start] = rank[-1]
            s = shard_of(w, names[before[0]])
            # by shard, and equal words side by side
            line = np.argsort(s.astype(np.uint64) << U64(40) | w >> U64(24))
            s, w, before, doc = s[line], w[line], before[:, line], doc[line]
            cut = np.searchsorted(s, np.arange(shards + 1))
            cols = [[] for _ in range(9)]
            docs_of_block = np.stack([ids.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64), n_tokens, out | np.asarray(ids.is_null()) * 2], 1).tobytes()
            for k in np.flatnonzero(np.diff(cut)).tolist():
                lo, hi = cut[k], cut[k + 1]
                run = np.flatnonzero(np.concatenate([[True], w[lo + 1 : hi] != w[lo : hi - 1]]))
                own, local = np.unique(doc[lo:hi], return_inverse=True)
                used, place = np.unique(before[:, lo:hi], return_inverse=True)
                times = np.diff(np.append(run, hi - lo))
                # run lengths in 16 bits; the few longer ones are split, as runs of one word may be
                long = np.maximum(1, -(-times // 65535))
                words = np.repeat(w[lo:hi][run], long)
                times = np.where(np.arange(len(words)) + 1 == np.repeat(np.cumsum(long), long), np.repeat(times - (long - 1) * 65535, long), 65535)
                row = (number, k, words.tobytes(), times.astype(np.uint16).tobytes(), ascending_to_bytes(key63(names[used])), pack_bits(place.ravel(), bits_for(len(used))).tobytes(), pack_bits(local, bits_for(len(own))).tobytes(), (own << 1 | out[own]).astype(np.uint32).tobytes(), docs_of_block)
                docs_of_block = b""
                for c, x in zip(cols, row, strict=True):
                    c.append(x)
            kinds = [pa.int64(), pa.int32()] + [pa.binary()] * 7
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["block", "shard", "w", "n", "c", "u", "d", "own", "docs"])

        for b in batches:
            out = held_out(b.column(0), folds).astype(np.int64)
            for first, data, offsets in text_chunks(b.column(1)):
                w, at = _token_rows(data, offsets)
                n_rows = len(offsets) - 1
                parts.append((w, base + np.repeat(np.arange(n_rows), np.diff(at)), out[first : first + n_rows], np.diff(at), b.column(0).slice(first, n_rows)))
                base += n_rows
                held += len(w)
                if held >= BLOCK_TOKENS:
                    yield pack(number)
                    parts, held, base, number = [], 0, 0, number + 1
        if parts:
            yield pack(number)

    def score_shard(tbl: pa.Table) -> pa.Table:
        ws, runs, names, places, ds, own, at, n_names = [], [], [], [], [], [], [0], 0
        for r in range(tbl.num_rows):
            get = lambda c, t, r=r: np.frombuffer(tbl.column(c)[r].as_buffer(), t)
            mine = get("own", np.uint32)
            ws.append(get("w", np.uint64))
            runs.append(get("n", np.uint16))
            names.append(ascending_from(tbl.column("c")[r].as_buffer()))
            n = int(runs[-1].sum(dtype=np.int64))
            place = read_bits(get("u", np.uint8), bits_for(len(names[-1])), np.arange(n * (order - 1)))
            places.append(place.astype(np.int32).reshape(order - 1, n) + np.int32(n_names))
            n_names += len(names[-1])
            ds.append(read_bits(get("d", np.uint8), bits_for(len(mine)), np.arange(n)).astype(np.int32) + np.int32(at[-1]))
            own.append(mine)
            at.append(at[-1] + len(mine))
        words, rank = np.unique(np.concatenate(ws), return_inverse=True)
        node = np.repeat(rank, np.concatenate(runs))
        names, rank = np.unique(np.concatenate(names), return_inverse=True)
        del ws, runs
        # level by level, the distinct n-grams (node of the shorter one, rank of the word before it) and each token's
        grams = []
        for k in range(order - 1):
            key = node * len(names)
            key += rank[np.concatenate([p[k] for p in places])]
            key, node = np.unique(key, return_inverse=True)
            grams.append(np.divmod(key, len(names)))
        del key, places
        d = np.concatenate(ds)
        out = np.concatenate(own) & 1
        counts = [np.bincount(node, out[d] == 0, len(grams[-1][0]))]
        for (parent, _), n_above in zip(grams[::-1], [*(len(g[0]) for g in grams[-2::-1]), len(words)], strict=True):
            counts.append(np.bincount(parent, counts[-1], n_above))
        count, *counts = counts[::-1]
        if len(hw := told.value[0]):
            i = np.minimum(np.searchsorted(hw, words), len(hw) - 1)
            count = np.where(hw[i] == words, told.value[1][i], count)
        stored = [c > 0 for c in (count, *counts)]
        used = np.zeros(len(names), bool)
        for (_, r), s in zip(grams, stored[1:], strict=True):
            used[r[s]] = True
        index = [np.cumsum(x) - 1 for x in (used, *stored)]
        levels = [(index[k + 1][p[s]], index[0][r[s]], c[s]) for k, ((p, r), s, c) in enumerate(zip(grams, stored[1:], counts, strict=True))]
        trie = NgramTrie(key63(words[stored[0]]), count[stored[0]], names[used], levels, log_total, mu, decay)
        del levels, index, counts
        path = trie.memory_map(tempfile.gettempdir())
        try:
            found, rank_of = trie.nodes(key63(words)), trie.ranks(names)
            known = found >= 0
            base = np.log10(np.where(known, count, 0) + ADD) - log_total
            term, weight = np.log10(mu) + base, np.full(len(words), -np.log10(mu))
            term[known], weight[known] = trie.term(1, found[known]), trie.weight(1, found[known])
            ends = words == END  # nothing follows the end
            for k, (parent, r) in enumerate(grams, 1):
                found = trie.below(k, found[parent], rank_of[r])
                known, base, ends, term, weight = known[parent], base[parent], ends[parent], term[parent], weight[parent]
                hit = np.flatnonzero(found >= 0)
                term[hit] = trie.term(k + 1, found[hit])
                if k + 1 < order:
                    weight[hit] = trie.weight(k + 1, found[hit])
        finally:
            os.unlink(path)
        weight[ends] = 0.0
        spread = lambda x: np.bincount(d, x[node], at[-1])
        n_known, base, score = spread(known.astype(np.float64)), spread(base), spread(term + weight)
        n_known = n_known.astype(np.uint16 if n_known.max() < 65536 else np.uint32)
        cols = [[x[lo:hi].tobytes() for lo, hi in zip(at[:-1], at[1:], strict=True)] for x in (np.concatenate(own) >> 1, n_known, base, score.astype(np.float32))]
        return pa.table([tbl.column("block"), tbl.column("docs"), *(pa.array(c, pa.binary()) for c in cols)], names=["block", "docs", "own", "known", "base", "score"])

    texts = counts.where(F.col("w") == int(END.view(np.int64))).agg(F.sum("c")).first()[0] or 0
    start_weight = -float(np.log10(sum(level_weights(order, decay)) * texts + mu))

    def merge(tbl: pa.Table) -> pa.Table:
        """All shards' sums of one block of documents."""
        docs = next(np.frombuffer(x.as_buffer(), np.int64) for x in tbl.column("docs") if len(x.as_buffer())).reshape(-1, 3)
        known, base, score = np.zeros(len(docs)), np.zeros(len(docs)), np.full(len(docs), start_weight)
        for r in range(tbl.num_rows):
            own = np.frombuffer(tbl.column("own")[r].as_buffer(), np.uint32)
            known[own] += np.frombuffer(tbl.column("known")[r].as_buffer(), np.uint16 if len(tbl.column("known")[r].as_buffer()) == 2 * len(own) else np.uint32)
            base[own] += np.frombuffer(tbl.column("base")[r].as_buffer(), np.float64)
            score[own] += np.frombuffer(tbl.column("score")[r].as_buffer(), np.float32)
        return pa.table({
            "doc_id": pa.array(docs[:, 0], mask=docs[:, 2] >= 2), "held_out": docs[:, 2] % 2 == 1, "n_tokens": docs[:, 1], "n_known": known.astype(np.int64),
            "train_tokens": np.full(len(docs), n), "base_score": base, "score": score,
        })

    packed = docs.mapInArrow(by_batches(blocks), "block long, shard int, w binary, n binary, c binary, u binary, d binary, own binary, docs binary")
    sums = packed.groupBy("shard").applyInArrow(by_group(score_shard), "block long, docs binary, own binary, known binary, base binary, score binary")
    return sums.groupBy("block").applyInArrow(by_group(merge), SCORE_SCHEMA)


def query(spark, sf_dir: str) -> DataFrame:
    return score_documents(table(spark, sf_dir, "documents"))
