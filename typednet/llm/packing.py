"""Cost-balanced packing of tokenised documents into training sequences.

One pass, no shuffle: a task tokenises its documents and packs them group by group (a group is at
most GROUP_TOKENS tokens, or one longer document). The cost of a piece of n tokens is estimated as
LINEAR * n + QUADRATIC * n**2. Pieces go in descending order of cost to the sequence of lowest cost
that has room; a piece that fits nowhere is cut at the room of the lowest-cost sequence. The last
sequences of a group have powers of two as lengths, so that nothing is padded.

Tokens of blank-separated words do not depend on their neighbours under this tokenizer, so each
distinct word is tokenised once per worker and found again by its 64-bit hash.

Defined results: a null or empty text is its end token alone; a null id stays null; repeated rows are
documents of their own; an empty table gives no rows. Sequence ids are unique, not gapless.
"""

from __future__ import annotations

import heapq
import os
import zlib
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import CHUNK_BYTES, SPACE_SPLIT, by_batches, hash_spans, ragged, release, table, text_chunks, word_spans

CAPACITY = 4096
END_ID = 2
GROUP_TOKENS = 1 << 22
ENCODE_BYTES = CHUNK_BYTES  # text bytes encoded at once
LEARN_WORDS = 4096  # words whose encodings, large objects, exist at once
CACHE_WORDS = 1_000_000  # distinct words that a worker keeps; beyond it the memory starts anew
LINEAR = 1.0
QUADRATIC = 1.0 / 2048  # attention's share: at 2048 tokens as dear as everything linear

SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def default_tokenizer() -> str:
    from typednet import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


@dataclass
class WordTokens:
    """Token ids of words, each distinct word tokenised once."""

    path: str
    keys: np.ndarray = field(default_factory=lambda: np.zeros(0, np.uint64))  # sorted hashes
    at: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))  # where their ids begin
    count: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    ids: np.ndarray = field(default_factory=lambda: np.zeros(0, np.uint32))

    def __post_init__(self):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # one thread per task
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(self.path)

    def _find(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if not len(self.keys):
            return np.zeros(len(hashes), np.int64), np.zeros(len(hashes), bool)
        i = np.minimum(np.searchsorted(self.keys, hashes), len(self.keys) - 1)
        return i, self.keys[i] == hashes

    def encode(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all rows, each row followed by the end id, and where each row's ids begin."""
        starts, ends, at = word_spans(data, offsets, SPACE_SPLIT)
        distinct, first, back = np.unique(hash_spans(data, starts, ends), return_index=True, return_inverse=True)
        _, known = self._find(distinct)
        if not known.all():
            raw = data.tobytes()
            new = np.flatnonzero(~known)
            if len(new) + len(self.keys) > CACHE_WORDS:  # start anew with all words of this chunk
                self.keys, self.at, self.count, self.ids = self.keys[:0], self.at[:0], self.count[:0], self.ids[:0]
                new = np.arange(len(distinct))
            self._learn(distinct[new], [raw[starts[k] : ends[k]].decode("utf-8", "replace") for k in first[new]])
        pos, _ = self._find(distinct)
        begin, count = self.at[pos][back], self.count[pos][back]
        # an end id after the last word of each row: rows without words have it alone
        n_rows = len(offsets) - 1
        total_at = np.concatenate([[0], np.cumsum(count)])
        row_at = total_at[at] + np.arange(n_rows + 1)
        out = np.full(int(row_at[-1]), END_ID, np.uint32)
        body = np.ones(len(out), bool)
        body[row_at[1:] - 1] = False
        out[body] = self.ids[ragged(begin, count)]
        return out, row_at

    def _learn(self, hashes, words):
        counts, flats = [], []
        for lo in range(0, len(words), LEARN_WORDS):
            made = [x.ids for x in self.model.encode_batch(words[lo : lo + LEARN_WORDS], add_special_tokens=False)]
            counts.append(np.fromiter(map(len, made), np.int64, len(made)))
            flats.append(np.fromiter((i for x in made for i in x), np.uint32, int(counts[-1].sum())))
        count, flat = np.concatenate(counts), np.concatenate(flats)
        at = len(self.ids) + np.cumsum(count) - count
        keys = np.concatenate([self.keys, hashes])
        order = np.argsort(keys, kind="stable")
        self.keys, self.at, self.count = keys[order], np.concatenate([self.at, at])[order], np.concatenate([self.count, count])[order]
        self.ids = np.concatenate([self.ids, flat])


def cost(n: float) -> float:
    return LINEAR * n + QUADRATIC * n * n


def room_plan(total: int, capacity: int = CAPACITY) -> list[int]:
    """Lengths of the sequences that hold `total` tokens: full ones, then powers of two."""
    rest = total % capacity
    return [capacity] * (total // capacity) + [1 << b for b in range(rest.bit_length() - 1, -1, -1) if rest >> b & 1]


def pack(lengths: np.ndarray, capacity: int = CAPACITY) -> list[tuple[int, int, int, int, int]]:
    """Pieces (document, start, length, sequence, offset) that cover all documents and fill all sequences."""
    rooms = np.array(room_plan(int(lengths.sum()), capacity), np.int64)
    used = np.zeros(len(rooms), np.int64)
    costs = np.zeros(len(rooms))
    out = []

    def put(doc: int, start: int, n: int, seq: int) -> None:
        out.append((doc, start, n, seq, int(used[seq])))
        used[seq] += n
        costs[seq] += cost(n)

    # whole sequences out of long documents, then what is left by descending cost
    queue, seq = [], 0
    for doc, n in enumerate(lengths.tolist()):
        start = 0
        while n - start >= capacity:
            put(doc, start, capacity, seq)
            seq += 1
            start += capacity
        if n > start:
            queue.append((start - n, doc, start))
    heapq.heapify(queue)
    open_at = np.arange(seq, len(rooms))
    open_cost, open_room = costs[open_at].copy(), rooms[open_at].copy()
    while queue:
        neg, doc, start = heapq.heappop(queue)
        n = -neg
        fits = open_room >= n
        if fits.any():
            k = int(np.argmin(np.where(fits, open_cost, np.inf)))
        else:  # cut: the lowest-cost sequence among those with the most room left to give
            k = int(np.argmin(np.where(open_room >= min(n, open_room.max()), open_cost, np.inf)))
        take = int(min(n, open_room[k]))
        put(doc, start, take, int(open_at[k]))
        open_cost[k] += cost(take)
        open_room[k] -= take
        if take < n:
            heapq.heappush(queue, (take - n, doc, start + take))
        if not open_room[k]:
            keep = np.arange(len(open_at)) != k
            open_at, open_cost, open_room = open_at[keep], open_cost[keep], open_room[keep]
    return out


_workers: dict[str, WordTokens] = {}


def _tokens(path: str) -> WordTokens:
    if path not in _workers:
        _workers[path] = WordTokens(path)
    return _workers[path]


def pack_documents(docs: DataFrame, tokenizer: str | None = None, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """One row per piece; with_ids adds the piece's token ids themselves."""
    path = tokenizer or default_tokenizer()
    schema = SCHEMA + (", ids array<int>" if with_ids else "")

    def rows(ids: list, lengths: list, docids: list, serial: int):
        flat, n = np.concatenate(ids), np.concatenate(lengths)
        begin = np.cumsum(n) - n
        pieces = pack(n, capacity)
        doc, start, length, seq, off = (np.array(x, np.int64) for x in zip(*pieces, strict=True))
        lo = begin[doc] + start
        crc = np.fromiter((zlib.crc32(flat[a : a + k].tobytes()) for a, k in zip(lo.tolist(), length.tolist(), strict=True)), np.int64, len(lo))
        ident = pa.concat_arrays(docids).take(pa.array(doc))
        cols = [ident, start, length, crc, n[doc], seq + serial, off]
        names = [x.split()[0] for x in SCHEMA.split(", ")]
        if with_ids:
            cols.append(pa.array([flat[a : a + k].astype(np.int32) for a, k in zip(lo.tolist(), length.tolist(), strict=True)], pa.list_(pa.int32())))
            names.append("ids")
        return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, pa.int64()) for c in cols], names=names), int(seq.max()) + 1

    def work(batches):
        from pyspark import TaskContext

        tokens = _tokens(path)
        serial = TaskContext.get().partitionId() << 40
        ids, lengths, docids, held = [], [], [], 0
        for b in batches:
            doc_id = b.column(0)
            for first, data, offsets in text_chunks(b.column(1), ENCODE_BYTES):
                flat, at = tokens.encode(data, offsets)
                ids.append(flat)
                lengths.append(np.diff(at))
                docids.append(doc_id.slice(first, len(offsets) - 1).take(pa.array(np.arange(len(offsets) - 1))))  # a copy: a slice would keep the batch with its texts
                held += len(flat)
                release(0.5)  # a group takes many chunks
                if held >= GROUP_TOKENS:
                    out, n = rows(ids, lengths, docids, serial)
                    serial += n
                    ids, lengths, docids, held = [], [], [], 0
                    yield out
        if held:
            yield rows(ids, lengths, docids, serial)[0]

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(by_batches(work), schema)


def query(spark, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"))
