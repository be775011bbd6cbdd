"""Helpers that the operators share: tables, the shared folder, and vectorised word hashing."""

from __future__ import annotations

import ctypes
import os
import tempfile
import time
import uuid
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

U64 = np.uint64
CHUNK_BYTES = 1 << 20  # text bytes that one round of array work looks at
NAMES_BYTES = 32 << 20  # of file names, to be broadcast
GONE_STRETCHES = 8192  # of row keys, to be broadcast as bitmaps of 4 KB
BATCH_BYTES = 8 << 20  # bytes of an Arrow batch, unless one row is longer


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a local one only where the session names none."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    own = os.path.join(tempfile.gettempdir(), f"shared-{spark.sparkContext.applicationId}")
    os.makedirs(own, exist_ok=True)
    return f"file://{own}"


def new_folder(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


@contextmanager
def arrow_batches(spark: SparkSession, limit: int = BATCH_BYTES):
    """Batches between the JVM and Python of at most so many bytes, for what is planned inside."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(key, None)
    spark.conf.set(key, str(limit))
    try:
        yield
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write df to the shared folder and read it back, so that a lost executor costs no recomputation."""
    spark = df.sparkSession
    path = new_folder(spark, tag)
    with arrow_batches(spark):
        df.write.parquet(path)
    kept = spark.read.schema(df.schema).parquet(path)
    kept.kept_at = path
    return kept


def discard(spark: SparkSession, *tables: DataFrame | None) -> None:
    """Delete tables of materialise that nothing reads any more, and shuffle files that no plan holds.

    Shuffle files go when the driver's JVM notices that their plans are gone, which it otherwise does
    only when its own memory runs short.
    """
    jvm = spark.sparkContext._jvm
    for path in (t.kept_at for t in tables if t is not None):
        place = jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)
    jvm.System.gc()


def collect_garbage(spark: SparkSession) -> None:
    """Let the executors' JVMs give back the heap that a finished step no longer uses.

    A heap that has grown stays so, and with it less is left for the Python workers of the next step. The
    tasks go where Spark puts them: an executor that gets none keeps its heap.
    """
    tasks = spark.sparkContext.defaultParallelism
    spark.range(0, tasks, 1, tasks).select(F.expr("java_method('java.lang.System', 'gc')").alias("done")).collect()


def row_keys(docs: DataFrame, key: str = "row_key") -> DataFrame:
    """The rows with a key of each row's own (long), the same whenever the frame is read.

    A plain scan of files gives them by file and place in the file, so nothing is copied; the numbers of
    the files are broadcast, if their names take at most NAMES_BYTES. Any other plan is written down first.
    """
    if docs._jdf.queryExecution().analyzed().getClass().getSimpleName() == "LogicalRelation":
        rows = docs.select(*docs.columns, F.col("_metadata.file_path").alias("__file"), F.col("_metadata.row_index").alias("__row"))
        names, held = [], 0
        for r in rows.select("__file").distinct().toLocalIterator():
            names.append(r[0])
            held += len(r[0])
            if held > NAMES_BYTES:
                break
        else:
            numbers = docs.sparkSession.createDataFrame(list(enumerate(sorted(names))), "__number long, __name string")
            return rows.join(F.broadcast(numbers), rows["__file"] == numbers["__name"]).select(*docs.columns, (F.shiftleft("__number", 40) + F.col("__row")).alias(key))
    return materialise(docs.select(*docs.columns, F.monotonically_increasing_id().alias(key)), "keyed-rows")


def without(rows: DataFrame, gone: DataFrame, key: str = "row_key") -> DataFrame:
    """The rows whose key (long, of row_keys) is not in `gone`, without a shuffle of the rows.

    A key goes as one bit of its stretch of 32,768 keys. Up to GONE_STRETCHES stretches that hold any are
    broadcast, 4 KB each; of more, the keys are joined with the rows.
    """
    place = F.expr(f"shiftright(`{key}`, 15)")
    gone = materialise(gone.select(key), "gone-keys")
    bits = gone.groupBy(place.alias("__stretch")).agg(F.expr(f"bitmap_construct_agg(`{key}` & 32767)").alias("__bits"))
    bits = materialise(bits, "gone-bits")
    if bits.count() > GONE_STRETCHES:
        return rows.join(gone, key, "left_anti").select(*rows.columns)
    byte = F.expr(f"cast(conv(hex(substring(__bits, cast(shiftright(`{key}` & 32767, 3) as int) + 1, 1)), 16, 10) as int)")
    hit = F.expr(f"cast(`{key}` & 7 as int)")
    kept = rows.join(F.broadcast(bits), place == bits["__stretch"], "left")
    return kept.where(F.col("__bits").isNull() | (F.getbit(byte, hit) == 0)).select(*rows.columns)


# ---- memory of Python workers ---------------------------------------------------------------

_released = [0.0]
HEAP_ARRAY = 4 << 20  # larger arrays get pages of their own, which go back as soon as they are freed


def _libc(call: str, *args) -> None:
    try:
        getattr(ctypes.CDLL(None), call)(*args)
    except AttributeError:  # another C library than glibc
        pass


def release(pause: float = 0.0) -> None:
    """Give free heap pages back to the system, unless that was done within `pause` seconds.

    Workers live on from task to task; the allocators would keep the largest amount ever used.
    """
    if time.monotonic() - _released[0] >= pause:
        if not _released[0]:
            _libc("mallopt", -3, HEAP_ARRAY)  # M_MMAP_THRESHOLD
        pa.default_memory_pool().release_unused()
        _libc("malloc_trim", 0)
        _released[0] = time.monotonic()


def by_batches(work):
    """A function for mapInArrow that leaves no free memory with its worker."""

    def run(batches):
        release(0.5)
        try:
            for out in work(batches):
                yield out
                del out
                release(0.5)
        finally:
            release()

    return run


def by_group(work):
    """The same for applyInArrow."""

    def run(group):
        release(0.5)
        try:
            return work(group)
        finally:
            release(0.5)

    return run


# ---- vectorised text work -------------------------------------------------------------------

_rng = np.random.default_rng(20240229)
_BYTE = _rng.integers(1, 2**63, 256, dtype=np.uint64) * U64(2) + U64(1)
_BASE = U64(0x9E3779B97F4A7C15)
_BASE_INV = U64(pow(0x9E3779B97F4A7C15, -1, 2**64))
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}

SPACE_SPLIT = np.ones(256, dtype=bool)  # word bytes when words are runs of non-blank bytes
SPACE_SPLIT[[0x20, *range(0x09, 0x0E)]] = False
ALNUM = np.zeros(256, dtype=bool)  # word bytes when words are ASCII letters, digits and all else beyond ASCII
ALNUM[[*range(0x30, 0x3A), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit words."""
    x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


def _power_table(n: int) -> tuple[np.ndarray, np.ndarray]:
    size = max(CHUNK_BYTES, 1 << int(n - 1).bit_length() if n > 1 else 1)
    if size not in _powers:
        if size > CHUNK_BYTES:  # a huge text: keep only the usual table beside it
            _powers.clear()
        up = np.full(size, _BASE, dtype=np.uint64)
        down = np.full(size, _BASE_INV, dtype=np.uint64)
        up[0] = down[0] = 1
        _powers[size] = (np.multiply.accumulate(up), np.multiply.accumulate(down))
    return _powers[size]


def text_chunks(arr: pa.Array | pa.ChunkedArray, limit: int = CHUNK_BYTES):
    """Yield (first row, bytes, offsets) for runs of rows of at most `limit` bytes, or one longer row.

    A null text is an empty one.
    """
    if isinstance(arr, pa.ChunkedArray):
        arr = arr.combine_chunks() if arr.num_chunks != 1 else arr.chunk(0)
    arr = arr.cast(pa.large_binary())
    if arr.null_count:
        arr = arr.fill_null(b"")
    if not len(arr):
        return
    _, off, data = arr.buffers()
    off = np.frombuffer(off, np.int64)[arr.offset : arr.offset + len(arr) + 1]
    whole = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    row = 0
    while row < len(arr):
        end = int(np.searchsorted(off, off[row] + limit, side="right")) - 1
        end = min(len(arr), max(end, row + 1))
        yield row, whole[off[row] : off[end]], off[row : end + 1] - off[row]
        row = end


def lower_ascii(data: np.ndarray) -> np.ndarray:
    return np.frombuffer(data.tobytes().lower(), np.uint8)


def word_spans(data: np.ndarray, offsets: np.ndarray, is_word: np.ndarray):
    """Starts and ends of words, and where each row's words begin in them."""
    w = is_word[data]
    if not len(w):
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(len(offsets), np.int64)
    before, after = np.empty_like(w), np.empty_like(w)
    before[1:], after[:-1] = w[:-1], w[1:]
    firsts = offsets[:-1][offsets[:-1] < offsets[1:]]
    before[firsts] = False
    after[-1] = False
    after[firsts[1:] - 1] = False
    starts = np.flatnonzero(w & ~before)
    ends = np.flatnonzero(w & ~after) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def hash_spans(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of data[starts:ends]; equal bytes give equal hashes wherever they stand."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    up, down = _power_table(len(data))
    sums = np.empty(len(data) + 1, np.uint64)
    sums[0] = 0
    v = _BYTE[data]
    v *= up[: len(data)]
    np.cumsum(v, out=sums[1:])
    h = (sums[ends] - sums[starts]) * down[starts]
    return mix64(h ^ ((ends - starts).astype(np.uint64) * U64(0xD6E8FEB86659FD93)))


def hash_words(data, offsets, is_word):
    """(hashes of all words in order, where each row's words begin)."""
    starts, ends, at = word_spans(data, offsets, is_word)
    return hash_spans(data, starts, ends), at


def ragged(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Indices starts[0], starts[0]+1, ..., for each run of `counts` items."""
    total = int(counts.sum())
    if not total:
        return np.zeros(0, np.int64)
    ends = np.cumsum(counts)
    return np.arange(total) + np.repeat(starts - (ends - counts), counts)


def shingle_hashes(words: np.ndarray, at: np.ndarray, k: int):
    """Hashes of the k-word shingles of each row; of fewer words, the whole sequence makes one.

    Returns (hashes, where each row's shingles begin); repeats are kept.
    """
    n = np.diff(at)
    count = np.where(n >= k, n - k + 1, (n > 0).astype(np.int64))
    out_at = np.concatenate([[0], np.cumsum(count)])
    first = ragged(at[:-1], count)
    width = np.repeat(np.minimum(n, k), count)
    h = width.astype(np.uint64) * U64(0xA24BAED4963EE407)
    short = bool((width < k).any())
    for j in range(k):
        part = mix64(words[np.minimum(first + j, max(len(words) - 1, 0))] + U64((j + 1) * int(_BASE) % 2**64)) if len(first) else h
        h = h * U64(0x9FB21C651E98DF25) + (np.where(width > j, part, U64(0)) if short else part)
    return mix64(h), out_at
