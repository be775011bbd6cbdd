"""WARC archives, index first: every record's place is known before any record is read.

Writing: each task writes archive files of bounded size to the shared folder and returns one index
row per record (file, offset, length, url, digest). Only rows of tasks that ended well reach the
index, so files of failed attempts are never looked at. Reading: the selected index rows are sorted
by place, neighbouring byte ranges are joined into one read, and the records are parsed from them.

Of records with equal payloads that of the smallest page_id is a response; the others are revisits,
whose block is the HTTP head alone. Payloads below min_bytes are always responses.

Defined results: a null html is an empty payload; a null url is written as "urn:none"; a row without
a page_id is written as a response of its own and refers to nothing; rows that repeat a page_id with
an equal payload are all responses if it is the smallest; a payload of any length is one record and one
read; extra columns are ignored; an empty table writes no archive and gives no rows.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_batches, materialise, new_folder, table

FILE_BYTES = 64 << 20  # a new archive begins beyond this size
READ_BYTES = 8 << 20  # most bytes of one read, unless a record is longer
GAP_BYTES = 64 << 10  # bytes between selected records that are read rather than skipped
TASK_BYTES = 4 * READ_BYTES  # archive bytes of one reading task
MAX_TASKS = 100_000

INDEX_SCHEMA = "page_id long, file string, offset long, length long, url string, digest string, record_type string"
RECORD_SCHEMA = "page_id long, url string, record_type string, payload_bytes long, payload_digest string, refers_to long"


def sha1_base32(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _one_line(text: str | None) -> str:
    return " ".join((text or "").split()) or "urn:none"


def record_bytes(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """One WARC 1.1 record. The page's id is the record's id."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if refers_to is not None else http + payload
    head = [
        "WARC/1.1",
        f"WARC-Type: {'response' if refers_to is None else 'revisit'}",
        f"WARC-Record-ID: <urn:page:{'none' if page_id is None else page_id}>",
        "WARC-Date: 1970-01-01T00:00:00Z",
        f"WARC-Target-URI: {_one_line(url)}",
        f"WARC-Payload-Digest: sha1:{digest}",
    ]
    if refers_to is not None:
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def member(record: bytes) -> bytes:
    """A record as a gzip member of its own: archives are read from any record on."""
    return gzip.compress(record, 1, mtime=0)


def parse_record(raw: bytes) -> dict:
    """The reverse of record_bytes; raises ValueError on anything else."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("no WARC record here")
    fields = dict(x.split(": ", 1) for x in lines[1:])
    block = rest[: int(fields["Content-Length"])]
    if len(block) != int(fields["Content-Length"]) or rest[len(block) :] != b"\r\n\r\n":
        raise ValueError("record is cut")
    http, _, payload = block.partition(b"\r\n\r\n")
    size = int(dict(x.split(": ", 1) for x in http.decode().split("\r\n")[1:])["Content-Length"])
    ident = lambda x: None if x is None or x == "<urn:page:none>" else int(x[len("<urn:page:") : -1])
    digest = fields["WARC-Payload-Digest"].removeprefix("sha1:")
    if fields["WARC-Type"] == "response" and (len(payload) != size or sha1_base32(payload) != digest):
        raise ValueError("payload does not fit its digest")
    return {"page_id": ident(fields["WARC-Record-ID"]), "url": fields["WARC-Target-URI"], "record_type": fields["WARC-Type"], "payload": payload, "payload_bytes": size, "payload_digest": digest, "refers_to": ident(fields.get("WARC-Refers-To"))}


def _open_fs(path: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(path)


def write_archives(pages: DataFrame, folder: str, min_bytes: int = 0) -> DataFrame:
    """Write all pages; returns the index, itself kept as a table in the shared folder."""
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html"), F.lit("")).cast("binary").alias("html")).withColumn("sha", F.unhex(F.sha1("html")))
    sized = F.octet_length("html") >= min_bytes
    # only digests that more than one page has: partial sums make a hot payload one row per task
    shared = rows.where(sized & F.col("page_id").isNotNull()).groupBy("sha").agg(F.min("page_id").alias("first_id"), F.count("*").alias("n")).where("n > 1").drop("n")
    shared = materialise(shared, "warc-shared")  # a join of two plain scans, whose hot payloads the optimizer can split
    known = rows.join(shared, "sha", "left").select(
        "page_id", "url", "html", "sha",
        F.when(sized & (F.col("first_id") < F.col("page_id")), F.col("first_id")).alias("refers_to"),
    )

    def write(batches):
        base, out, name, at, buffered = None, None, "", 0, []

        def flush():
            if buffered:
                cols = list(zip(*buffered, strict=True))
                kinds = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string())
                batch = pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["page_id", "file", "offset", "length", "url", "digest", "record_type"])
                buffered.clear()
                return batch
            return None

        for b in batches:
            for pid, url, html, sha, ref in zip(*(b.column(i) for i in range(5)), strict=True):
                if out is None or at > FILE_BYTES:
                    if out is not None:
                        out.close()
                    base = base or _open_fs(folder)
                    base[0].create_dir(base[1], recursive=True)
                    name, at = f"pages-{uuid.uuid4().hex}.warc.gz", 0
                    out = base[0].open_output_stream(f"{base[1]}/{name}", compression=None)  # members are compressed already
                digest = base64.b32encode(sha.as_py()).decode()
                pid, ref = pid.as_py(), ref.as_py()
                raw = member(record_bytes(pid, url.as_py(), html.as_buffer().to_pybytes(), digest, ref))
                out.write(raw)
                buffered.append((pid, name, at, len(raw), _one_line(url.as_py()), digest, "response" if ref is None else "revisit"))
                at += len(raw)
            if (batch := flush()) is not None:
                yield batch
        if out is not None:
            out.close()

    return materialise(known.mapInArrow(by_batches(write), INDEX_SCHEMA), "warc-index")


def read_records(index: DataFrame, folder: str, with_payload: bool = False) -> DataFrame:
    """Read the records of the given index rows by joined byte ranges."""
    schema = RECORD_SCHEMA + (", payload binary" if with_payload else "")

    def runs(rows):
        """Sorted (file, offset, length) rows to (file, begin, end, places)."""
        run = None
        for file, off, length in rows:
            if run and run[0] == file and off - run[2] <= GAP_BYTES and off + length - run[1] <= READ_BYTES:
                run[2] = max(run[2], off + length)
                run[3].append((off, length))
            else:
                if run:
                    yield run
                run = [file, off, off + length, [(off, length)]]
        if run:
            yield run

    def read(batches):
        root, handle, opened = None, None, None
        rows = (r for b in batches for r in zip(*(b.column(n).to_pylist() for n in ("file", "offset", "length")), strict=True))
        out = []

        def batch():
            names = ["page_id", "url", "record_type", "payload_bytes", "payload_digest", "refers_to"] + ["payload"] * with_payload
            kinds = [pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64()] + [pa.binary()] * with_payload
            made = pa.RecordBatch.from_arrays([pa.array([x[n] for x in out], t) for n, t in zip(names, kinds, strict=True)], names=names)
            out.clear()
            return made

        for file, begin, end, places in runs(rows):
            root = root or _open_fs(folder)
            if opened != file:
                if handle is not None:
                    handle.close()
                handle, opened = root[0].open_input_file(f"{root[1]}/{file}"), file
            data = handle.read_at(end - begin, begin)
            for off, length in places:
                rec = parse_record(gzip.decompress(data[off - begin : off - begin + length]))
                if not with_payload:
                    rec["payload"] = None
                out.append(rec)
            yield batch()
        if handle is not None:
            handle.close()

    # a stretch of one file goes to one task, so that neighbours can share a read; as many tasks as the
    # archives need, not as the small index rows would
    stretch = F.floor(F.col("offset") / F.lit(READ_BYTES))
    total = index.agg(F.sum("length")).first()[0] or 0
    tasks = min(MAX_TASKS, max(index.sparkSession.sparkContext.defaultParallelism, -(-total // TASK_BYTES)))
    placed = index.select("file", "offset", "length", stretch.alias("s")).repartition(tasks, "file", "s").sortWithinPartitions("file", "offset")
    return placed.select("file", "offset", "length").mapInArrow(by_batches(read), schema)


def query(spark, sf_dir: str) -> DataFrame:
    folder = new_folder(spark, "warc")
    index = write_archives(table(spark, sf_dir, "pages").select("page_id", "url", "html"), folder)
    return read_records(index, folder).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
